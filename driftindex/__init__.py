"""Similarity search over drifting high-dimensional vectors, as Spark DataFrames."""
