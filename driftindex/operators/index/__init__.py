"""The tree index over reduced vectors, as Spark tables."""
