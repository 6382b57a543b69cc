"""Validity of an index, and its shape."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, functions as F

from ...functions.vectors import mindist_box, vec_l2
from .model import Index


def audit(index: Index) -> DataFrame:
    """(check, violations): all 0 for a sound index."""
    n, e = index.nodes, index.entries
    leaves = n.where("level = 1")
    met = e.join(leaves.select(F.col("node_id").alias("leaf_id"), "center", "radius", "lo", "hi"), "leaf_id", "left")
    kids = n.select(F.col("node_id").alias("child"), "parent_id", F.col("center").alias("c"), F.col("radius").alias("r"), F.col("level").alias("low"), "cnt")
    pairs = kids.join(n.select(F.col("node_id").alias("parent_id"), "center", "radius", "level"), "parent_id", "left").where(F.col("low") < index.height)
    sums = kids.where("parent_id IS NOT NULL").groupBy("parent_id").agg(F.sum("cnt").alias("below"), F.count(F.lit(1)).alias("width"))
    tol = 1e-9

    def count(df: DataFrame, name: str) -> DataFrame:
        return df.agg(F.lit(name).alias("check"), F.count(F.lit(1)).alias("violations"))

    checks = [
        count(met.where("center IS NULL"), "entry without a leaf"),
        count(met.where(vec_l2("z", "center") > F.col("radius") * (1 + tol) + tol), "entry outside its sphere"),
        count(met.where(mindist_box("z", "lo", "hi") > tol), "entry outside its box"),
        count(e.groupBy("vec_id").count().where("count > 1"), "entry in two leaves"),
        count(e.groupBy("leaf_id").count().where(F.col("count") > index.capacity), "leaf over capacity"),
        count(leaves.join(e.select(F.col("leaf_id").alias("node_id")), "node_id", "left_anti"), "empty leaf"),
        count(pairs.where(F.col("level").isNull() | (F.col("level") != F.col("low") + 1)), "child without a parent one level up"),
        count(pairs.where(vec_l2("c", "center") + F.col("r") > F.col("radius") * (1 + tol) + tol), "child outside its parent"),
        count(n.join(sums.withColumnRenamed("parent_id", "node_id"), "node_id").where("cnt <> below"), "count that is not its children's"),
        count(sums.where(F.col("width") > index.fanout), "node over its fan-out"),
        count(n.where((F.col("level") == index.height) != F.col("parent_id").isNull()), "root that is not the top"),
        count(n.groupBy("node_id").count().where("count > 1"), "node twice"),
    ]
    return reduce(DataFrame.unionByName, checks)


def shape_stats(index: Index) -> DataFrame:
    """(level, nodes, entries, mean_radius, mean_fill)."""
    full = F.when(F.col("level") == 1, F.lit(float(index.capacity)))
    return index.nodes.groupBy("level").agg(F.count(F.lit(1)).alias("nodes"), F.sum("cnt").alias("entries"), F.avg("radius").alias("mean_radius"), F.avg(F.col("cnt") / full).alias("mean_fill"))
