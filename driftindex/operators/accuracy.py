"""Accuracy of reduced answers against exact ones."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F


def _hits(exact: DataFrame, approx: DataFrame, base: DataFrame) -> DataFrame:
    """(query_id, size, hits): rows of ``base`` a query and those that both lists hold; queries without hits count."""
    sizes = base.groupBy("query_id").agg(F.count(F.lit(1)).alias("size"))
    both = approx.select("query_id", "vec_id").join(exact.select("query_id", "vec_id"), ["query_id", "vec_id"]).groupBy(F.col("query_id").alias("q")).agg(F.count(F.lit(1)).alias("n"))
    return sizes.join(both, F.col("query_id") == F.col("q"), "left").select("query_id", "size", F.coalesce("n", F.lit(0)).alias("hits"))


def precision_per_query(exact: DataFrame, approx: DataFrame) -> DataFrame:
    """(query_id, precision): share of the approximate answer that is in the exact one."""
    return _hits(exact, approx, approx).select("query_id", (F.col("hits") / F.col("size")).alias("precision"))


def recall_per_query(exact: DataFrame, approx: DataFrame) -> DataFrame:
    """(query_id, recall): share of the exact answer that was found."""
    return _hits(exact, approx, exact).select("query_id", (F.col("hits") / F.col("size")).alias("recall"))


def precision(exact: DataFrame, approx: DataFrame) -> float:
    """Mean over the queries; 1 where there is none."""
    value = precision_per_query(exact, approx).agg(F.avg("precision")).first()[0]
    return 1.0 if value is None else value


def recall(exact: DataFrame, approx: DataFrame) -> float:
    value = recall_per_query(exact, approx).agg(F.avg("recall")).first()[0]
    return 1.0 if value is None else value


def relative_loss(full: float, other: float) -> float:
    return (full - other) / full if full else 0.0


def precision_by_m(exact: DataFrame, approx: DataFrame, ms: list[int]) -> DataFrame:
    """(m, precision): one search at the greatest m, cut by rank."""
    ranks = exact.sparkSession.createDataFrame([(m,) for m in ms], "m int")
    e = exact.select("query_id", "vec_id", F.col("rank").alias("er"))
    a = approx.select("query_id", "vec_id", F.col("rank").alias("ar"))
    both = a.join(e, ["query_id", "vec_id"]).join(F.broadcast(ranks), (F.col("ar") <= F.col("m")) & (F.col("er") <= F.col("m")))
    hits = both.groupBy("m").agg(F.count(F.lit(1)).alias("hits"))
    sizes = a.join(F.broadcast(ranks), F.col("ar") <= F.col("m")).groupBy("m").agg(F.count(F.lit(1)).alias("size"))
    return sizes.join(hits, "m", "left").select("m", (F.coalesce("hits", F.lit(0)) / F.col("size")).alias("precision"))


def tie_share(exact: DataFrame, m: int) -> float:
    """Share of queries whose last two of m + 1 answers are equally far: there the m-th is decided by id."""
    last = exact.where(F.col("rank").isin(m, m + 1)).groupBy("query_id").agg(F.min("dist").alias("a"), F.max("dist").alias("b"), F.count(F.lit(1)).alias("n"))
    value = last.agg(F.avg(((F.col("n") == 2) & (F.col("a") == F.col("b"))).cast("double"))).first()[0]
    return value or 0.0
