"""Connected components of a link table by alternating star contractions, wholly in DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from .common import made, materialize, release


def _both_ways(links: DataFrame) -> DataFrame:
    return links.unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b")))


def _state(links: DataFrame) -> tuple[int, int]:
    row = links.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("a", "b"))).first()
    return row[0], row[1] or 0


def components(links: DataFrame, rounds: int = 100) -> DataFrame:
    """(node, root) for every node of ``links`` (a long, b long); root is the smallest node reachable.

    Each round hangs a node's larger neighbours on its smallest one, then its smaller neighbours and itself
    on the smallest of those. Minima are partial aggregates and the joins are plain equi-joins, so a node
    with very many links is spread by AQE instead of being gathered. Rounds are written to the shared
    folder; their number grows with the logarithm of the longest chain. Raises if ``rounds`` don't suffice.
    """
    links = materialize(links.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "links")
    state = _state(links)
    for _ in range(rounds):
        sym = _both_ways(links)
        lowest = sym.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
        large = sym.where("b > a").join(lowest, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        down = large.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
        lowest = down.groupBy("a").agg(F.min("b").alias("m"))
        small = down.join(lowest, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").unionByName(lowest.select("a", F.col("m").alias("b")))
        begun = len(made(links.sparkSession)) - 1
        links = materialize(small.distinct(), "links")
        release(links.sparkSession, begun, links)  # the round before
        after = _state(links)
        if after == state:
            break
        state = after
    else:
        raise RuntimeError(f"components did not settle in {rounds} rounds")
    roots = links.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("root"))
    return roots.unionByName(links.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct())
