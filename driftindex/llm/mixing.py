"""Mixing sources to target weights by balanced cube sampling (operator 9).

Each source gets a word target: its weight's share of all words, at most ``MAX_REPEATS`` times what it has; what
is cut off is shared again by weight until no source is above (the level is found directly by filling).
A document is taken floor(rate) times for certain and once more with the fractional rate of its source. The
extra copies are drawn by the cube method: inclusion probabilities move through the null space of two
balancing constraints, the documents and the words of the source, until all but two are 0 or 1. The flight
runs in blocks of ``BLOCK`` documents side by side; what each block leaves flies again with that of other
blocks, level by level, until one block a source is left. Its last two documents land: first only the words
stay balanced, then the last document is drawn by its probability.

Blocks and draws depend on the document's id and size alone, so reruns agree whatever the partitioning.

Defined cases. Null text: size 0. Null source: a source of its own, last. Null ids count as an id. Documents of size
0 have no influence. Equal rows are interchangeable. Empty table, or no words at all: all targets 0.
"""

from __future__ import annotations

from itertools import cycle

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, functions as F

from .common import WORD, free_name, materialize

WEIGHTS = (5.0, 2.0, 1.0)
MAX_REPEATS = 3.0
BLOCK = 4096
#: The table of sources is worked out on the driver; more sources than this raise.
MAX_SOURCES = 1_000_000


def fill(sizes: np.ndarray, weights: np.ndarray, total: float, limit: float = MAX_REPEATS) -> np.ndarray:
    """min(limit * size, level * weight) for each source, with the level at which they add up to ``total``."""
    caps = limit * sizes
    order = np.argsort(caps / weights, kind="stable")
    full, open_weight = 0.0, float(weights.sum())
    level = 0.0
    for i in order:
        level = (total - full) / open_weight
        if level * weights[i] <= caps[i]:
            break
        full += caps[i]
        open_weight -= weights[i]
        if open_weight <= 1e-12:
            break
    return np.minimum(caps, level * weights)


def targets(spark, sized: DataFrame, weights=WEIGHTS, limit: float = MAX_REPEATS) -> DataFrame:
    """(source, source_size, n_docs, target): one row a source, sources by code point and null last."""
    found = sized.groupBy("source").agg(F.sum("size").alias("source_size"), F.count(F.lit(1)).alias("n_docs"))
    rows = found.limit(MAX_SOURCES + 1).collect()
    if len(rows) > MAX_SOURCES:
        raise ValueError(f"more than {MAX_SOURCES} sources")
    rows.sort(key=lambda r: (r.source is None, r.source or ""))
    sizes = np.array([r.source_size for r in rows], float)
    w = np.array([x for x, _ in zip(cycle(weights), rows, strict=False)], float)
    goal = fill(sizes, w, float(sizes.sum()), limit) if len(rows) and sizes.sum() else np.zeros(len(rows))
    return spark.createDataFrame([(r.source, int(r.source_size), int(r.n_docs), float(t)) for r, t in zip(rows, goal, strict=True)], "source string, source_size long, n_docs long, target double")


def flight(p: np.ndarray, size: np.ndarray, rng: np.random.Generator, land: bool) -> np.ndarray:
    """Inclusion probabilities after the flight of one block; with ``land`` all are 0 or 1.

    Three open documents always leave a direction that keeps the sum of probabilities and of words; a step
    along it, one way or the other with the chances that keep the mean, settles at least one of them.
    """
    p = p.astype(float).copy()
    eps = 1e-9
    draws = iter(rng.random(2 * len(p) + 8))

    def step(rows: list[int], way: np.ndarray) -> None:
        q = p[rows]
        with np.errstate(divide="ignore"):
            up = np.where(way > 0, (1 - q) / way, np.where(way < 0, -q / way, np.inf)).min()
            down = np.where(way > 0, q / way, np.where(way < 0, (q - 1) / way, np.inf)).min()
        q = q + up * way if next(draws) * (up + down) < down else q - down * way
        q[q < eps], q[q > 1 - eps] = 0.0, 1.0
        p[rows] = q

    # Two of the longest against one of the shortest: the long ones settle, the short one makes up the words.
    waiting = np.flatnonzero((p > eps) & (p < 1 - eps))
    waiting = waiting[np.argsort(-size[waiting], kind="stable")].tolist()
    first, last = 0, len(waiting) - 1
    long: list[int] = []
    short: list[int] = []
    while True:
        while len(long) < 2 and first <= last:
            long.append(waiting[first])
            first += 1
        if not short and first <= last:
            short.append(waiting[last])
            last -= 1
        open_ = long + short
        if len(open_) < 3:
            break
        a, b, c = size[open_]
        way = np.array([b - c, c - a, a - b], float)  # sums to nothing, and so do its words
        if not way.any():
            way = np.array([1.0, -1.0, 0.0])
        step(open_, way / np.abs(way).max())
        long = [i for i in long if eps < p[i] < 1 - eps]
        short = [i for i in short if eps < p[i] < 1 - eps]
    if land:
        if len(open_) == 2:  # words only: the number of documents may be off by one
            a, b = size[open_]
            way = np.array([b, -a], float) if a or b else np.array([1.0, -1.0])
            step(open_, way / np.abs(way).max())
            open_ = [i for i in open_ if eps < p[i] < 1 - eps]
        for i in open_:
            p[i] = float(next(draws) < p[i])
    return p


def _fly(frame: pd.DataFrame, land: bool, seed: int) -> pd.DataFrame:
    frame = frame.sort_values(["turn", "doc_id", "size", "row"], na_position="last", kind="stable")
    rng = np.random.default_rng([seed, int(frame["turn"].iloc[0]) & 0xFFFFFFFF, len(frame)])
    return frame.assign(p=flight(frame["p"].to_numpy(), frame["size"].to_numpy().astype(float), rng, land))


_UNITS = "source string, doc_id long, row long, size long, turn long, blocks long, p double"


def extra_copies(units: DataFrame, seed: int = 9, block: int = BLOCK) -> DataFrame:
    """(row, extra): 1 for the units that the cube method draws. ``units`` as in _UNITS, blocks: how many its source needs."""
    settled = []
    level = 0
    while True:
        key = F.pmod(F.xxhash64("turn", F.lit(seed + level)), F.col("blocks"))
        flown = units.withColumn("block", key).groupBy("source", "block").applyInPandas(lambda f: _fly(f.drop(columns="block"), bool(f["blocks"].iloc[0] <= 1), seed), _UNITS)
        flown = materialize(flown, f"flight{level}")
        whole = F.col("p").isin(0.0, 1.0)
        settled.append(flown.where(whole).select("row", F.col("p").cast("long").alias("extra")))
        left = flown.where(~whole)
        if left.isEmpty():
            break
        units = left.withColumn("blocks", F.ceil(F.col("blocks") * 4 / block).cast("long"))
        level += 1
    out = settled[0]
    for more in settled[1:]:
        out = out.unionByName(more)
    return out


def _sizes(docs: DataFrame, doc_id: str, text: str, source: str, row: str) -> DataFrame:
    return docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(source).alias("source"), F.coalesce(F.regexp_count(F.col(text), F.lit(WORD)), F.lit(0)).cast("long").alias("size"), F.col(row).alias("row"))


def _mixed(sized: DataFrame, weights, limit: float, seed: int) -> DataFrame:
    """(row, doc_id, size, source_size, target, copies) of (doc_id, source, size, row)."""
    spark = sized.sparkSession
    goal = targets(spark, sized, weights, limit)
    rate = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    joined = sized.join(F.broadcast(goal.withColumnRenamed("source", "goal_source")), F.col("source").eqNullSafe(F.col("goal_source"))).drop("goal_source")
    joined = joined.withColumn("base", F.floor(rate + 1e-9).cast("long")).withColumn("p", F.greatest(rate - F.col("base"), F.lit(0.0)))
    units = joined.where("p > 0").select("source", "doc_id", "row", "size", F.xxhash64("doc_id", "size", F.lit(seed)).alias("turn"), F.ceil(F.col("n_docs") / BLOCK).cast("long").alias("blocks"), "p")
    extra = extra_copies(units, seed).withColumnRenamed("row", "extra_row")
    return joined.join(extra, F.col("row") == F.col("extra_row"), "left").select("row", "doc_id", "size", "source_size", "target", (F.col("base") + F.coalesce("extra", F.lit(0))).alias("copies"))


def mix(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", source: str = "source", weights=WEIGHTS, limit: float = MAX_REPEATS, seed: int = 9) -> DataFrame:
    """(doc_id, size, source_size, target, taken), a row per row of ``docs``."""
    row = free_name(docs, "row_number_of_table")
    sized = materialize(_sizes(docs.withColumn(row, F.monotonically_increasing_id()), doc_id, text, source, row), "sizes")
    return _mixed(sized, weights, limit, seed).select("doc_id", "size", "source_size", "target", (F.col("size") * F.col("copies")).alias("taken"))


def mixture(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", source: str = "source", weights=WEIGHTS, limit: float = MAX_REPEATS, seed: int = 9) -> DataFrame:
    """The mix itself: each row of ``docs`` as often as it is taken, with the columns of ``docs``."""
    row = free_name(docs, "row_number_of_table")
    numbered = materialize(docs.withColumn(row, F.monotonically_increasing_id()), "rows")
    copies = _mixed(materialize(_sizes(numbered, doc_id, text, source, row), "sizes"), weights, limit, seed)
    key, times = free_name(numbered, "mix_row"), free_name(numbered, "mix_copies")
    taken = copies.where("copies > 0").select(F.col("row").alias(key), F.col("copies").alias(times))
    out = numbered.join(taken, numbered[row] == taken[key])
    return out.withColumn(times, F.explode(F.sequence(F.lit(1).cast("long"), F.col(times)))).select(*(F.col(f"`{c}`") for c in docs.columns))


def op9_mixing(spark, sf_dir: str) -> DataFrame:
    return mix(spark.read.parquet(f"{sf_dir}/documents.parquet"))
