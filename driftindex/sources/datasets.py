"""Vector sets derived from the given tables, all as (vec_id long, vec array<double>), and query sets."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from ..functions.vectors import md5_bin, vectors

#: The worked examples' points.
FIVE_POINTS = {"A": (8.0, 1.0), "B": (5.0, 4.0), "C": (4.0, 2.0), "D": (10.0, 6.0), "F": (0.0, 0.0)}
NINE_POINTS = FIVE_POINTS | {"G": (7.0, 5.0), "H": (2.0, 3.0), "K": (12.0, 4.0), "L": (1.0, -1.0)}
NINE_LEAVES = ("FL", "CH", "AB", "DGK")


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def vec_raw(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The embeddings as they are: no structure, a negative control."""
    return read(spark, sf_dir, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("vec"))


def _rotated(df: DataFrame, power) -> DataFrame:
    """64-point Hadamard rotation of coordinates that decay by 0.93 to ``power(i)``; a constant matrix, so native."""
    damped = F.transform("vec", lambda x, i: x * F.pow(F.lit(0.93), power(i)))
    sign = lambda i, j: F.when(F.bit_count(i.bitwiseAND(j)) % 2 == 0, F.lit(1.0)).otherwise(F.lit(-1.0))
    out = F.transform(F.sequence(F.lit(0), F.lit(63)), lambda j: F.aggregate(F.transform("damped", lambda x, i: x * sign(i, j)), F.lit(0.0), lambda s, x: s + x) / 8)
    return df.withColumn("damped", damped).select("vec_id", out.alias("vec"))


def vec_decay(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Correlated coordinates: twelve axes hold most of the energy."""
    return _rotated(vec_raw(spark, sf_dir), lambda i: i.cast("double"))


def vec_drift(spark: SparkSession, sf_dir: str) -> DataFrame:
    """As vec_decay, but the first eighth by id holds its energy on other axes."""
    df = vec_raw(spark, sf_dir)
    n = df.count()
    early = F.col("vec_id") < n // 8
    return _rotated(df.withColumn("early", early), lambda i: F.when(F.col("early"), (i + 32) % 64).otherwise(i).cast("double"))


def _histogram(rows: DataFrame, bins: int) -> DataFrame:
    """(vec_id, bin) rows to shares: one partial count, then one dense array a row."""
    counts = rows.groupBy("vec_id", "bin").agg(F.count(F.lit(1)).alias("n"))
    maps = counts.groupBy("vec_id").agg(F.map_from_entries(F.collect_list(F.struct("bin", "n"))).alias("m"), F.sum("n").alias("total"))
    return maps.select("vec_id", F.transform(F.sequence(F.lit(0), F.lit(bins - 1)), lambda b: F.coalesce(F.try_element_at("m", b), F.lit(0)) / F.col("total")).alias("vec"))


def doc_hist256(spark: SparkSession, sf_dir: str, table: str = "documents", key: str = "doc_id", text: str = "text") -> DataFrame:
    """Share of a text's tokens by the first byte of their md5; texts without tokens have no row."""
    tokens = read(spark, sf_dir, table).select(F.col(key).alias("vec_id"), F.explode(F.regexp_extract_all(F.lower(text), F.lit(r"[^\s]+"), F.lit(0))).alias("token"))
    return _histogram(tokens.select("vec_id", md5_bin("token").alias("bin")), 256)


def doc_char48(spark: SparkSession, sf_dir: str, table: str = "documents", key: str = "doc_id", text: str = "text") -> DataFrame:
    """Share of a text's characters by code point modulo 48."""
    chars = read(spark, sf_dir, table).select(F.col(key).alias("vec_id"), F.explode(F.split(F.lower(text), "")).alias("c")).where("c <> ''")
    return _histogram(chars.select("vec_id", (F.ascii("c") % 48).alias("bin")), 48)


def line_num4(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Four scaled measures of every line item."""
    key = ((F.col("l_orderkey") * 8 + F.col("l_linenumber")) * 100000 + F.col("l_partkey")) * 10000 + F.col("l_suppkey")
    parts = (F.col("l_quantity") / 50, F.col("l_extendedprice") / 104997.88, F.col("l_discount") / 0.1, F.col("l_tax") / 0.08)
    return read(spark, sf_dir, "lineitem").select(key.alias("vec_id"), F.array(*parts).alias("vec"))


def line_pair_by_supplier(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Quantity and price of every line item, with its supplier; ids only tell rows apart."""
    parts = (F.col("l_quantity") / 50, F.col("l_extendedprice") / 104997.88)
    key = F.col("l_orderkey") * 8 + F.col("l_linenumber")
    return read(spark, sf_dir, "lineitem").select(key.alias("vec_id"), F.array(*parts).alias("vec"), "l_suppkey")


def line_pair(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_num4(spark, sf_dir).select("vec_id", F.slice("vec", 1, 2).alias("vec"))


def halved(df: DataFrame, early: int, step: int = 20, base: float = 0.5) -> DataFrame:
    """Vectors of ids below ``early`` as they are, the others with each coordinate shrunk by ``base`` once more every ``step``."""
    spread = lambda i: F.when(F.col("vec_id") < early, F.lit(1.0)).otherwise(F.pow(F.lit(base), F.floor(i / step).cast("double")))
    return df.select("vec_id", F.transform("vec", lambda x, i: x * spread(i)).alias("vec"))


def synthetic100(spark: SparkSession, n: int = 4000, d: int = 100, step: int = 20, halve: str = "range") -> DataFrame:
    """An eighth of the rows with equal spread in all dimensions, the rest with the spread halved every ``step``."""
    unit = lambda i: F.conv(F.substring(F.md5(F.concat_ws(":", F.col("id").cast("string"), i.cast("string"))), 1, 8), 16, 10).cast("double") / float(1 << 32)
    rows = spark.range(n).select(F.col("id").alias("vec_id"), F.transform(F.sequence(F.lit(0), F.lit(d - 1)), lambda i: unit(i)).alias("vec"))
    return halved(rows, n // 8, step, 0.5 if halve == "range" else 0.5**0.5)


def _normals(ids: np.ndarray, width: int, seed: int) -> np.ndarray:
    """Standard normal numbers that depend on the id, the place and the seed alone."""
    with np.errstate(over="ignore"):
        x = (ids.astype(np.uint64)[:, None] * np.uint64(2 * width) + np.arange(2 * width, dtype=np.uint64) + np.uint64(seed << 48)) * np.uint64(0x9E3779B97F4A7C15)
        for shift, factor in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
            x = (x ^ (x >> np.uint64(shift))) * np.uint64(factor)
    u = ((x ^ (x >> np.uint64(31))) >> np.uint64(11)).astype(float) / (1 << 53)
    return np.sqrt(-2 * np.log1p(-u[:, :width])) * np.cos(2 * np.pi * u[:, width:])


def clustered(spark: SparkSession, n: int, d: int, seed: int = 1, first: int | None = None) -> DataFrame:
    """Correlated vectors in clusters: 24 latent axes of falling spread, turned into d dimensions, and a little noise.

    The first rows (an eighth unless given) come from 12 clusters that lie on every other latent axis; the others from
    48 clusters on all of them, so a basis of the first rows goes stale while the set grows. Made in blocks by the tasks.
    """
    rank, early = 24, n // 8 if first is None else first
    rng = np.random.default_rng(seed)
    turn = np.linalg.qr(rng.normal(size=(d, rank)))[0]
    spread = 0.88 ** np.arange(rank)
    middles = rng.normal(size=(48, rank)) * spread * 1.5
    middles[:12, 1::2] = 0

    def blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for at in range(0, b.num_rows, 4096):
                ids = b.column("id").to_numpy()[at : at + 4096]
                old = ids < early
                cluster = (_normals(ids, 1, seed + 7)[:, 0] * 1e6).astype(np.int64)
                own = _normals(ids, rank, seed) * spread * 0.6
                own[old, 1::2] *= 0.1
                x = (middles[np.where(old, cluster % 12, cluster % 48)] + own) @ turn.T + 0.03 * _normals(ids, d, seed + 3)
                yield pa.RecordBatch.from_arrays([pa.array(ids), vectors(x)], names=["vec_id", "vec"])

    return spark.range(n).mapInArrow(blocks, "vec_id long, vec array<double>")


#: The event types, in order.
EVENT_TYPES = ("click", "error", "purchase", "signup", "view")


def user_activity(events: DataFrame) -> DataFrame:
    """Counts by event type and hour of day (UTC), 5 x 24 positions a user."""
    place = F.array_position(F.array(*(F.lit(t) for t in EVENT_TYPES)), F.col("event_type")) - 1
    rows = events.select(F.col("user_id").alias("vec_id"), (place * 24 + F.hour("ts")).cast("int").alias("bin"))
    counts = rows.groupBy("vec_id", "bin").agg(F.count(F.lit(1)).alias("n"))
    maps = counts.groupBy("vec_id").agg(F.map_from_entries(F.collect_list(F.struct("bin", "n"))).alias("m"))
    return maps.select("vec_id", F.transform(F.sequence(F.lit(0), F.lit(119)), lambda b: F.coalesce(F.try_element_at("m", b), F.lit(0)).cast("double")).alias("vec"))


def points(spark: SparkSession, named: dict[str, tuple[float, float]]) -> DataFrame:
    """Named points with vec_id = position in the alphabet."""
    return spark.createDataFrame([(ord(k), list(v)) for k, v in named.items()], "vec_id long, vec array<double>")


def sample_queries(df: DataFrame, count: int) -> DataFrame:
    """(query_id, qvec): the rows whose ids have the least md5; stable, and a bounded top-k rather than a sort."""
    return df.orderBy(F.md5(F.concat(F.lit("q"), F.col("vec_id").cast("string"))), "vec_id").limit(count).select(F.col("vec_id").alias("query_id"), F.col("vec").alias("qvec"))


def initial_slice(df: DataFrame, share: float = 1 / 8, rows: int | None = None) -> DataFrame:
    """The first rows by id. The bound is one number found by a quantile of the ids alone."""
    if rows is None:
        rows = int(df.count() * share)
    if rows <= 0:
        return df.limit(0)
    low, high, n = df.agg(F.min("vec_id"), F.max("vec_id"), F.count(F.lit(1))).first()
    if high - low + 1 == n:  # dense ids
        return df.where(F.col("vec_id") < low + rows)
    bound = df.select("vec_id").orderBy("vec_id").limit(rows).agg(F.max("vec_id")).first()[0]
    return df.where(F.col("vec_id") <= bound)
