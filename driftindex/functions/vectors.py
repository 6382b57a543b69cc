"""Vector functions as native columns, their SQL twins, and the check of vector tables.

A vector is ``array<double>``. The functions are compositions of zip_with, transform and aggregate, so they need no
Python; hot loops over many rows use Arrow blocks elsewhere (``blocks``) and these serve small sides and checks.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, functions as F



def _zero() -> Column:
    return F.lit(0.0).cast("double")


def _fold(a: Column | str, b: Column | str, step) -> Column:
    return F.aggregate(F.zip_with(a, b, step), _zero(), lambda s, x: s + x)


def vec_dot(a, b) -> Column:
    return _fold(a, b, lambda x, y: x * y)


def vec_l2sq(a, b) -> Column:
    return _fold(a, b, lambda x, y: (x - y) * (x - y))


def vec_l2(a, b) -> Column:
    return F.sqrt(vec_l2sq(a, b))


def vec_l1(a, b) -> Column:
    return _fold(a, b, lambda x, y: F.abs(x - y))


def vec_norm(a) -> Column:
    return F.sqrt(F.aggregate(a, _zero(), lambda s, x: s + x * x))


def vec_cosine(a, b) -> Column:
    """Cosine distance; null where a vector has no length."""
    return 1 - vec_dot(a, b) / F.nullif(vec_norm(a) * vec_norm(b), F.lit(0.0))


def vec_quadratic(a, b, matrix: np.ndarray) -> Column:
    """Quadratic-form distance sqrt((a-b) M (a-b)) with a small constant matrix."""
    rows = F.array(*(F.array(*(F.lit(float(x)) for x in row)) for row in matrix))
    return F.sqrt(F.aggregate(F.zip_with(F.zip_with(a, b, lambda x, y: x - y), F.transform(rows, lambda r: vec_dot(r, F.zip_with(a, b, lambda x, y: x - y))), lambda x, y: x * y), _zero(), lambda s, x: s + x))


def vec_add(a, b) -> Column:
    return F.zip_with(a, b, lambda x, y: x + y)


def vec_scale(a, c) -> Column:
    return F.transform(a, lambda x: x * c)


def vec_mean(total, n) -> Column:
    return F.transform(total, lambda x: x / n)


def vec_keep(a, dims: list[int]) -> Column:
    """The given coordinates (from 0), in the given order."""
    a = F.col(a) if isinstance(a, str) else a
    return F.array(*(F.get(a, F.lit(d)) for d in dims))


def mindist_sphere(q, center, radius) -> Column:
    return F.greatest(vec_l2(q, center) - radius, _zero())


def maxdist_sphere(q, center, radius) -> Column:
    return vec_l2(q, center) + radius


def mindist_box(q, lo, hi) -> Column:
    gap = F.zip_with(F.zip_with(lo, q, lambda x, y: x - y), F.zip_with(q, hi, lambda x, y: x - y), lambda x, y: F.greatest(x, y, _zero()))
    return F.sqrt(F.aggregate(gap, _zero(), lambda s, x: s + x * x))


def hadamard_sign(i, j) -> Column:
    """+1 or -1: parity of the bits that two row numbers share."""
    return (1 - 2 * (F.bit_count(i.bitwiseAND(j)) % 2)).cast("double")


def md5_bin(token) -> Column:
    """First byte of the token's md5, 0 to 255."""
    return F.conv(F.substring(F.md5(token), 1, 2), 16, 10).cast("int")


#: SQL functions with the same meaning; ``register`` creates them for a session.
SQL_FUNCTIONS = {
    "vec_dot(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS DOUBLE": "aggregate(zip_with(a, b, (x, y) -> x * y), 0D, (s, x) -> s + x)",
    "vec_l2(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS DOUBLE": "sqrt(aggregate(zip_with(a, b, (x, y) -> (x - y) * (x - y)), 0D, (s, x) -> s + x))",
    "vec_l1(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS DOUBLE": "aggregate(zip_with(a, b, (x, y) -> abs(x - y)), 0D, (s, x) -> s + x)",
    "vec_norm(a ARRAY<DOUBLE>) RETURNS DOUBLE": "sqrt(aggregate(a, 0D, (s, x) -> s + x * x))",
    "vec_scale(a ARRAY<DOUBLE>, c DOUBLE) RETURNS ARRAY<DOUBLE>": "transform(a, x -> x * c)",
    "vec_add(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS ARRAY<DOUBLE>": "zip_with(a, b, (x, y) -> x + y)",
    "mindist_sphere(q ARRAY<DOUBLE>, c ARRAY<DOUBLE>, r DOUBLE) RETURNS DOUBLE": "greatest(sqrt(aggregate(zip_with(q, c, (x, y) -> (x - y) * (x - y)), 0D, (s, x) -> s + x)) - r, 0D)",
}


def register(spark: SparkSession) -> None:
    for head, body in SQL_FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURN {body}")


# -- tables ----------------------------------------------------------------------------------------
def as_vector(df: DataFrame, vec: str | list[str] = "vec") -> Column:
    """The vector column as array<double>: from an array of numbers, a struct, several columns or an ML vector."""
    if isinstance(vec, list):
        return F.array(*(F.col(c).cast("double") for c in vec))
    kind = df.schema[vec].dataType
    if kind.typeName() == "array":
        return F.col(vec).cast("array<double>")
    if kind.typeName() == "struct":
        return F.array(*(F.col(f"{vec}.{f.name}").cast("double") for f in kind.fields))
    from pyspark.ml.functions import vector_to_array

    return vector_to_array(F.col(vec), "float64")


def _whole(vec: Column, d: int) -> Column:
    bad = F.exists(vec, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    return vec.isNotNull() & (F.size(vec) == d) & ~F.coalesce(bad, F.lit(True))


def validate_vectors(df: DataFrame, *, vec_id: str = "vec_id", vec: str | list[str] = "vec", d: int | None = None, on_bad: str = "error"):
    """(vec_id, vec) with whole vectors of one length ``d`` (the first row's unless given).

    Null vectors or ids, null or NaN or infinite coordinates and other lengths are bad: ``error`` raises, ``drop``
    leaves them out, ``quarantine`` returns (good, bad). An empty table passes.
    """
    table = df.select(F.col(vec_id).cast("long").alias("vec_id"), as_vector(df, vec).alias("vec"))
    if d is None:
        first = table.where("vec IS NOT NULL").select(F.size("vec").alias("n")).first()
        d = first.n if first else 0
    good = F.col("vec_id").isNotNull() & _whole(F.col("vec"), d)
    if on_bad == "error":
        bad = table.where(~good).limit(1).collect()
        if bad:
            raise ValueError(f"bad vector of id {bad[0].vec_id}; {d} finite coordinates are expected")
        return table
    if on_bad == "drop":
        return table.where(good)
    if on_bad == "quarantine":
        return table.where(good), table.where(~good)
    raise ValueError("on_bad is error, drop or quarantine")


# -- Arrow blocks ----------------------------------------------------------------------------------
def matrix(column: pa.Array, rows: int) -> np.ndarray:
    """An array<double> column as a rows x d block, without copying where Arrow allows."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    flat = column.flatten().to_numpy(zero_copy_only=False)
    return flat.reshape(rows, -1) if rows else np.zeros((0, 0))


def vectors(block: np.ndarray) -> pa.Array:
    n, d = block.shape
    return pa.ListArray.from_arrays(pa.array(np.arange(n + 1, dtype=np.int32) * d), pa.array(np.ascontiguousarray(block, dtype=np.float64).ravel()))


def whole_keys(batches: Iterator[pa.RecordBatch], key: str) -> Iterator[tuple[pa.Table, np.ndarray, np.ndarray]]:
    """Tables of complete keys from batches sorted by ``key``: (table, distinct keys, start of each).

    Only the last key of a batch is held back, so memory is a batch and the largest key.
    """
    held: list[pa.RecordBatch] = []

    def cut(parts: list[pa.RecordBatch]):
        table = pa.Table.from_batches(parts).combine_chunks()
        keys = table.column(key).to_numpy()
        starts = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]])
        return table, keys[starts], starts

    for batch in batches:
        if not batch.num_rows:
            continue
        keys = batch.column(key).to_numpy()
        at = int(np.searchsorted(keys, keys[-1], "left"))
        if at or (held and held[-1].column(key)[-1].as_py() != keys[0]):
            parts = [*held, *([batch.slice(0, at)] if at else [])]
            if parts:
                yield cut(parts)
            held = []
        held.append(batch.slice(at))
    if held:
        yield cut(held)
