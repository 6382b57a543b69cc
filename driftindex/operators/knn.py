"""Nearest-neighbour and range search by scan: exact, reduced, filtered, self join.

Queries are a bounded set (query_id, qvec): they are collected behind a check of their number and travel with the tasks.
A task keeps the best m of each query over its own rows, so the shuffle carries at most m rows a query and
task; ties go to the smaller vec_id everywhere.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window, functions as F

from ..functions import vectors as V
from ..functions.vectors import matrix
from .transforms import LinearMap, project

#: Queries times dimensions that may travel with the tasks (64 MB of doubles).
QUERY_CELLS = 8_000_000
NEIGHBOURS = "query_id long, vec_id long, dist double"
METRICS = ("l2", "l2sq", "l1", "cosine")
#: Beside them ``quadratic``: sqrt((a - b) form (a - b)) with a d x d matrix ``form``.


def distances(queries: np.ndarray, rows: np.ndarray, metric: str = "l2", form: np.ndarray | None = None) -> np.ndarray:
    """q x n distances. Squares are summed by differences, so that equal rows are at distance 0."""
    if metric == "cosine":
        lengths = np.linalg.norm(queries, axis=1)[:, None] * np.linalg.norm(rows, axis=1)[None, :]
        with np.errstate(invalid="ignore", divide="ignore"):
            return 1 - queries @ rows.T / lengths
    out = np.empty((len(queries), len(rows)))
    for i, q in enumerate(queries):
        gap = rows - q
        out[i] = np.abs(gap).sum(1) if metric == "l1" else np.einsum("ij,ij->i", gap if form is None else gap @ form, gap)
    return np.sqrt(out) if metric in ("l2", "quadratic") else out


def native_distance(a, b, metric: str = "l2", form: np.ndarray | None = None):
    if metric == "quadratic":
        return V.vec_quadratic(a, b, form)
    return {"l2": V.vec_l2, "l2sq": V.vec_l2sq, "l1": V.vec_l1, "cosine": V.vec_cosine}[metric](a, b)


def collected(queries: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """The whole query set, or an error: one more row than may travel is asked for, so none is ever left out."""
    first = queries.select(F.size("qvec").alias("d")).first()
    most = QUERY_CELLS // max(first.d, 1) if first else 0
    rows = queries.select("query_id", "qvec").limit(most + 1).collect()
    if len(rows) > most:
        raise ValueError(f"more than {most} queries are too many for a scan; send them in blocks, or through an index")
    ids = np.array([r.query_id for r in rows], np.int64)
    return ids, np.array([r.qvec for r in rows], float).reshape(len(rows), -1 if rows else 0)


def top_m(found: DataFrame, m: int) -> DataFrame:
    """(query_id, rank, vec_id, dist): ranks of 1..m by distance, then id."""
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy("dist", "vec_id"))
    return found.withColumn("rank", rank).where(F.col("rank") <= m).select("query_id", "rank", "vec_id", "dist")


def _scan(batches: Iterator[pa.RecordBatch], ids: np.ndarray, queries: np.ndarray, m: int | None, eps: float | None, exclude_self: bool, metric: str, form: np.ndarray | None) -> Iterator[pa.RecordBatch]:
    best_d = [np.zeros(0)] * len(ids)
    best_v = [np.zeros(0, np.int64)] * len(ids)

    def emit(q, v, d):
        return pa.RecordBatch.from_arrays([pa.array(q, pa.int64()), pa.array(v, pa.int64()), pa.array(d, pa.float64())], names=["query_id", "vec_id", "dist"])

    for batch in batches:
        rows = matrix(batch.column("vec"), batch.num_rows)
        vec_ids = batch.column("vec_id").to_numpy()
        for at in range(0, batch.num_rows, 2048):
            block, names = rows[at : at + 2048], vec_ids[at : at + 2048]
            dist = distances(queries, block, metric, form)
            if exclude_self:
                dist[names[None, :] == ids[:, None]] = np.inf
            if eps is not None:
                q, i = np.nonzero(dist <= eps)
                if len(q):
                    yield emit(ids[q], names[i], dist[q, i])
                continue
            for i in range(len(ids)):
                d = np.concatenate([best_d[i], dist[i]])
                v = np.concatenate([best_v[i], names])
                if len(d) > m:
                    bound = np.partition(d, m - 1)[m - 1]
                    near = d <= bound
                    d, v = d[near], v[near]
                    order = np.lexsort((v, d))[:m]
                    d, v = d[order], v[order]
                best_d[i], best_v[i] = d, v
    if eps is None:
        for i, q in enumerate(ids.tolist()):
            here = np.isfinite(best_d[i])
            if here.any():
                yield emit(np.full(here.sum(), q), best_v[i][here], best_d[i][here])


def _search(df: DataFrame, queries: DataFrame, m: int | None, eps: float | None, exclude_self: bool, metric: str, impl: str, form: np.ndarray | None) -> DataFrame:
    if metric not in (*METRICS, "quadratic") or (metric == "quadratic") != (form is not None):
        raise ValueError(f"metric is one of {METRICS}, or quadratic with its form")
    ids, block = collected(queries)
    if impl == "native":
        table = df.sparkSession.createDataFrame(list(zip(ids.tolist(), block.tolist(), strict=True)), "query_id long, qvec array<double>")  # its size is checked
        found = df.select("vec_id", "vec").join(F.broadcast(table), F.lit(True)).select("query_id", "vec_id", native_distance("qvec", "vec", metric, form).alias("dist"))
        found = found.where("query_id <> vec_id") if exclude_self else found
        return found.where(F.col("dist") <= eps) if eps is not None else found
    return df.select("vec_id", "vec").mapInArrow(lambda b: _scan(b, ids, block, m, eps, exclude_self, metric, form), NEIGHBOURS)


def knn_exact(df: DataFrame, queries: DataFrame, m: int, *, exclude_self: bool = False, metric: str = "l2", impl: str = "arrow", form: np.ndarray | None = None) -> DataFrame:
    """The m nearest rows of each query in all dimensions: one scan. Filter ``df`` first for a filtered search.

    ``native`` stays in the JVM: every pair is a row until each task's best m (WindowGroupLimit) are chosen.
    """
    return top_m(_search(df, queries, m, None, exclude_self, metric, impl, form), m)


def knn_parts(df: DataFrame, queries: DataFrame, m: int, *, exclude_self: bool = False, metric: str = "l2", form: np.ndarray | None = None) -> DataFrame:
    """(query_id, vec_id, dist): the m nearest rows of each query among those of each task, for a merge elsewhere."""
    return _search(df, queries, m, None, exclude_self, metric, "arrow", form)


def range_exact(df: DataFrame, queries: DataFrame, eps: float, *, exclude_self: bool = False, metric: str = "l2", impl: str = "arrow", form: np.ndarray | None = None) -> DataFrame:
    """(query_id, vec_id, dist) of all rows within ``eps``."""
    return _search(df, queries, None, eps, exclude_self, metric, impl, form)


def reduced(df: DataFrame, to: LinearMap) -> DataFrame:
    return project(df.select("vec_id", "vec"), to).select("vec_id", F.col("z").alias("vec"))


def reduced_queries(queries: DataFrame, to: LinearMap) -> DataFrame:
    return project(queries.select("query_id", "qvec"), to, vec="qvec").select("query_id", F.col("z").alias("qvec"))


def knn_reduced(df: DataFrame, queries: DataFrame, to: LinearMap, m: int, **how) -> DataFrame:
    """The m nearest in the reduced space, by scan: what an index on it answers."""
    return knn_exact(reduced(df, to), reduced_queries(queries, to), m, **how)


def range_reduced(df: DataFrame, queries: DataFrame, to: LinearMap, eps: float, **how) -> DataFrame:
    return range_exact(reduced(df, to), reduced_queries(queries, to), eps, **how)


def _counted(batches: Iterator[pa.RecordBatch], ids: np.ndarray, queries: np.ndarray, less: np.ndarray, eps: float) -> Iterator[pa.RecordBatch]:
    size, found, hits = (np.zeros(len(ids), np.int64) for _ in range(3))
    for batch in batches:
        rows, z = matrix(batch.column("vec"), batch.num_rows), matrix(batch.column("z"), batch.num_rows)
        for at in range(0, batch.num_rows, 2048):
            whole = distances(queries, rows[at : at + 2048]) <= eps
            near = distances(less, z[at : at + 2048]) <= eps
            size += whole.sum(1)
            found += near.sum(1)
            hits += (whole & near).sum(1)
    yield pa.RecordBatch.from_arrays([pa.array(x) for x in (ids, size, found, hits)], names=["query_id", "size", "found", "hits"])


def range_hits(df: DataFrame, queries: DataFrame, to: LinearMap, eps: float) -> DataFrame:
    """(query_id, size, found, hits): rows within ``eps`` in all dimensions, in the reduced space, and in both.

    Both distances of every pair are taken in one scan and a task sends a row a query, so no answer becomes a row: in few
    axes a range holds nearly all pairs. A query id that is asked twice counts twice.
    """
    ids, block = collected(queries)
    less = to.apply(block) if len(ids) else block
    rows = project(df.select("vec_id", "vec"), to)
    counts = rows.mapInArrow(lambda b: _counted(b, ids, block, less, eps), "query_id long, size long, found long, hits long")
    return counts.groupBy("query_id").agg(*(F.sum(c).alias(c) for c in ("size", "found", "hits")))


def rerank(candidates: DataFrame, source: DataFrame, queries: DataFrame, m: int) -> DataFrame:
    """Candidates (query_id, vec_id) by their full distances: an equi-join to the objects."""
    pairs = candidates.select("query_id", "vec_id").join(source.select("vec_id", "vec"), "vec_id").join(queries.select("query_id", "qvec"), "query_id")
    return top_m(pairs.select("query_id", "vec_id", V.vec_l2("qvec", "vec").alias("dist")), m)
