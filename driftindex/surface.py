"""The flagship query, SQL views, and table functions."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, functions as F
from pyspark.sql.functions import udtf
from pyspark.sql.types import ArrayType, DoubleType

from .functions.vectors import register
from .operators import accuracy
from .operators.basis import basis_aggregate, basis_full, basis_stale
from .operators.index.build import build_index
from .operators.index.model import Index
from .operators.knn import knn_exact, knn_reduced
from .operators.transforms import LinearMap, fourier, of_basis
from .sources import datasets
from .storage import written


def flagship(spark: SparkSession, sf_dir: str, k: int = 12, capacity: int = 8, m: int = 21) -> DataFrame:
    """(method, k, points, precision): what each basis costs in points and keeps in precision."""
    df = written(datasets.vec_decay(spark, sf_dir), "vectors")
    queries = written(datasets.sample_queries(df, 100), "queries")
    exact = written(knn_exact(df, queries, m), "exact")
    stale = basis_stale(df)
    index = build_index(df, of_basis(stale, k), capacity)
    rows = []
    for name, to, points in (
        *((b.source, of_basis(b, k), b.n_points) for b in (basis_full(df), basis_aggregate(index), stale)),
        ("fourier", fourier(df, k), 0),
    ):
        rows.append((name, k, points, round(accuracy.precision(exact, knn_reduced(df, queries, to, m)), 6)))
    return spark.createDataFrame(rows, "method string, k int, points long, precision double")


@udtf(returnType="query_id: bigint, rank: int, vec_id: bigint, dist: double")
class ExplodeNeighbours:
    """One row a neighbour from (query_id, array of (vec_id, dist)), ranked by distance and id."""

    def eval(self, query_id: int, found: list):
        for i, (dist, vec_id) in enumerate(sorted((f["dist"], f["vec_id"]) for f in found or [])):
            yield query_id, i + 1, vec_id, dist


@udtf(returnType="vec_id: bigint, dist: double")
class Knn:
    """``knn(TABLE(t) PARTITION BY bucket, qvec, m)``: the m nearest of each partition; rank them once more outside."""

    def __init__(self):
        self.best: list[tuple[float, int]] = []
        self.m = 0

    def eval(self, row, qvec: list, m: int):
        self.m = m
        gap = np.asarray(row["vec"], float) - np.asarray(qvec, float)
        self.best.append((float(np.sqrt(gap @ gap)), row["vec_id"]))
        if len(self.best) > 4 * m + 64:
            self.best = sorted(self.best)[:m]

    def terminate(self):
        for dist, vec_id in sorted(self.best)[: self.m]:
            yield vec_id, dist


def project_udf(to: LinearMap):
    """``to`` as a column function of a vector column."""

    @F.pandas_udf("array<double>")
    def reduced(column: pd.Series) -> pd.Series:
        return pd.Series(list(to.apply(np.stack(column.to_numpy())))) if len(column) else column

    return reduced


@F.pandas_udf(ArrayType(DoubleType()))
def gram_agg(column: pd.Series) -> np.ndarray:
    """Aggregate of a vector column: the upper triangle of its Gram matrix, row by row; for groups that fit a task."""
    x = np.stack(column.to_numpy())
    return (x.T @ x)[np.triu_indices(x.shape[1])]


def create_views(spark: SparkSession, index: Index, neighbours: DataFrame | None = None) -> None:
    """vectors, entries, nodes, neighbours as views, and the vec_* functions and table functions for spark.sql."""
    index.source.createOrReplaceTempView("vectors")
    index.entries.createOrReplaceTempView("entries")
    index.nodes.createOrReplaceTempView("nodes")
    if neighbours is not None:
        neighbours.createOrReplaceTempView("neighbours")
    register(spark)
    spark.udtf.register("explode_neighbours", ExplodeNeighbours)
    spark.udtf.register("knn", Knn)


def knn_sql(spark: SparkSession, qvec: list[float], m: int, buckets: int = 8) -> DataFrame:
    """The m nearest rows of the view ``vectors`` by the table function, ranked again over the buckets."""
    q = "array(" + ", ".join(f"{x!r}D" for x in qvec) + ")"
    spark.sql(f"SELECT vec_id, vec, pmod(xxhash64(vec_id), {buckets}) AS bucket FROM vectors").createOrReplaceTempView("bucketed_vectors")
    return spark.sql(f"SELECT vec_id, dist FROM knn(TABLE(bucketed_vectors) PARTITION BY (bucket), {q}, {m}) ORDER BY dist, vec_id LIMIT {m}").select("vec_id", F.col("dist"))
