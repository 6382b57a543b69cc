"""Cost measures: wall clock by purpose, points used, and the operation model beside them."""

from __future__ import annotations

import time
from collections import defaultdict
from contextlib import contextmanager
from dataclasses import dataclass, field
from math import ceil

from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from .index.build import page_capacity
from .index.model import Index

LEDGER = "workload string, method string, k int, m int, n_points long, basis_s double, incorporate_s double, node_reads double, precision double"


@dataclass
class CostLedger:
    """Seconds by purpose, added up over cycles."""

    seconds: dict[str, float] = field(default_factory=lambda: defaultdict(float))
    rows: list[tuple] = field(default_factory=list)

    @contextmanager
    def span(self, purpose: str):
        began = time.perf_counter()
        try:
            yield
        finally:
            self.seconds[purpose] += time.perf_counter() - began

    def add(self, workload: str, method: str, *, k: int, m: int, n_points: int, node_reads: float | None = None, precision: float | None = None) -> None:
        self.rows.append((workload, method, k, m, n_points, self.seconds["basis"], self.seconds["incorporate"], node_reads, precision))

    def to_df(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.rows, LEDGER)


def cost_model(n: int, d: int, c: int) -> dict[str, int]:
    """Multiplications of the two bases, and their ratio's parts."""
    return {"full": n * d * d, "aggregate": c * d * d, "decompose": d**3}


def expected_points(n: int, k: int, fill: float = 0.8) -> int:
    """Leaf pages, and so centroids, of n rows at a mean fill."""
    return ceil(n / (fill * page_capacity(k)))


def expected_points_column(n: Column, k: int, fill: float = 0.8) -> Column:
    return F.ceil(n / F.lit(fill * page_capacity(k))).cast("long")


def radius_growth(before: Index, after: Index) -> DataFrame:
    """(level, before, after, growth) of the mean radius."""
    mean = lambda index, name: index.nodes.groupBy("level").agg(F.avg("radius").alias(name))
    return mean(before, "before").join(mean(after, "after"), "level").withColumn("growth", F.col("after") / F.nullif(F.col("before"), F.lit(0.0)))
