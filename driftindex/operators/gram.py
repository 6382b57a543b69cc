"""Second moments of a vector table as a mergeable state: count, sum vector and Gram matrix."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, functions as F

from ..functions.vectors import matrix, vectors

#: Partial sums meet in so many shards before the driver gets one row a shard.
SHARDS = 16
_SCHEMA = "shard int, part long, cnt long, packed array<double>"


def _partial(batches: Iterator[pa.RecordBatch], weighted: bool) -> Iterator[pa.RecordBatch]:
    """One row a partition: count, sum vector and upper triangle, from block products."""
    cnt, total, gram = 0, None, None
    for batch in batches:
        if not batch.num_rows:
            continue
        x = matrix(batch.column("vec"), batch.num_rows)
        if total is None:
            total, gram = np.zeros(x.shape[1]), np.zeros((x.shape[1],) * 2)
        if weighted:
            x = x * np.sqrt(batch.column("weight").to_numpy())[:, None]
        cnt += batch.num_rows
        total += x.sum(0)
        gram += x.T @ x
    if total is not None:
        part = TaskContext.get().partitionId()
        packed = np.concatenate([total, gram[np.triu_indices(len(total))]])
        yield pa.RecordBatch.from_arrays([pa.array([part % SHARDS], pa.int32()), pa.array([part], pa.int64()), pa.array([cnt], pa.int64()), vectors(packed[None])], names=["shard", "part", "cnt", "packed"])


def _merged(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    cnt, packed = 0, None
    for batch in batches:
        for n, row in zip(batch.column("cnt").to_pylist(), batch.column("packed"), strict=True):
            values = row.values.to_numpy()
            cnt, packed = cnt + n, values.copy() if packed is None else packed + values
    if packed is not None:
        yield pa.RecordBatch.from_arrays([pa.array([0], pa.int32()), pa.array([0], pa.int64()), pa.array([cnt], pa.int64()), vectors(packed[None])], names=["shard", "part", "cnt", "packed"])


@dataclass
class GramState:
    """cnt, sum of the rows, sum of their outer products. States add, and subtract for deleted rows."""

    cnt: int
    total: np.ndarray
    gram: np.ndarray

    @classmethod
    def empty(cls, d: int) -> GramState:
        return cls(0, np.zeros(d), np.zeros((d, d)))

    @classmethod
    def from_df(cls, df: DataFrame, weight: str | None = None) -> GramState:
        """One scan; partial states are summed in two steps, in the order of partitions.

        An empty table gives a state of dimension 0.
        """
        rows = df.select("vec", F.col(weight).cast("double").alias("weight")) if weight else df.select("vec")
        partial = rows.mapInArrow(lambda b: _partial(b, weight is not None), _SCHEMA)
        sums = partial.repartition(SHARDS, "shard").sortWithinPartitions("part").mapInArrow(_merged, _SCHEMA).collect()
        if not sums:
            return cls.empty(0)
        packed = np.sum([np.array(r.packed) for r in sums], axis=0)
        d = int((np.sqrt(9 + 8 * len(packed)) - 3) / 2)
        gram = np.zeros((d, d))
        upper = np.triu_indices(d)
        gram[upper] = packed[d:]
        gram.T[upper] = packed[d:]
        return cls(sum(r.cnt for r in sums), packed[:d], gram)

    def merge(self, other: GramState) -> GramState:
        if not len(self.total):
            return other
        if not len(other.total):
            return self
        return GramState(self.cnt + other.cnt, self.total + other.total, self.gram + other.gram)

    def minus(self, other: GramState) -> GramState:
        return self if not len(other.total) else GramState(self.cnt - other.cnt, self.total - other.total, self.gram - other.gram)

    def moments(self, center: bool) -> np.ndarray:
        return self.gram - np.outer(self.total, self.total) / max(self.cnt, 1) if center else self.gram

    def share(self, axes: np.ndarray, center: bool = False) -> float:
        """Share of the energy (or, centred, of the variance) on the given axes; no scan."""
        m = self.moments(center)
        return float(np.trace(axes.T @ m @ axes) / np.trace(m)) if np.trace(m) else 1.0


def gram_matrix(df: DataFrame) -> DataFrame:
    """(i, j, value) for i <= j in SQL operators only: for few dimensions, and as a check of the blocks."""
    cells = df.select(F.posexplode("vec").alias("i", "x"), "vec").select("i", "x", F.posexplode("vec").alias("j", "y")).where("i <= j")
    return cells.groupBy("i", "j").agg(F.sum(F.col("x") * F.col("y")).alias("value"))
