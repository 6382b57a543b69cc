"""Orthonormal bases that concentrate energy in few axes, and the ways to compute them.

All of them need right singular vectors only, so they eigen-decompose a d x d Gram matrix: of all rows
(``basis_full``), of the first rows (``basis_stale``), of the centroids of one level of an index
(``basis_aggregate``), of a hashed sample, or of a state kept up to date by additions and subtractions.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field, replace

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, functions as F

from ..functions.vectors import matrix, vectors
from ..sources.datasets import initial_slice
from .gram import SHARDS, GramState

BASES = "epoch int, axis int, eigenvalue double, axis_vec array<double>, n_points long, rank int, source string"


def fixed_signs(axes: np.ndarray) -> np.ndarray:
    """Each axis (column) turned so that its component of largest magnitude, the first of equals, is positive."""
    if not axes.size:
        return axes
    top = np.abs(np.round(axes, 12)).argmax(0)
    return axes * np.where(axes[top, np.arange(axes.shape[1])] < 0, -1.0, 1.0)


@dataclass
class Basis:
    """d x d axes (columns by falling eigenvalue), eigenvalues = squared singular values, and what they came from."""

    axes: np.ndarray
    eigenvalues: np.ndarray
    n_points: int
    rank: int
    source: str
    mean: np.ndarray | None = None
    epoch: int = 0
    notes: list[str] = field(default_factory=list)

    @property
    def d(self) -> int:
        return self.axes.shape[0]

    @classmethod
    def from_state(cls, state: GramState, source: str, center: bool = False) -> Basis:
        values, axes = np.linalg.eigh(state.moments(center)) if len(state.total) else (np.zeros(0), np.zeros((0, 0)))
        order = np.argsort(-values, kind="stable")
        values, axes = values[order], axes[:, order]
        trace = max(float(values.sum()), 0.0)
        notes = ["the state has drifted: recompute it from the rows"] if len(values) and values[-1] < -1e-8 * max(trace, 1e-300) else []
        values = np.maximum(values, 0)
        rank = int((values > 1e-10 * max(values.max(initial=0), 1e-300)).sum())
        mean = state.total / state.cnt if center and state.cnt else None
        return cls(fixed_signs(axes), values, state.cnt, rank, source, mean, notes=notes)

    def require(self, k: int) -> Basis:
        """This basis if it determines k axes; too few points raise, scarce ones leave a note."""
        if k > self.rank:
            raise ValueError(f"{self.source}: {self.n_points} points of rank {self.rank} do not determine {k} axes")
        if self.n_points < 4 * k:
            self.notes.append(f"only {self.n_points} points for {k} axes")
        return self

    def truncate(self, k: int) -> np.ndarray:
        return self.axes[:, :k]

    def explained(self, k: int) -> float:
        """Share of the energy on the first k axes."""
        total = self.eigenvalues.sum()
        return float(self.eigenvalues[:k].sum() / total) if total else 1.0

    def principal_angles(self, other: Basis, k: int) -> np.ndarray:
        """Angles, in radians and rising, between the spans of the first k axes of two bases."""
        return np.arccos(np.clip(np.linalg.svd(self.truncate(k).T @ other.truncate(k), compute_uv=False), -1, 1))

    def align(self, other: Basis) -> Basis:
        """The same axes with the signs that point along those of ``other``."""
        signs = np.where((self.axes * other.axes).sum(0) < 0, -1.0, 1.0)
        return replace(self, axes=self.axes * signs)

    def to_df(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(self.epoch, i, float(v), [float(x) for x in self.axes[:, i]], self.n_points, self.rank, self.source) for i, v in enumerate(self.eigenvalues)], BASES)

    @classmethod
    def from_df(cls, df: DataFrame, epoch: int) -> Basis:
        rows = df.where(F.col("epoch") == epoch).orderBy("axis").collect()
        return cls(np.array([r.axis_vec for r in rows]).T, np.array([r.eigenvalue for r in rows]), rows[0].n_points, rows[0].rank, rows[0].source, epoch=epoch)


def basis_full(df: DataFrame, *, center: bool = False) -> Basis:
    """From every row: one scan of (vec), O(n d^2) in block products, and one small decomposition."""
    return Basis.from_state(GramState.from_df(df), "full", center)


def basis_stale(df: DataFrame, *, share: float = 1 / 8, rows: int | None = None, center: bool = False) -> Basis:
    """From the first rows by id only."""
    return replace(basis_full(initial_slice(df, share, rows), center=center), source="stale")


def basis_sample(df: DataFrame, c: int, seed: int = 0, *, center: bool = False) -> Basis:
    """From about ``c`` rows chosen by a hash of the id: an ablation of the centroids."""
    n = df.count()
    bound = min(1.0, c / n) if n else 1.0
    rows = df.where(F.pmod(F.xxhash64("vec_id", F.lit(seed)), F.lit(1 << 30)) < int(bound * (1 << 30)))
    return replace(basis_full(rows, center=center), source="sample")


def basis_of_centroids(centroids: DataFrame, *, weight: str | None = None, center: bool = False, source: str = "aggregate") -> Basis:
    """From (vec, cnt) centroids; ``weight='sqrt_count'`` makes the Gram matrix the scatter between the groups."""
    if weight not in (None, "sqrt_count"):
        raise ValueError("weight is None or 'sqrt_count'")
    return Basis.from_state(GramState.from_df(centroids, "cnt" if weight else None), source, center)


def basis_aggregate(index, level: int = 1, *, weight: str | None = None, center: bool = False) -> Basis:
    """From the centroids of the subtrees at ``level`` of an index (1: leaf pages; 0: every row)."""
    return replace(basis_of_centroids(index.centroids(level), weight=weight, center=center), source=f"aggregate level {level}")


def basis_aggregate_repacked(df: DataFrame, k: int, capacity: int, *, weight: str | None = None, center: bool = False) -> Basis:
    """From the pages of an index packed on the k coordinates that vary most now: for clusters gone stale."""
    from .index.build import build_index
    from .transforms import most_varying_dims

    return replace(basis_aggregate(build_index(df, most_varying_dims(df, k), capacity), weight=weight, center=center), source="repacked")


def basis_update(state: GramState, inserts: DataFrame | None = None, deletes: DataFrame | None = None, *, center: bool = False) -> tuple[Basis, GramState]:
    """Exact: the states of the inserted and deleted rows are added and subtracted; old rows are not read."""
    if inserts is not None:
        state = state.merge(GramState.from_df(inserts))
    if deletes is not None:
        state = state.minus(GramState.from_df(deletes))
    return Basis.from_state(state, "updated", center), state


_FOLDED = "part long, cnt long, d int, rows array<double>"


def _folded(batches: Iterator[pa.RecordBatch], r: int) -> Iterator[pa.RecordBatch]:
    """One row a task: its vectors (or the rows of other tasks) folded into at most r rows, block by block."""
    kept, cnt = None, 0
    for b in batches:
        if not b.num_rows:
            continue
        if "vec" in b.schema.names:
            blocks, cnt = [matrix(b.column("vec"), b.num_rows)], cnt + b.num_rows
        else:
            wide = kept.shape[1] if kept is not None else None
            flat = [x.values.to_numpy() for x in b.column("rows")]
            blocks, cnt = [x.reshape(-1, wide or b.column("d")[i].as_py()) for i, x in enumerate(flat)], cnt + sum(b.column("cnt").to_pylist())
        for block in blocks:
            for at in range(0, len(block), r):
                both = block[at : at + r] if kept is None else np.vstack([kept, block[at : at + r]])
                _, sigma, turn = np.linalg.svd(both, full_matrices=False)
                kept = (sigma[:, None] * turn)[:r]
    if kept is not None:
        yield pa.RecordBatch.from_arrays([pa.array([TaskContext.get().partitionId()], pa.int64()), pa.array([cnt], pa.int64()), pa.array([kept.shape[1]], pa.int32()), vectors(kept.reshape(1, -1))], names=["part", "cnt", "d", "rows"])


def basis_update_lowrank(basis: Basis, batch: DataFrame, r: int) -> Basis:
    """Approximate: the batch is folded into r kept axes, O(batch d r), by small decompositions in a tree.

    A task folds blocks of its rows into r rows with nearly the same second moments, the tasks' rows are folded alike,
    and what is left enters the basis through the residual of its axes. No d x d matrix of the batch is formed. Deletes
    are not supported.
    """
    parts = batch.select("vec").mapInArrow(lambda b: _folded(b, r), _FOLDED)
    sums = parts.repartition(SHARDS, F.pmod("part", F.lit(SHARDS))).sortWithinPartitions("part").mapInArrow(lambda b: _folded(b, r), _FOLDED).collect()
    if not sums:
        return basis
    rows = np.vstack([np.array(x.rows).reshape(-1, basis.d) for x in sums])
    count = sum(x.cnt for x in sums)
    v, s = basis.truncate(r), np.sqrt(basis.eigenvalues[:r])
    inside = rows @ v
    q, tri = np.linalg.qr((rows - inside @ v.T).T)
    small = np.block([[np.diag(s), np.zeros((r, q.shape[1]))], [inside, tri.T]])
    _, sigma, turn = np.linalg.svd(small, full_matrices=False)
    found = np.hstack([v, q]) @ turn.T[:, :r]
    rest = np.linalg.svd(found, full_matrices=True)[0][:, r:]
    values = np.concatenate([sigma[:r] ** 2, np.zeros(basis.d - r)])
    return Basis(fixed_signs(np.hstack([found, rest])), values, basis.n_points + count, int((values > 0).sum()), "lowrank", epoch=basis.epoch)
