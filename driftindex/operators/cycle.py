"""The life of an index: insert, watch, recompute, incorporate; and its replay over growing data."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, functions as F

from ..sources.datasets import sample_queries
from ..storage import written
from . import accuracy
from .basis import Basis, basis_aggregate, basis_aggregate_repacked, basis_full
from .cost import CostLedger
from .gram import GramState
from .index.build import build_index
from .index.change import delete, insert
from .index.incorporate import index_hybrid, index_rebuild, index_refit
from .index.model import Index
from .index.search import disk_reads, knn_index
from .knn import knn_exact, knn_reduced
from .monitor import Observation, Policy
from .transforms import of_basis

INCORPORATE: dict[str, Callable] = {"rebuild": index_rebuild, "refit": index_refit, "hybrid": index_hybrid}


@dataclass
class State:
    index: Index
    basis: Basis
    gram: GramState
    updates: int = 0


def begin(df: DataFrame, k: int, capacity: int, fanout: int | None = None) -> State:
    """Basis of the first rows, and an index on its first k axes."""
    basis = basis_full(df).require(k)
    return State(build_index(df, of_basis(basis, k), capacity, fanout), basis, GramState.from_df(df))


def recompute(index: Index, method: str, k: int, *, fallback: bool = True, probes: DataFrame | None = None, m: int = 21, tol: float = 0.1) -> Basis:
    """A basis from the index's rows (``full``) or centroids (``aggregate``).

    With ``fallback`` an aggregate basis that leaves axes open, or whose precision on the probes is more than ``tol``
    under that of the repacked one, gives way to repacked clusters and then to all rows.
    """
    if method == "full":
        return basis_full(index.source).require(k)
    basis = basis_aggregate(index)
    if not fallback:
        return basis.require(k)
    if probes is None:
        if basis.rank >= k:
            return basis
    else:
        exact = written(knn_exact(index.source, probes, m), "exact")
        score = lambda b: accuracy.precision(exact, knn_reduced(index.source, probes, of_basis(b, k), m)) if b.rank >= k else 0.0
        remedy = basis_aggregate_repacked(index.source, k, index.capacity)
        own, other = score(basis), score(remedy)
        if own and own >= other * (1 - tol):
            return basis
        if other:
            return remedy
    return basis_full(index.source).require(k)


def maintain(state: State, inserts: DataFrame | None, deletes: DataFrame | None, policy: Policy, *, k: int, m: int = 21, method: str = "aggregate", scheme: str = "hybrid", probes: int = 50, check: bool = False, ledger: CostLedger | None = None) -> tuple[State, bool]:
    """One round: the feed enters the index and the Gram state, the policy looks, and perhaps a new epoch follows.

    With ``check`` an aggregate basis is held against probe queries too, and gives way when it loses precision.
    """
    ledger = ledger or CostLedger()
    index, gram, updates = state.index, state.gram, state.updates
    if inserts is not None:
        index = insert(index, inserts)
        added = GramState.from_df(inserts)
        gram, updates = gram.merge(added), updates + added.cnt
    if deletes is not None:
        gone = written(index.source.join(deletes.select("vec_id"), "vec_id", "left_semi"), "gone")
        lost = GramState.from_df(gone)
        if lost.cnt:
            index = delete(index, gone)
            gram, updates = gram.minus(lost), updates + lost.cnt

    def look(index: Index, basis: Basis) -> Observation:
        value = None
        if policy.needs_precision:
            queries = written(sample_queries(index.source, probes), "probes")
            value = accuracy.precision(knn_exact(index.source, queries, m), knn_index(index, queries, m))
        return Observation(gram.cnt, updates, gram, basis, k, value)

    seen = look(index, state.basis)
    fired = policy.fires(seen)
    basis = state.basis
    if fired:
        with ledger.span("basis"):
            asked = written(sample_queries(index.source, probes), "probes") if check else None
            basis = recompute(index, method, k, probes=asked, m=m)
        with ledger.span("incorporate"):
            index = INCORPORATE[scheme](index, of_basis(basis, k))
        policy.reset(look(index, basis))
    return State(index, basis, gram, updates), fired


def replay(df: DataFrame, sizes: list[int], policy: Policy, *, k: int, capacity: int, m: int = 21, method: str = "full", scheme: str = "rebuild", queries: int = 100, workload: str = "replay", reads: bool = False, answers: dict[int, tuple[DataFrame, DataFrame]] | None = None) -> tuple[DataFrame, State]:
    """Rows enter by id up to each size; one ledger row a checkpoint, precision against the rows present then.

    ``df`` has dense ids from 0, as the derived sets do. ``answers`` keeps queries and exact answers by size, for replays
    of the same rows, queries and m by other methods.
    """
    spark, ledger = df.sparkSession, CostLedger()
    state = begin(df.where(F.col("vec_id") < sizes[0]), k, capacity)
    answers = {} if answers is None else answers
    out = []
    for at, size in enumerate(sizes):
        fired = False
        if at:
            batch = written(df.where((F.col("vec_id") >= sizes[at - 1]) & (F.col("vec_id") < size)), "batch")
            state, fired = maintain(state, batch, None, policy, k=k, m=m, method=method, scheme=scheme, ledger=ledger)
        if size not in answers:
            asked = written(sample_queries(state.index.source, queries), "queries")
            answers[size] = asked, written(knn_exact(state.index.source, asked, m), "exact")
        asked, exact = answers[size]
        found = written(knn_index(state.index, asked, m), "found")
        value = accuracy.precision(exact, found)
        if not at:
            policy.reset(Observation(state.gram.cnt, state.updates, state.gram, state.basis, k, value))
        cost = disk_reads(state.index, asked, found).agg(F.avg("reads")).first()[0] if reads else None
        out.append((workload, size, fired, state.basis.n_points, ledger.seconds["basis"], ledger.seconds["incorporate"], value, cost))
    schema = "workload string, rows long, recomputed boolean, basis_points long, basis_s double, incorporate_s double, precision double, reads double"
    return spark.createDataFrame(out, schema), state
