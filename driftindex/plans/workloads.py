"""The experiment workloads, each a function (spark, sf_dir) -> DataFrame of its curve or table."""

from __future__ import annotations

import time
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from functools import cached_property, partial

import numpy as np
import pyarrow as pa
from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession, functions as F

from ..operators import accuracy, cycle
from ..operators.basis import Basis, basis_aggregate, basis_aggregate_repacked, basis_full, basis_sample, basis_stale
from ..operators.cost import CostLedger, expected_points, radius_growth
from ..operators.gram import GramState
from ..operators.index.audit import shape_stats
from ..operators.index.build import build_index, page_capacity
from ..operators.index.change import build_dynamic, insert
from ..operators.index.model import Index
from ..operators.index.incorporate import index_hybrid, index_rebuild, index_refit
from ..operators.index.search import disk_reads, knn_index, node_reads, nodes_read
from ..operators.knn import knn_exact, knn_reduced, range_exact, range_reduced
from ..operators.monitor import EveryCheckpoint, GrowthFactor, Never, PrecisionDrop, VarianceShareDrop
from ..operators.transforms import LinearMap, fourier, keep_dims, most_varying_dims, of_basis
from ..functions.vectors import matrix
from ..sources import datasets as D
from ..storage import written

M = 21
CURVE = [1, 6, 11, 16, 21]
PRECISION = "dataset string, method string, k int, m int, points long, precision double"


class Trial:
    """One vector set with queries and their exact answers, written once, the answers where they are asked for. Queries: 2,000, or all rows of a smaller set."""

    def __init__(self, df: DataFrame, queries: int = 2000, m: int = M):
        self.df, self.m = written(df, "vectors"), m
        self.queries = written(D.sample_queries(self.df, queries), "queries")

    @cached_property
    def exact(self) -> DataFrame:
        return written(knn_exact(self.df, self.queries, self.m), "exact")

    def found(self, to: LinearMap) -> DataFrame:
        return knn_reduced(self.df, self.queries, to, self.m)

    def precision(self, to: LinearMap) -> float:
        return round(accuracy.precision(self.exact, self.found(to)), 6)

    def curve(self, to: LinearMap, ms: list[int] | None = None) -> dict[int, float]:
        return {r.m: round(r.precision, 6) for r in accuracy.precision_by_m(self.exact, self.found(to), ms or CURVE).collect()}


def side_by_side(calls: list[Callable[[], object]], at_once: int = 4) -> list:
    """What the calls give, in their order: their many small jobs share the cluster instead of waiting for each other."""
    with ThreadPoolExecutor(at_once) as pool:
        return [done.result() for done in [pool.submit(inheritable_thread_target(call)) for call in calls]]


def give_back(spark: SparkSession) -> None:
    """Hundreds of small plans let the driver's heap grow to its limit beside Python's memory: what they left is freed, outside of what is timed."""
    spark.sparkContext._jvm.System.gc()
    pa.default_memory_pool().release_unused()


#: Sets of the published sizes and dimensions: rows, dimensions.
PUBLISHED = {"texture": (26_000, 48), "colour": (18_000, 256), "large colour": (144_000, 256)}


def share_of(spark: SparkSession, sf_dir: str) -> float:
    """The part of the published sizes that a workload runs at: all at 600,000 line items (0.1) and beyond, an eighth at least."""
    return min(1.0, max(1 / 8, D.read(spark, sf_dir, "lineitem").count() / 600_000))


class Published(Trial):
    """A generated set of a published size, its bases, and the index as the experiments have it before a recomputation."""

    def __init__(self, spark: SparkSession, sf_dir: str, name: str, first: float = 1 / 8):
        rows, d = PUBLISHED[name]
        self.name, self.n = name, int(rows * share_of(spark, sf_dir))
        self.first = int(self.n * first)
        super().__init__(D.clustered(spark, self.n, d, first=self.first), max(200, self.n // 13 if name == "texture" else self.n // 9) if self.n < rows else 2000)
        self.indexes: dict[int, Index] = {}

    @cached_property
    def full(self) -> Basis:
        return basis_full(self.df)

    @cached_property
    def stale(self) -> Basis:
        return basis_stale(self.df, rows=self.first)

    def index(self, k: int) -> Index:
        """Begun on the first rows by their basis, grown by inserting the others, with pages of 8 KB."""
        if k not in self.indexes:
            to = of_basis(self.stale, k)
            begun = build_index(self.df.where(F.col("vec_id") < self.first), to, page_capacity(k))
            self.indexes[k] = insert(begun, self.df.where(F.col("vec_id") >= self.first))
        return self.indexes[k]

    def grown(self, ks: tuple[int, ...]) -> dict[int, Index]:
        """The indexes for these k, those not made yet grown side by side."""
        self.stale  # noqa: B018  before the threads ask for it
        return dict(zip(ks, side_by_side([partial(self.index, k) for k in ks]), strict=True))


def published(spark: SparkSession, sf_dir: str, name: str, first: float = 1 / 8) -> Published:
    """Made once a session: several workloads look at the same set and indexes."""
    held = spark.sparkContext.__dict__.setdefault("_driftindex_published", {})
    key = (sf_dir, name, first)
    if key not in held:
        held[key] = Published(spark, sf_dir, name, first)
    return held[key]


def _frame(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame(rows, PRECISION)


def stale_index(trial: Trial, k: int, capacity: int, fanout: int | None = None):
    """The index as it stands before a recomputation: all rows in the coordinates of the first eighth's basis."""
    stale = basis_stale(trial.df)
    return build_index(trial.df, of_basis(stale, k), capacity, fanout), stale


def w1_svd_vs_fourier(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = []
    for name, df, ks in (("doc_char48", D.doc_char48(spark, sf_dir), (8, 12, 20)), ("vec_decay", D.vec_decay(spark, sf_dir), (8, 12)), ("doc_hist256", D.doc_hist256(spark, sf_dir), (32, 64))):
        trial = Trial(df)
        full = basis_full(trial.df)
        for k in ks:
            rows.append((name, "full", k, M, full.n_points, trial.precision(of_basis(full, k))))
            for pick in ("variance", "energy"):
                rows.append((name, f"fourier {pick}", k, M, 0, trial.precision(fourier(trial.df, k, pick))))
    return _frame(spark, rows)


GROWTH = "dataset string, rows long, stale double, recomputed double, fired boolean"


def growth(spark: SparkSession, name: str, df: DataFrame, k: int, sizes: list[int], policy, queries: int = 2000) -> DataFrame:
    """Precision of the first basis and of the policy's while rows enter by id; states are added, not rescanned."""
    df = written(df.withColumn("place", F.col("vec_id")), "vectors")
    first = GramState.from_df(df.where(F.col("place") < sizes[0]))
    stale = Basis.from_state(first, "stale")
    state, kept, out = first, stale, []
    from ..operators.monitor import Observation

    for at, size in enumerate(sizes):
        here = df.where(F.col("place") < size)
        if at:
            state = state.merge(GramState.from_df(df.where((F.col("place") >= sizes[at - 1]) & (F.col("place") < size))))
        seen = Observation(state.cnt, state.cnt, state, kept, k)
        fired = bool(at) and policy.fires(seen)
        if fired:
            kept = Basis.from_state(state, "full")
        if fired or not at:
            policy.reset(Observation(state.cnt, state.cnt, state, kept, k))
        asked = written(D.sample_queries(here, queries), "queries")
        exact = written(knn_exact(here, asked, M), "exact")
        value = lambda b: round(accuracy.precision(exact, knn_reduced(here, asked, of_basis(b, k), M)), 6)  # noqa: E731, B023
        out.append((name, size, value(stale), value(kept), fired))
    return spark.createDataFrame(out, GROWTH)


def _checkpoints(n: int, first: int = 64) -> list[int]:
    return [max(n * i // first, 1) for i in (1, 2, 4, 8, 16, 32, 64) if i <= first]


def w2_growth_stale_vs_fresh(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Precision while a set grows 64-fold: the first basis against one recomputed at every checkpoint. The last is a control without drift."""
    trial = published(spark, sf_dir, "texture", 1 / 64)
    out = growth(spark, "texture", trial.df, 12, _checkpoints(trial.n), EveryCheckpoint())
    for name, df, k, first in (("vec_drift", D.vec_drift(spark, sf_dir), 12, 16), ("doc_char48", D.doc_char48(spark, sf_dir), 12, 16)):
        out = out.unionByName(growth(spark, name, df, k, [max(df.count() * i // first, 1) for i in (1, 2, 4, 8, 16)], EveryCheckpoint()))
    return out


def w3_growth_two_recomputes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Recomputed twice, when the set has grown 8-fold and 64-fold."""
    trial = published(spark, sf_dir, "texture", 1 / 64)
    return growth(spark, "texture", trial.df, 12, _checkpoints(trial.n), GrowthFactor((8, 64)))


POINTS = "dataset string, k int, capacity int, model_points long, points long, full_points long, access_full_s double, access_aggregate_s double, svd_full_s double, svd_aggregate_s double, svd_ratio double"


def _svd_seconds(x: np.ndarray, runs: int = 3) -> float:
    """Least of a few decompositions of the points themselves, on one core or more, without data access."""
    best = float("inf")
    for _ in range(runs):
        began = time.perf_counter()
        np.linalg.svd(x, full_matrices=False)
        best = min(best, time.perf_counter() - began)
    return best


def _block(df: DataFrame) -> tuple[np.ndarray, float]:
    """The vectors as one block, and the seconds it took to get them: for the published sizes only."""
    began = time.perf_counter()
    rows = df.select("vec").toArrow()
    return matrix(rows.column("vec"), rows.num_rows), time.perf_counter() - began


def _points(spark: SparkSession, sf_dir: str, name: str, ks: tuple[int, ...]) -> DataFrame:
    """Points used, and the seconds of access and decomposition apart, for all rows and for the leaves' centroids."""
    trial, rows = published(spark, sf_dir, name), []
    x, access = _block(trial.df)
    full = _svd_seconds(x)
    for k in ks:
        c, fetch = _block(trial.index(k).centroids(1))
        seconds = _svd_seconds(c)
        rows.append((name, k, page_capacity(k), expected_points(trial.n, k), len(c), len(x), access, fetch, full, seconds, full / seconds))
    return spark.createDataFrame(rows, POINTS)


TEXTURE_K, COLOUR_K, DRIFT_K = (8, 12, 16, 20), (16, 32, 48, 64), (4, 8, 12)


def w4_points_by_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _points(spark, sf_dir, "texture", TEXTURE_K)


def w5_points_by_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _points(spark, sf_dir, "colour", COLOUR_K)


def _methods(trial: Published, k: int) -> list[tuple[str, LinearMap, int]]:
    found = [trial.full, basis_aggregate(trial.index(k)), trial.stale]
    return [*((b.source, of_basis(b, k), b.n_points) for b in found if b.rank >= k), ("fourier variance", fourier(trial.df, k), 0)]


def _by_m(spark: SparkSession, sf_dir: str, name: str, k: int) -> DataFrame:
    trial = published(spark, sf_dir, name)
    return _frame(spark, [(name, method, k, m, points, p) for method, to, points in _methods(trial, k) for m, p in trial.curve(to).items()])


def _by_k(spark: SparkSession, sf_dir: str, name: str, ks: tuple[int, ...]) -> DataFrame:
    trial = published(spark, sf_dir, name)
    return _frame(spark, [(name, method, k, M, points, trial.precision(to)) for k in ks for method, to, points in _methods(trial, k)])


def w4_precision_by_m(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _by_m(spark, sf_dir, "texture", 12)


def w4_precision_by_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _by_k(spark, sf_dir, "texture", TEXTURE_K)


def w5_precision_by_m(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _by_m(spark, sf_dir, "colour", 32)


def w5_precision_by_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _by_k(spark, sf_dir, "colour", COLOUR_K)


def w6_levels(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Centroids one and two levels above the leaves: the coarser, the less precise. The large set, and two small ones on small pages."""
    trial, rows = published(spark, sf_dir, "large colour"), []
    for k in (16, 32, 64):
        index = trial.index(k)
        for basis in (trial.full, basis_aggregate(index, 1), basis_aggregate(index, 2)):
            if basis.rank >= k:
                rows.append((trial.name, basis.source, k, M, basis.n_points, trial.precision(of_basis(basis, k))))
    for name, df, ks in (("vec_drift", D.vec_drift(spark, sf_dir), (4, 8)), ("doc_char48", D.doc_char48(spark, sf_dir), (8, 12))):
        small = Trial(df)
        full = basis_full(small.df)
        for k in ks:
            index, _ = stale_index(small, k, 4, 4)
            for basis in (full, basis_aggregate(index, 1), basis_aggregate(index, 2)):
                if basis.rank >= k:
                    rows.append((name, basis.source, k, M, basis.n_points, small.precision(of_basis(basis, k))))
    return _frame(spark, rows)


def _synthetic(spark: SparkSession, sf_dir: str) -> tuple[Trial, Basis, Basis]:
    """40,000 rows of 100 dimensions at the published size, the first eighth with the same spread in all."""
    trial = Trial(D.synthetic100(spark, int(40_000 * share_of(spark, sf_dir))), 500)
    return trial, basis_full(trial.df), basis_stale(trial.df)


def w7_synthetic(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Precision by neighbours asked for at k = 20, and by k at 21 neighbours."""
    trial, full, stale = _synthetic(spark, sf_dir)
    rows = []
    for k in (12, 16, 20, 24, 32):
        index = build_index(trial.df, of_basis(stale, k), 16)
        for basis in (full, basis_aggregate(index), stale):
            rows += [("synthetic100", basis.source, k, m, basis.n_points, p) for m, p in trial.curve(of_basis(basis, k), CURVE if k == 20 else [M]).items()]
        rows += [("synthetic100", "fourier variance", k, m, 0, p) for m, p in trial.curve(fourier(trial.df, k), CURVE if k == 20 else [M]).items()]
    return _frame(spark, rows)


def w7_remedy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Clusters gone stale mislead the aggregate basis; packing on the dimensions that vary most now restores it."""
    trial, full, stale = _synthetic(spark, sf_dir)
    index = build_index(trial.df, of_basis(stale, 20), 16)
    found = [full, basis_aggregate(index), basis_aggregate_repacked(trial.df, 20, 16), basis_sample(trial.df, index.nodes.where("level = 1").count()), stale]
    return _frame(spark, [("synthetic100", b.source, 20, M, b.n_points, trial.precision(of_basis(b, 20))) for b in found])


INCORPORATION = "dataset string, scheme string, k int, incorporate_s double, query_ms double, node_reads double, disk_reads double, radius_growth double, precision double"


def _schemes() -> list[tuple[str, Callable]]:
    return [
        ("rebuild insert", lambda index, to: index_rebuild(index, to, "insert")), ("rebuild pack", index_rebuild), ("refit", index_refit),
        ("hybrid", index_hybrid), ("hybrid by memory", lambda index, to: index_hybrid(index, to, None, mem_bytes=64 << 10)),
    ]


def _incorporation(trial: Trial, name: str, full: Basis, indexes: dict[int, Index]) -> list[tuple]:
    """Schemes and searches are timed one by one; what is not timed follows, several at a time."""
    timed, asked = [], trial.queries.count()
    for k, index in indexes.items():
        for scheme, run in _schemes():
            ledger = CostLedger()
            with ledger.span("incorporate"):
                after = run(index, of_basis(full, k))
            with ledger.span("query"):
                found = written(knn_index(after, trial.queries, M), "found")
            timed.append((k, scheme, after, found, ledger.seconds))
            give_back(after.spark)
    exact, mean = trial.exact, lambda df, c: df.agg(F.avg(c)).first()[0]
    radius = lambda index: mean(index.nodes.where("level = 1"), "radius")
    before = dict(zip(indexes, side_by_side([partial(radius, index) for index in indexes.values()]), strict=True))

    def measured(k: int, scheme: str, after: Index, found: DataFrame, seconds: dict[str, float]) -> tuple:
        seen = written(nodes_read(after, trial.queries, found), "seen")
        reads, disk = (mean(f(after, trial.queries, found, seen=seen), "reads") for f in (node_reads, disk_reads))
        row = name, scheme, k, seconds["incorporate"], 1000 * seconds["query"] / asked, reads, disk, radius(after) / before[k], round(accuracy.precision(exact, found), 6)
        give_back(after.spark)
        return row

    return side_by_side([partial(measured, *one) for one in timed])


def w8_incorporation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All schemes by k, on the texture set with pages of 8 KB and on the drifting set with small pages. Queries run as one batch."""
    trial = published(spark, sf_dir, "texture")
    rows = _incorporation(trial, "texture", trial.full, trial.grown(TEXTURE_K))
    drift = Trial(D.vec_drift(spark, sf_dir))
    stale = basis_stale(drift.df)
    grown = side_by_side([partial(build_index, drift.df, of_basis(stale, k), 8) for k in DRIFT_K])
    rows += _incorporation(drift, "vec_drift", basis_full(drift.df), dict(zip(DRIFT_K, grown, strict=True)))
    return spark.createDataFrame(rows, INCORPORATION)


def w8_colour(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same on the colour set at k = 32."""
    trial = published(spark, sf_dir, "colour")
    return spark.createDataFrame(_incorporation(trial, "colour", trial.full, {32: trial.index(32)}), INCORPORATION)


def w9_two_cycles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two recomputations while the large set grows 48-fold: aggregate bases with the hybrid scheme, against full bases with
    rebuilds, and against none."""
    trial = published(spark, sf_dir, "large colour", 1 / 48)
    sizes, out = [trial.n // 48, trial.n // 8, trial.n], None
    answers: dict[int, tuple[DataFrame, DataFrame]] = {}
    for method, scheme, policy in (("aggregate", "hybrid", GrowthFactor((6, 48))), ("full", "rebuild", GrowthFactor((6, 48))), ("none", "refit", Never())):
        rows, _ = cycle.replay(trial.df, sizes, policy, k=32, capacity=page_capacity(32), method=method, scheme=scheme, queries=500, workload=f"{method} + {scheme}", reads=True, answers=answers)
        out = rows if out is None else out.unionByName(rows)
    return out


def w10_five_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Neighbours of A kept by x, by y, and of all points by the rotated axis."""
    trial = Trial(D.points(spark, D.FIVE_POINTS), 5, 2)
    trial.exact = written(knn_exact(trial.df, trial.queries, 2, exclude_self=True), "exact")
    rows = []
    for name, to in (("x", keep_dims([0], 2)), ("y", keep_dims([1], 2)), ("axis", of_basis(basis_full(trial.df), 1))):
        found = knn_reduced(trial.df, trial.queries, to, 2, exclude_self=True)
        rows += [(name, chr(r.query_id), round(r.precision, 6)) for r in accuracy.precision_per_query(trial.exact, found).collect()]
    return spark.createDataFrame(rows, "coordinate string, point string, precision double")


def w10_nine_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """First axes of the line items' two measures and of the centroids of their suppliers, and the angle between them."""
    items = D.line_pair_by_supplier(spark, sf_dir)
    centroids = items.groupBy("l_suppkey").agg(*(F.avg(F.get("vec", F.lit(i))).alias(c) for i, c in enumerate("xy")))
    all_items, middles = basis_full(items.select("vec_id", "vec")), basis_full(centroids.select(F.col("l_suppkey").alias("vec_id"), F.array("x", "y").alias("vec")))
    angle = float(np.degrees(all_items.principal_angles(middles, 1)[0]))
    return spark.createDataFrame([(b, round(float(x), 4), round(float(y), 4), round(angle, 2)) for b, (x, y) in (("line items", all_items.axes[:, 0]), ("supplier centroids", middles.axes[:, 0]))], "source string, x double, y double, degrees double")


def w11_insert_delete(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A sliding window: a batch enters, the oldest rows leave, and the policy watches the share of variance."""
    df = written(D.vec_drift(spark, sf_dir), "vectors")
    n = df.count()
    eighth = n // 8
    state = cycle.begin(df.where(F.col("vec_id") < 2 * eighth), 4, 8)
    policy = VarianceShareDrop(0.05)
    policy.reset(cycle.Observation(state.gram.cnt, 0, state.gram, state.basis, 4))
    rows = []
    for step in range(2, 5):
        inserts = df.where((F.col("vec_id") >= step * eighth) & (F.col("vec_id") < (step + 1) * eighth))
        deletes = df.where((F.col("vec_id") >= (step - 2) * eighth) & (F.col("vec_id") < (step - 1) * eighth))
        state, fired = cycle.maintain(state, written(inserts, "in"), written(deletes, "out"), policy, k=4, check=True)
        rows.append((step - 1, state.gram.cnt, fired, round(state.gram.share(state.basis.truncate(4), True), 6), state.index.height))
    return spark.createDataFrame(rows, "step int, rows long, recomputed boolean, share double, height int")


def w11_stream_monitor(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Energy on the first axes of the users' activity, kept by a stateful stream over their vectors."""
    from ..storage import new_path
    from ..streaming import feed

    users = written(D.user_activity(D.read(spark, sf_dir, "events")), "users")
    axes = basis_full(users).truncate(8)
    path = new_path(spark, "feed")
    users.select(F.lit("insert").alias("op"), "vec_id", "vec").write.parquet(path)
    updates = feed.run_to_end(feed.energy_monitor(feed.read_feed(spark, path, "op string, vec_id long, vec array<double>"), axes), "monitor", "update")
    return feed.latest(updates, "shard").agg(F.sum("cnt").alias("users"), F.round(F.sum("kept") / F.sum("total"), 9).alias("share"))


def w12_range_precision_recall(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Range queries at the median distance of the last neighbour: precision and recall part here."""
    trial = Trial(D.doc_char48(spark, sf_dir))
    eps = trial.exact.where(F.col("rank") == M).agg(F.percentile_approx("dist", 0.5)).first()[0]
    exact = written(range_exact(trial.df, trial.queries, eps), "exact")
    full, rows = basis_full(trial.df), []
    for name, to in (("full", of_basis(full, 12)), ("fourier variance", fourier(trial.df, 12)), ("most varying", most_varying_dims(trial.df, 12))):
        found = written(range_reduced(trial.df, trial.queries, to, eps), "found")
        rows.append((name, 12, round(accuracy.precision(exact, found), 6), round(accuracy.recall(exact, found), 6)))
    return spark.createDataFrame(rows, "method string, k int, precision double, recall double")


def w13_line_basis(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A basis over every line item: one scan."""
    basis = basis_full(D.line_num4(spark, sf_dir))
    return basis.to_df(spark).select("axis", F.round("eigenvalue", 4).alias("eigenvalue"), "n_points", "rank")


def trigger_trace(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Which policies fire at which sizes of the drifting set."""
    df = written(D.vec_drift(spark, sf_dir), "vectors")
    n = df.count()
    sizes, k = [n // 8, n // 4, n // 2, n], 8
    out = []
    for name, policy in (("never", Never()), ("every", EveryCheckpoint()), ("growth", GrowthFactor((2, 8))), ("share 5 %", VarianceShareDrop(0.05)), ("precision 10 %", PrecisionDrop(0.1))):
        state = GramState.from_df(df.where(F.col("vec_id") < sizes[0]))
        basis = Basis.from_state(state, "full")
        for at, size in enumerate(sizes):
            here = df.where(F.col("vec_id") < size)
            state = GramState.from_df(here) if at else state
            value = None
            if policy.needs_precision:
                asked = written(D.sample_queries(here, 2000), "queries")
                value = accuracy.precision(knn_exact(here, asked, M), knn_reduced(here, asked, of_basis(basis, k), M))
            seen = cycle.Observation(state.cnt, state.cnt, state, basis, k, value)
            fired = bool(at) and policy.fires(seen)
            if fired:
                basis = Basis.from_state(state, "full")
                if policy.needs_precision:
                    value = accuracy.precision(knn_exact(here, asked, M), knn_reduced(here, asked, of_basis(basis, k), M))
            if fired or not at:
                policy.reset(cycle.Observation(state.cnt, state.cnt, state, basis, k, value))
            out.append((name, size, fired))
    return spark.createDataFrame(out, "policy string, rows long, fired boolean")


def radius_growth_after_refit(spark: SparkSession, sf_dir: str) -> DataFrame:
    trial = Trial(D.vec_drift(spark, sf_dir), 1)  # no search is measured here
    index, _ = stale_index(trial, 4, 8)
    return radius_growth(index, index_refit(index, of_basis(basis_full(trial.df), 4)))


def grown_index_shape(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Shape of an index begun on an eighth and grown by inserts, as the experiments build it."""
    df = written(D.vec_drift(spark, sf_dir), "vectors")
    first = written(D.initial_slice(df), "first")
    return shape_stats(build_dynamic(df, first, of_basis(basis_full(first), 8), 16))


WORKLOADS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f
    for f in (
        w1_svd_vs_fourier, w2_growth_stale_vs_fresh, w3_growth_two_recomputes, w4_points_by_k, w4_precision_by_m, w4_precision_by_k,
        w5_points_by_k, w5_precision_by_m, w5_precision_by_k, w6_levels, w7_synthetic, w7_remedy, w8_incorporation, w8_colour, w9_two_cycles,
        w10_five_points, w10_nine_points, w11_insert_delete, w11_stream_monitor, w12_range_precision_recall, w13_line_basis,
        trigger_trace, radius_growth_after_refit, grown_index_shape,
    )
}
