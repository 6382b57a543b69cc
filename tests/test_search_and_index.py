import numpy as np
import pytest
from pyspark.sql import functions as F

from driftindex.functions import vectors as V
from driftindex.operators import accuracy, knn as K, transforms as T
from driftindex.operators.basis import basis_aggregate, basis_aggregate_repacked, basis_full, basis_stale
from driftindex.operators.index import build, change, incorporate, search
from driftindex.operators.index.audit import audit, shape_stats
from driftindex.sources import datasets as D
from driftindex.sources.tables import load_epoch, publish_epoch
from driftindex.storage import written


def frame(spark, x):
    return spark.createDataFrame([(i, [float(v) for v in row]) for i, row in enumerate(x)], "vec_id long, vec array<double>")


def queries_of(df, n):
    return D.sample_queries(df, n)


def brute(x, asked, m, skip=False):
    out = {}
    for q in asked:
        d = np.sqrt(((x - x[q]) ** 2).sum(1))
        ids = [int(i) for i in np.lexsort((np.arange(len(x)), d)) if not (skip and i == q)]
        out[q] = ids[:m]
    return out


def lists(df):
    out = {}
    for r in df.orderBy("query_id", "rank").collect():
        out.setdefault(r.query_id, []).append(r.vec_id)
    return out


def sound(index):
    return audit(index).where("violations > 0").collect() == []


@pytest.fixture(scope="module")
def rows():
    rng = np.random.default_rng(3)
    x = rng.normal(size=(220, 6)) * [3, 2, 1, 1, 0.5, 0.2]
    x[50:60] = x[40:50]  # equal vectors: ties by id
    return x


@pytest.fixture(scope="module")
def df(spark, rows):
    return written(frame(spark, rows), "rows")


@pytest.fixture(scope="module")
def index(df):
    return build.build_index(df, T.of_basis(basis_full(df), 3), 8, 5)


# -- scans -----------------------------------------------------------------------------------------
@pytest.mark.parametrize("impl", ["arrow", "native"])
@pytest.mark.parametrize("skip", [False, True])
def test_exact_search_with_ties(df, rows, impl, skip):
    q = queries_of(df, 30)
    asked = [r.query_id for r in q.collect()]
    assert lists(K.knn_exact(df, q, 7, exclude_self=skip, impl=impl)) == brute(rows, asked, 7, skip)


def test_more_neighbours_than_rows(df):
    few = df.where("vec_id < 4")
    assert K.knn_exact(few, queries_of(few, 2), 9).count() == 8
    assert K.knn_exact(few.limit(0), queries_of(few, 2), 9).count() == 0


def test_metrics_agree(df):
    q = queries_of(df, 5)
    for metric in K.METRICS:
        a = K.knn_exact(df, q, 4, metric=metric).collect()
        b = K.knn_exact(df, q, 4, metric=metric, impl="native").collect()
        assert np.allclose(sorted(r.dist for r in a), sorted(r.dist for r in b), atol=1e-9)
    with pytest.raises(ValueError):
        K.knn_exact(df, q, 4, metric="angle")


def test_quadratic_metric(df, rows):
    form = np.diag([2.0, 1, 1, 0.5, 1, 1]) + 0.1
    q = queries_of(df, 5)
    a, b = (K.knn_exact(df, q, 4, metric="quadratic", form=form, impl=impl).orderBy("query_id", "rank").collect() for impl in ("arrow", "native"))
    assert np.allclose([r.dist for r in a], [r.dist for r in b])
    for r in a:
        gap = rows[r.query_id] - rows[r.vec_id]
        assert r.dist == pytest.approx((gap @ form @ gap) ** 0.5)
    with pytest.raises(ValueError):
        K.knn_exact(df, q, 4, metric="quadratic")


def test_too_many_queries_raise(df, monkeypatch):
    monkeypatch.setattr(K, "QUERY_CELLS", 30)
    with pytest.raises(ValueError, match="too many"):
        K.knn_exact(df, queries_of(df, 6), 3)
    assert K.knn_exact(df, queries_of(df, 5), 3).count() == 15
    line = df.select("vec_id", F.slice("vec", 1, 1).alias("vec"))
    with pytest.raises(ValueError, match="too many"):
        K.knn_exact(line, queries_of(line, 31), 1)


def test_quadratic_form(spark):
    pair = spark.createDataFrame([([1.0, 2.0], [0.0, 0.0])], "a array<double>, b array<double>")
    assert pair.select(V.vec_quadratic("a", "b", np.array([[2.0, 0.5], [0.5, 1.0]]))).first()[0] == pytest.approx(8**0.5)


# -- packing ---------------------------------------------------------------------------------------
def test_split_sizes():
    assert [build.split_size(n, 10) for n in (15, 20, 21, 25, 30, 34, 35, 50)] == [7, 10, 10, 10, 20, 20, 20, 30]
    for b in range(2, 30):
        for n in range(b + 1, 200):
            assert 0 < build.split_size(n, b) < n


@pytest.mark.parametrize("n", [1, 5, 8, 9, 16, 17, 33, 100, 241])
def test_pages_are_as_few_as_can_be(n):
    z = np.random.default_rng(n).normal(size=(n, 3))
    pages = build.pack_local(z, np.arange(n), 8)
    sizes = np.bincount(pages)
    assert sizes.max() <= 8 and len(sizes) == -(-n // 8)


def test_page_capacity():
    assert (build.page_capacity(12), build.page_capacity(32)) == (120, 55)


def test_distributed_cuts(df):
    cut = build.build_index(df, T.keep_dims([0, 1], 6), 8, local_rows=40)
    assert sound(cut) and shape_stats(cut).where("level = 1").first().nodes <= 40


def test_cut_trees_place_rows_evenly():
    rng = np.random.default_rng(2)
    z, ids = rng.normal(size=(4000, 3)), np.arange(4000)
    z[:1500] = 1.0  # equal rows are cut by their ids
    part = build.placed_by(build.cut_tree(z, ids, 16), z, ids)
    sizes = np.bincount(part, minlength=16)
    assert len(sizes) == 16 and sizes.max() < 700
    same = np.ones((1000, 2))
    sizes = np.bincount(build.placed_by(build.cut_tree(same, np.arange(1000), 4), same, np.arange(1000)))
    assert len(sizes) == 4 and sizes.max() < 350


def test_more_parts_than_four_thousand(spark):
    """Node numbers of different levels never meet, however many parts there are."""
    rng = np.random.default_rng(4)
    many = build.build_index(frame(spark, rng.normal(size=(6000, 2))), T.keep_dims([0, 1], 2), 8, local_rows=1)
    assert many.nodes.where("level = 1").count() > 4096 and sound(many)


def test_a_batch_reads_the_buckets_it_touches(spark):
    """The entries that an insert reads do not grow with the set."""
    rng = np.random.default_rng(5)
    read = []
    for n in (400, 1600):
        x = rng.normal(size=(n, 2)) * 10
        index = build.build_index(frame(spark, x), T.keep_dims([0, 1], 2), 8, local_rows=50, bucket_rows=50)
        assert len(index.store.paths) >= n // 60
        seen = []
        of = index.store.of
        index.store.of = lambda buckets, of=of, seen=seen: seen.append(list(buckets)) or of(seen[-1])
        batch = spark.createDataFrame([(10_000 + i, [float(v) for v in x[7] + 0.01 * i]) for i in range(3)], "vec_id long, vec array<double>")
        grown = change.insert(index, batch)
        read.append(sum(of(b).count() for b in seen))
        index.store.of = of
        assert sound(grown) and grown.entries.count() == n + 3 and grown.source.count() == n + 3
        fresh = sum(p not in sum(index.store.paths.values(), ()) for p in sum(grown.store.paths.values(), ()))
        assert fresh <= 3
    assert max(read) <= 150


def test_batches_and_their_sums(spark, df):
    """Sums kept over inserts and deletes equal a scan; ids that left may come back."""
    index = build.build_index(df.where("vec_id < 100"), T.keep_dims([0, 1, 2], 6), 8, 5, local_rows=30, bucket_rows=30)
    index.leaf_sums()
    index = change.insert(index, df.where("vec_id >= 100 AND vec_id < 130"))
    index = change.delete(index, df.where("vec_id % 7 = 0"))
    index = change.insert(index, df.where("vec_id = 7 OR vec_id = 14"))
    for level in (1, 2):
        kept = {r.node_id: (r.cnt, r.vec) for r in index.centroids(level).collect()}
        for r in index.centroids_by_scan(level).collect():
            assert kept[r.node_id][0] == r.cnt and np.allclose(kept[r.node_id][1], r.vec)
    left = {i for i in range(130) if i % 7} | {7, 14}
    assert {r.vec_id for r in index.source.collect()} == {r.vec_id for r in index.entries.collect()} == left
    assert sound(index)


def test_equal_rows_and_one_row(spark):
    same = build.build_index(frame(spark, [[1.0, 2.0]] * 30), T.keep_dims([0, 1], 2), 4, local_rows=10)
    assert sound(same)
    one = build.build_index(frame(spark, [[1.0, 2.0]]), T.keep_dims([0], 2), 4)
    assert sound(one) and one.height == 1
    assert lists(search.knn_index(one, queries_of(one.source, 1), 3)) == {0: [0]}
    with pytest.raises(ValueError):
        build.build_index(one.source.limit(0), T.keep_dims([0], 2), 4)


# -- index search ----------------------------------------------------------------------------------
@pytest.mark.parametrize("kind", ["sphere", "box", "both"])
@pytest.mark.parametrize("skip", [False, True])
def test_index_search_equals_a_scan(df, index, kind, skip):
    q = queries_of(df, 25)
    want = K.knn_reduced(df, q, index.to, 6, exclude_self=skip)
    assert lists(search.knn_index(index, q, 6, exclude_self=skip, kind=kind)) == lists(want)


def test_index_search_beyond_its_rows(df, index):
    assert search.knn_index(index, queries_of(df, 3), 500).count() == 3 * 220


def test_one_dimensional_intervals(df):
    line = build.build_index(df, T.keep_dims([0], 6), 8)
    q = queries_of(df, 10)
    assert lists(search.knn_index(line, q, 4, kind="box")) == lists(K.knn_reduced(df, q, line.to, 4))


def test_range_and_refined_search(df, rows, index):
    q = queries_of(df, 20)
    pairs = lambda f: {(r.query_id, r.vec_id) for r in f.collect()}
    assert pairs(search.range_index(index, q, 1.1)) == pairs(K.range_reduced(df, q, index.to, 1.1))
    asked = [r.query_id for r in q.collect()]
    assert lists(search.knn_refine(index, q, 6)) == brute(rows, asked, 6)
    assert lists(search.knn_refine(index, q, 6, exclude_self=True)) == brute(rows, asked, 6, True)


def test_self_join(df, index):
    got = search.knn_self(index, 2)
    assert got.count() == 440 and got.where("query_id = vec_id").isEmpty()


def test_reads(df, index):
    q = written(queries_of(df, 10), "q")
    found = written(search.knn_index(index, q, 5), "found")
    reads = search.node_reads(index, q, found)
    all_nodes = index.nodes.count()
    disk = {r.query_id: r.reads for r in search.disk_reads(index, q, found).collect()}
    for r in reads.collect():
        assert index.height <= r.reads <= all_nodes and disk[r.query_id] <= r.reads - 1
    assert search.disk_reads(index, q, found, cache_share=1.0).agg(F.sum("reads")).first()[0] == 0
    # the least that any order of reading can open, counted by hand
    qz = {r.query_id: np.array(r.qvec) for r in K.reduced_queries(q, index.to).collect()}
    last = {r.query_id: r.d for r in found.groupBy("query_id").agg(F.max("dist").alias("d")).collect()}
    nodes = index.nodes.collect()
    for r in reads.collect():
        near = [max(0.0, np.linalg.norm(qz[r.query_id] - np.array(n.center)) - n.radius) <= last[r.query_id] * search.SLACK for n in nodes]
        assert r.reads == sum(near)


# -- change ----------------------------------------------------------------------------------------
def test_insert_and_delete(df, rows):
    half = build.build_index(df.where("vec_id < 100"), T.of_basis(basis_full(df), 3), 8, 5)
    grown = change.insert(half, df.where("vec_id >= 100"))
    assert sound(grown) and grown.entries.count() == 220
    q = queries_of(df, 15)
    assert lists(search.knn_index(grown, q, 6)) == lists(K.knn_reduced(df, q, grown.to, 6))
    shrunk = change.delete(grown, df.where("vec_id % 3 = 0"))
    left = df.where("vec_id % 3 <> 0")
    assert sound(shrunk) and shrunk.entries.count() == left.count()
    assert lists(search.knn_index(shrunk, queries_of(left, 9), 5)) == lists(K.knn_reduced(left, queries_of(left, 9), grown.to, 5))
    fill = shrunk.nodes.where("level = 1").agg(F.min("cnt")).first()[0]
    assert fill >= 3


def test_descent_by_joins_equals_memory(df, index):
    z = T.project(df, index.to).select("vec_id", "z").limit(50)
    place = lambda limit: {r.vec_id: r.leaf_id for r in change.nearest_leaf(index, z, limit).collect()}
    assert place(100_000) == place(0)


def test_growth_from_a_single_page(df):
    tiny = build.build_index(df.where("vec_id < 3"), T.keep_dims([0, 1], 6), 4, 3)
    grown = change.insert(tiny, df.where("vec_id >= 3 AND vec_id < 60"))
    assert sound(grown) and grown.height >= 3


def test_splits_keep_the_minimum():
    z = np.random.default_rng(0).normal(size=(21, 2))
    sizes = np.bincount(change.split_local(z, np.arange(21), 20, 0.4))
    assert len(sizes) == 2 and sizes.min() >= 9


# -- aggregates and incorporation ------------------------------------------------------------------
def test_levels_of_centroids(df, rows, index):
    full = basis_full(df)
    assert np.allclose(basis_aggregate(index, 0).eigenvalues, full.eigenvalues, rtol=1e-9)
    for level in range(1, index.height + 1):
        kept = {r.node_id: (r.cnt, r.vec) for r in index.centroids(level).collect()}
        assert sum(c for c, _ in kept.values()) == 220
        for r in index.centroids_by_scan(level).collect():
            assert kept[r.node_id][0] == r.cnt and np.allclose(kept[r.node_id][1], r.vec)
    between = basis_aggregate(index, 1, weight="sqrt_count").eigenvalues.sum()
    assert between <= full.eigenvalues.sum() + 1e-9
    assert basis_aggregate_repacked(df, 3, 8).n_points == -(-220 // 8)
    with pytest.raises(ValueError):
        basis_aggregate(index, 1, weight="count")


@pytest.mark.parametrize("scheme", ["pack", "median", "insert", "refit", "hybrid1", "hybrid2", "hybrid3", "hybrid2 kept"])
def test_schemes_give_the_same_answers(df, scheme):
    index = build.build_index(df, T.of_basis(basis_stale(df), 3), 8, 4)
    to = T.of_basis(basis_full(df), 3)
    run = {
        "refit": incorporate.index_refit,
        "hybrid1": lambda i, t: incorporate.index_hybrid(i, t, 1),
        "hybrid2": lambda i, t: incorporate.index_hybrid(i, t, 2, min_one=True),
        "hybrid3": lambda i, t: incorporate.index_hybrid(i, t, 3),
        "hybrid2 kept": lambda i, t: incorporate.index_hybrid(i, t, 2, reinsert=False),
    }.get(scheme, lambda i, t: incorporate.index_rebuild(i, t, scheme))
    after = run(index, to)
    q = queries_of(df, 12)
    assert sound(after) and after.epoch == 1
    assert lists(search.knn_index(after, q, 6)) == lists(K.knn_reduced(df, q, to, 6))
    if scheme in ("refit", "hybrid1", "hybrid2", "hybrid3"):
        upper = lambda i: {r.node_id for r in i.nodes.where("level = 3").collect()}
        assert upper(after) == upper(index)


def test_misfits():
    z = np.vstack([np.random.default_rng(0).normal(0, 0.01, (39, 2)), [[10.0, 10.0]]])
    assert incorporate.misfits(z, np.arange(40)).nonzero()[0].tolist() == [39]
    assert incorporate.misfits(z, np.arange(40), rule="single").nonzero()[0].tolist() == [39]
    two = np.vstack([z, [[10.0, 10.0]]])
    assert incorporate.misfits(two, np.arange(41)).nonzero()[0].tolist() == [39, 40]
    assert not incorporate.misfits(two, np.arange(41), rule="single").any()
    assert not incorporate.misfits(z[20:], np.arange(20), max_share=0.04).any()
    assert incorporate.misfits(z[21:], np.arange(19), min_one=True).sum() == 1
    assert not incorporate.misfits(np.random.default_rng(1).normal(size=(100, 2)), np.arange(100)).any()


def test_level_from_memory(index):
    assert incorporate.choose_level(index, 8 * 5 * 8) == 1
    assert incorporate.choose_level(index, 10**9) == index.height


def test_order_of_the_schemes_under_drift(spark):
    df = written(D.vec_drift(spark, "/root/testdata/sf0.01"), "drift")
    index = build.build_index(df, T.of_basis(basis_stale(df), 4), 8, 8)
    to, q = T.of_basis(basis_full(df), 4), written(D.sample_queries(df, 60), "q")
    reads, radius = {}, {}
    for name, after in (("rebuild", incorporate.index_rebuild(index, to)), ("refit", incorporate.index_refit(index, to)), ("hybrid", incorporate.index_hybrid(index, to))):
        found = written(search.knn_index(after, q, 21), "found")
        reads[name] = search.node_reads(after, q, found).agg(F.avg("reads")).first()[0]
        radius[name] = after.nodes.where("level = 1").agg(F.avg("radius")).first()[0]
    assert reads["rebuild"] < reads["hybrid"] < reads["refit"] and radius["refit"] > 1.5 * radius["rebuild"]


def test_epochs_are_published_whole(spark, index, df, tmp_path):
    publish_epoch(index, str(tmp_path))
    publish_epoch(incorporate.index_refit(index, T.keep_dims([0, 1, 2], 6)), str(tmp_path))
    newest, first = load_epoch(spark, str(tmp_path), df), load_epoch(spark, str(tmp_path), df, 0)
    q = queries_of(df, 5)
    assert (newest.epoch, newest.to.name) == (1, "raw")
    assert lists(search.knn_index(first, q, 4)) == lists(search.knn_index(index, q, 4))


# -- accuracy --------------------------------------------------------------------------------------
def test_measures(spark):
    e = spark.createDataFrame([(1, r, v, 0.0) for r, v in ((1, 1), (2, 2), (3, 3))] + [(2, 1, 9, 0.0)], "query_id long, rank int, vec_id long, dist double")
    a = spark.createDataFrame([(1, 1, 2, 0.0), (1, 2, 7, 0.0), (2, 1, 8, 0.0)], "query_id long, rank int, vec_id long, dist double")
    assert accuracy.precision(e, a) == 0.25 and accuracy.recall(e, a) == pytest.approx(1 / 6)
    assert {r.m: r.precision for r in accuracy.precision_by_m(e, a, [1, 2]).collect()} == {1: 0.0, 2: pytest.approx(1 / 3)}
    assert accuracy.precision(e, a.limit(0)) == 1.0 and accuracy.relative_loss(0.8, 0.6) == pytest.approx(0.25)


def test_ties_are_reported(df):
    q = queries_of(df, 50)
    share = accuracy.tie_share(K.knn_exact(df, q, 2), 1)
    assert 0 < share < 1


def test_plans_have_no_hidden_products(df, index):
    q = queries_of(df, 5)
    plan = search.knn_index(index, q, 4)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan
    assert "BatchScan" in plan or "FileScan parquet" in plan
