import numpy as np
import pytest
from pyspark.sql import functions as F

import __spark_entry__
from driftindex import surface
from driftindex.functions import vectors as V
from driftindex.operators import cycle
from driftindex.operators.basis import basis_full
from driftindex.operators.cost import CostLedger, cost_model, expected_points
from driftindex.operators.gram import GramState
from driftindex.operators.index.audit import audit
from driftindex.operators.index.build import build_index
from driftindex.operators.monitor import EveryCheckpoint, GrowthFactor, Never, Observation, PrecisionDrop, UpdateCount, VarianceShareDrop
from driftindex.operators.transforms import keep_dims
from driftindex.plans import queries, workloads as W
from driftindex.sources import datasets as D, tables
from driftindex.storage import new_path, written
from driftindex.streaming import feed

SMALL = "/root/testdata/sf0.01"


# -- policies --------------------------------------------------------------------------------------
def seen(**k):
    return Observation(**{"rows": 0, "updates": 0} | k)


def test_simple_policies():
    assert not Never().fires(seen()) and EveryCheckpoint().fires(seen())
    growth = GrowthFactor((8, 64))
    growth.reset(seen(rows=10))
    trace = []
    for rows in (20, 80, 100, 639, 640, 900):
        fired = growth.fires(seen(rows=rows))
        trace.append(fired)
        if fired:
            growth.reset(seen(rows=rows))
    assert trace == [False, True, False, False, True, False]
    count = UpdateCount(5)
    assert not count.fires(seen(updates=4)) and count.fires(seen(updates=5))
    count.reset(seen(updates=5))
    assert not count.fires(seen(updates=9))


@pytest.mark.parametrize("tol", [0.05, 0.1])
def test_precision_drop_at_its_edge(tol):
    policy = PrecisionDrop(tol)
    policy.reset(seen(precision=0.8))
    assert not policy.fires(seen(precision=0.8 * (1 - tol))) and policy.fires(seen(precision=0.8 * (1 - tol) - 1e-6))


def test_variance_share_needs_no_scan(spark):
    rng = np.random.default_rng(0)
    frame = lambda x, at: spark.createDataFrame([(at + i, r.tolist()) for i, r in enumerate(x)], "vec_id long, vec array<double>")
    old = frame(rng.normal(size=(50, 4)) * [5, 1, 0.1, 0.1], 0)
    new = frame(rng.normal(size=(50, 4)) * [0.1, 0.1, 5, 5], 50)
    state = GramState.from_df(old)
    basis = basis_full(old)
    policy = VarianceShareDrop(0.1)
    policy.reset(seen(state=state, basis=basis, k=2))
    assert not policy.fires(seen(state=state, basis=basis, k=2))
    assert policy.fires(seen(state=state.merge(GramState.from_df(new)), basis=basis, k=2))


# -- cycles ----------------------------------------------------------------------------------------
def test_maintenance_with_deletes(spark):
    df = written(D.vec_drift(spark, SMALL), "drift")
    state = cycle.begin(df.where("vec_id < 60"), 4, 8)
    policy = VarianceShareDrop(0.05)
    policy.reset(Observation(60, 0, state.gram, state.basis, 4))
    state, fired = cycle.maintain(state, df.where("vec_id >= 60 AND vec_id < 200"), df.where("vec_id < 30"), policy, k=4)
    assert fired and state.gram.cnt == 170 and state.updates == 170
    assert audit(state.index).where("violations > 0").isEmpty() and state.index.epoch == 1
    assert np.allclose(state.gram.gram, GramState.from_df(state.index.source).gram)


def test_fallback_from_a_misled_aggregate(spark):
    df = written(D.synthetic100(spark, 1200), "synthetic")
    from driftindex.operators.basis import basis_stale
    from driftindex.operators.transforms import of_basis

    index = build_index(df, of_basis(basis_stale(df), 20), 16)
    probes = written(D.sample_queries(df, 20), "probes")
    assert cycle.recompute(index, "aggregate", 20, probes=probes).source == "repacked"
    assert cycle.recompute(index, "full", 20).source == "full"
    assert cycle.recompute(index, "aggregate", 20, fallback=False).source == "aggregate level 1"


def test_two_cycles_cost_and_keep(spark):
    rows = {(r.workload, r.rows): r for r in W.w9_two_cycles(spark, SMALL).collect()}
    sizes = sorted({n for _, n in rows})
    ours, theirs = (rows[w, sizes[-1]] for w in ("aggregate + hybrid", "full + rebuild"))
    assert ours.recomputed and theirs.recomputed and ours.basis_points < theirs.basis_points
    assert ours.precision > 0.7 * theirs.precision


def test_ledger(spark):
    ledger = CostLedger()
    with ledger.span("basis"):
        pass
    ledger.add("w", "full", k=3, m=5, n_points=7)
    assert ledger.to_df(spark).first().n_points == 7 and ledger.seconds["basis"] >= 0
    assert cost_model(100, 4, 10) == {"full": 1600, "aggregate": 160, "decompose": 64}
    assert expected_points(26_000, 12) == 271


# -- what the experiments show ---------------------------------------------------------------------
def test_stale_bases_fall_and_fresh_ones_hold(spark):
    rows = [r for r in W.w2_growth_stale_vs_fresh(spark, SMALL).collect() if r.dataset == "vec_drift"]
    last = max(rows, key=lambda r: r.rows)
    assert last.recomputed > last.stale + 0.2


def test_full_beats_fourier_on_profiles(spark):
    rows = {(r.dataset, r.method, r.k): r.precision for r in W.w1_svd_vs_fourier(spark, SMALL).collect()}
    assert all(rows["doc_char48", "full", k] > rows["doc_char48", "fourier variance", k] for k in (12, 20))


def test_coarser_centroids_lose(spark):
    rows = {(r.dataset, r.method, r.k): r.precision for r in W.w6_levels(spark, SMALL).collect()}
    pairs = [(rows[d, "aggregate level 1", k], rows[d, "aggregate level 2", k]) for d, m, k in rows if m == "aggregate level 2"]
    assert pairs and np.mean([a for a, _ in pairs]) > np.mean([b for _, b in pairs])


def test_the_remedy_restores_precision(spark):
    rows = {r.method: r.precision for r in W.w7_remedy(spark, SMALL).collect()}
    assert rows["repacked"] > rows["aggregate level 1"] > rows["stale"] and rows["full"] > 2 * rows["stale"]


def test_no_method_wins_where_there_is_no_structure(spark):
    trial = W.Trial(D.vec_raw(spark, SMALL), 60)
    assert trial.precision(W.of_basis(basis_full(trial.df), 12)) < 0.45


def test_five_points(spark):
    rows = {(r.coordinate, r.point): r.precision for r in W.w10_five_points(spark, SMALL).collect()}
    assert rows["x", "A"] == rows["y", "A"] == 0.5 and all(rows["axis", p] == 1.0 for p in "ABCDF")


# -- streams ---------------------------------------------------------------------------------------
@pytest.fixture(scope="module")
def events_path(spark):
    path = new_path(spark, "events")
    spark.read.parquet(f"{SMALL}/events.parquet").orderBy("event_id").coalesce(1).write.parquet(path)
    return path


def test_stream_windows_equal_batch(spark, events_path):
    stream = feed.windowed_counts(feed.read_feed(spark, events_path, feed.EVENTS))
    got = feed.latest(feed.run_to_end(stream.withColumn("key", F.concat_ws("|", F.col("start").cast("string"), "event_type")), "windows", "update"), "key")
    want = feed.windowed_counts(spark.read.parquet(events_path))
    rows = lambda df: {(r.start, r.event_type, r.n) for r in df.collect()}
    assert rows(got) == rows(want)


def test_stream_drops_repeats(spark, events_path):
    path = new_path(spark, "twice")
    e = spark.read.parquet(events_path).limit(500)
    e.unionByName(e).coalesce(1).write.parquet(path)
    out = feed.run_to_end(feed.deduplicated(feed.read_feed(spark, path, feed.EVENTS)).select("event_id"), "dedup")
    assert out.count() == 500


def test_energy_monitor_follows_deletes(spark):
    df = written(D.vec_decay(spark, "/root/testdata/sf0.001"), "decay")
    axes = basis_full(df).truncate(8)
    path = new_path(spark, "ops")
    rows = df.withColumn("op", F.lit("insert")).unionByName(df.where("vec_id % 10 = 3").withColumn("op", F.lit("delete")))
    rows.repartition(3).write.parquet(path)
    stream = feed.energy_monitor(feed.read_feed(spark, path, "vec_id long, vec array<double>, op string", 1), axes)
    r = feed.latest(feed.run_to_end(stream, "monitor", "update"), "shard").agg(F.sum("cnt").alias("n"), (F.sum("kept") / F.sum("total")).alias("s")).first()
    left = df.where("vec_id % 10 <> 3")
    assert r.n == left.count() and r.s == pytest.approx(feed.batch_share(left, axes))


def test_stream_maintenance(spark):
    df = written(D.vec_drift(spark, SMALL), "drift")
    state = cycle.begin(df.where("vec_id < 60"), 4, 8)
    path = new_path(spark, "feed")
    df.where("vec_id >= 60 AND vec_id < 120").withColumn("op", F.lit("insert")).coalesce(1).write.parquet(path)
    stream = feed.read_feed(spark, path, "vec_id long, vec array<double>, op string", 1)
    state, rounds = feed.maintain_stream(stream, state, EveryCheckpoint(), k=4)
    assert [r[1:] for r in rounds] == [(120, True)] and state.index.epoch == 1


def test_a_feed_goes_on_after_the_driver_is_lost(spark, tmp_path):
    """The second driver holds nothing of the first but the durable folders, and applies no batch twice."""
    df = written(D.vec_drift(spark, SMALL), "drift")
    path, epochs, checkpoint = new_path(spark, "feed"), str(tmp_path / "epochs"), str(tmp_path / "checkpoint")
    begin = lambda: cycle.begin(df.where("vec_id < 60"), 4, 8)
    schema = "vec_id long, vec array<double>, op string"
    step = lambda low, high: df.where((F.col("vec_id") >= low) & (F.col("vec_id") < high)).withColumn("op", F.lit("insert")).coalesce(1).write.mode("append").parquet(path)
    step(60, 100)
    _, first = feed.maintain_stream(feed.read_feed(spark, path, schema), begin(), EveryCheckpoint(), k=4, checkpoint=checkpoint, epochs=epochs)
    step(100, 130)
    state, rounds = feed.maintain_stream(feed.read_feed(spark, path, schema), begin(), EveryCheckpoint(), k=4, checkpoint=checkpoint, epochs=epochs)
    assert first == rounds[:1] and [r[1:] for r in rounds] == [(100, True), (130, True)]
    assert state.index.entries.count() == state.index.source.count() == state.gram.cnt == 130 and state.index.epoch == 2
    assert audit(state.index).where("violations > 0").isEmpty()
    # a batch that was saved but not yet counted as done comes again: nothing is applied
    again = feed.load_state(spark, epochs, EveryCheckpoint())
    assert again[1] == rounds and again[0].gram.cnt == 130


def test_late_rows_are_counted(spark):
    path = new_path(spark, "late")
    rows = lambda ids, ts: spark.createDataFrame([(i, "u") for i in ids], "event_id long, event_type string").select("event_id", F.lit(ts).cast("timestamp").alias("ts"), F.lit(1).cast("long").alias("user_id"), "event_type", F.lit(1.0).alias("value"), F.lit("{}").alias("props")).coalesce(1)
    rows(range(5), "2024-01-02 12:00:00").write.mode("append").parquet(path)
    report: dict = {}
    state = new_path(spark, "late-state")
    feed.run_to_end(feed.windowed_counts(feed.read_feed(spark, path, feed.EVENTS)), "late", "update", checkpoint=state, report=report)
    assert report["late"] == 0
    rows(range(5, 8), "2024-01-01 12:00:00").write.mode("append").parquet(path)
    feed.run_to_end(feed.windowed_counts(feed.read_feed(spark, path, feed.EVENTS)), "late", "update", checkpoint=state, report=report)
    assert report["late"] > 0


def test_column_functions(spark):
    df = spark.createDataFrame([(1, [1.0, 2.0]), (2, [3.0, 4.0])], "vec_id long, vec array<double>")
    z = df.orderBy("vec_id").select(surface.project_udf(keep_dims([1], 2))("vec").alias("z")).collect()
    assert [r.z for r in z] == [[2.0], [4.0]]
    assert df.agg(surface.gram_agg("vec").alias("g")).first().g == [10.0, 14.0, 20.0]


# -- tables and surfaces ---------------------------------------------------------------------------
@pytest.mark.parametrize("kind", ["parquet", "orc", "json", "csv"])
def test_vector_files(spark, tmp_path, kind):
    df = spark.createDataFrame([(1, [1.5, -2.0]), (2, [0.0, 3.25])], "vec_id long, vec array<double>")
    tables.write_vectors(df, str(tmp_path / kind), kind)
    assert sorted(map(tuple, tables.read_vectors(spark, str(tmp_path / kind), kind).collect())) == [(1, [1.5, -2.0]), (2, [0.0, 3.25])]


def test_synthetic_source(spark):
    tables.register_source(spark)
    df = spark.read.format("synthetic_vectors").option("rows", 50).option("dims", 40).load()
    assert df.count() == 50 and df.where(F.size("vec") != 40).isEmpty()
    assert df.agg(F.max(F.get("vec", F.lit(30)))).first()[0] <= 0.5


def test_bad_vectors(spark):
    df = spark.createDataFrame([(1, [1.0, 2.0]), (2, None), (3, [1.0]), (4, [1.0, float("nan")]), (5, [None, 1.0]), (6, [1.0, float("inf")]), (None, [1.0, 2.0])], "vec_id long, vec array<double>")
    with pytest.raises(ValueError, match="bad vector"):
        V.validate_vectors(df)
    assert [r.vec_id for r in V.validate_vectors(df, on_bad="drop").collect()] == [1]
    good, bad = V.validate_vectors(df, on_bad="quarantine")
    assert (good.count(), bad.count()) == (1, 6)
    assert V.validate_vectors(df.limit(0)).count() == 0
    wide = spark.createDataFrame([(1, 2.0, 3)], "vec_id long, a float, b int")
    assert V.validate_vectors(wide, vec=["a", "b"]).first().vec == [2.0, 3.0]


def test_sql_surface(spark):
    df = written(D.vec_raw(spark, "/root/testdata/sf0.001"), "raw")
    index = build_index(df, keep_dims([0, 1], 64), 16)
    surface.create_views(spark, index)
    q = df.where("vec_id = 7").first().vec
    got = [r.vec_id for r in surface.knn_sql(spark, q, 5).collect()]
    want = spark.sql("SELECT vec_id FROM (SELECT v.vec_id, vec_l2(vec, q) AS d FROM vectors v, (SELECT vec AS q FROM vectors WHERE vec_id = 7)) ORDER BY d, vec_id LIMIT 5")
    assert got == [r.vec_id for r in want.collect()] and got[0] == 7
    spark.createDataFrame([(1, [(5, 0.5), (4, 0.5), (9, 0.1)])], "query_id long, f array<struct<vec_id:long,dist:double>>").createOrReplaceTempView("found")
    ranks = spark.sql("SELECT n.* FROM found, LATERAL explode_neighbours(query_id, f) n ORDER BY rank").collect()
    assert [(r["rank"], r.vec_id) for r in ranks] == [(1, 9), (2, 4), (3, 5)]


def test_flagship_and_registry(spark):
    rows = {r.method: r for r in __spark_entry__.entry(spark).collect()}
    assert rows["full"].precision > 0.6 and rows["aggregate level 1"].points < rows["full"].points
    assert set(queries.ORACLES) <= set(queries.QUERIES) and set(queries.QUERIES) <= set(__spark_entry__.queries())


CHEAP = ["gram_matrix_lines", "basis_2x2_closed_form", "hadamard_embedding", "fourier_variance_dims", "haar_coefficients", "knn_exact_l2", "knn_refine_exact", "range_index_raw_axes", "precision_raw_axes", "split_size_table", "session_counts", "asof_basis_epoch", "report_cube", "doc_char48_rows"]


@pytest.mark.parametrize("name", CHEAP)
def test_queries_equal_their_sql(spark, name):
    import duckdb

    con = duckdb.connect()
    for t in ("embeddings", "documents", "lineitem", "events", "labels"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SMALL}/{t}.parquet'")
    relation = con.execute(queries.ORACLES[name])
    columns = [d[0] for d in relation.description]
    got = sorted(map(tuple, queries.QUERIES[name](spark, SMALL).select(*columns).collect()), key=str)
    assert got == sorted(relation.fetchall(), key=str)
