import numpy as np
import pytest
from pyspark.sql import functions as F

from driftindex.operators import transforms as T
from driftindex.operators.basis import basis_full
from driftindex.operators.index import build, change, model, search
from driftindex.operators.index.audit import audit
from driftindex.plans import workloads
from driftindex.sources import datasets as D
from driftindex.storage import written

SMALL = "/root/testdata/sf0.001"


def test_the_drifting_set_is_asked_for_all_k_with_all_queries(spark, monkeypatch):
    asked = []
    monkeypatch.setattr(workloads, "published", lambda *a: type("Nothing", (), {"full": None, "grown": lambda self, ks: {}})())
    monkeypatch.setattr(workloads, "_incorporation", lambda trial, name, full, indexes: asked.append((name, trial, indexes)) or [])
    workloads.w8_incorporation(spark, SMALL)
    name, trial, indexes = asked[1]
    assert name == "vec_drift" and tuple(indexes) == (4, 8, 12)
    assert trial.queries.count() == trial.df.count() == D.vec_drift(spark, SMALL).count()
    assert all(index.to.k == k and index.capacity == 8 for k, index in indexes.items())


@pytest.fixture(scope="module")
def drift(spark):
    return written(D.vec_drift(spark, SMALL), "drift")


@pytest.fixture(scope="module")
def half(drift):
    return build.build_index(drift.where("vec_id < 200"), T.of_basis(basis_full(drift), 4), 8, 4)


def limited(monkeypatch, **limits):
    for module in (model, change, search):
        for name, value in limits.items():
            if hasattr(module, name):
                monkeypatch.setattr(module, name, value)


def jobs(spark, call):
    """What a call gives, and the Spark jobs it took."""
    spark.sparkContext.setJobGroup("counted", "counted")
    before = len(spark.sparkContext.statusTracker().getJobIdsForGroup("counted"))
    try:
        return call(), len(spark.sparkContext.statusTracker().getJobIdsForGroup("counted")) - before
    finally:
        spark.sparkContext._jsc.clearJobGroup()


def test_a_search_and_an_insert_take_few_jobs(spark, drift, half):
    asked = written(D.sample_queries(drift, 40), "asked")
    grown, many = jobs(spark, lambda: change.insert(half, drift.where("vec_id >= 200")))
    assert grown.entries.count() == drift.count() and many <= 15
    assert jobs(spark, lambda: search.knn_index(half, asked, 5).collect())[1] <= 6
    assert jobs(spark, lambda: build.build_index(drift, half.to, 8))[1] <= 8


@pytest.mark.parametrize("skip", [False, True])
@pytest.mark.parametrize("kind", ["sphere", "both"])
def test_searches_alike_wherever_the_tree_and_the_entries_are(drift, half, kind, skip, monkeypatch):
    asked = written(D.sample_queries(drift, 40), "asked")
    rows = lambda: sorted(map(tuple, search.knn_index(half, asked, 7, exclude_self=skip, kind=kind).collect()))
    opened = lambda: sorted(map(tuple, search.leaves_scanned(half, asked, 7, kind=kind).collect()))
    found = written(search.knn_index(half, asked, 7), "found")
    read = lambda: sorted(map(tuple, search.nodes_read(half, asked, found).collect()))
    by_tasks, leaves, nodes = rows(), opened(), read()
    assert len(by_tasks) == 40 * 7
    monkeypatch.setattr(search, "_found_by_tasks", lambda *a: None)
    monkeypatch.setattr(search, "LIST", 3)
    monkeypatch.setattr(search, "BLOCK", 5)
    assert rows() == by_tasks and opened() == leaves
    limited(monkeypatch, NODES_IN_MEMORY=0, CELLS_IN_MEMORY=0)
    assert rows() == by_tasks and opened() == leaves and read() == nodes


def pages(index):
    return sorted(sorted(r.ids) for r in index.entries.groupBy("leaf_id").agg(F.collect_list("vec_id").alias("ids")).collect())


def extents(index):
    return sorted((r.level, r.cnt, round(r.radius, 9), tuple(np.round(r.lo, 9)), tuple(np.round(r.hi, 9))) for r in index.nodes.collect())


def test_inserts_alike_in_memory_and_by_tables(drift, half, monkeypatch):
    batch = drift.where("vec_id >= 200 AND vec_id < 330")
    here = change.insert(half, batch)
    limited(monkeypatch, CELLS_IN_MEMORY=0)
    there = change.insert(half, batch)
    assert pages(here) == pages(there) and extents(here) == extents(there) and here.height == there.height
    for index in (here, there):
        assert index.source.count() == 330 and audit(index).where("violations > 0").isEmpty()


def test_a_lone_page_splits_in_memory_as_by_tables(drift, monkeypatch):
    tiny = build.build_index(drift.where("vec_id < 3"), T.keep_dims([0, 1], 64), 4, 3)
    batch = drift.where("vec_id >= 3 AND vec_id < 60")
    here = change.insert(tiny, batch)
    limited(monkeypatch, CELLS_IN_MEMORY=0)
    there = change.insert(tiny, batch)
    assert pages(here) == pages(there) and here.height == there.height >= 3
    assert audit(here).where("violations > 0").isEmpty()
