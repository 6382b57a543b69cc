import contextlib
import io

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from driftindex.operators import accuracy, knn as K, transforms as T
from driftindex.operators.basis import basis_full
from driftindex.operators.index import search
from driftindex.plans import queries, workloads
from driftindex.sources import datasets as D

SMALL = "/root/testdata/sf0.001"


def plan(df):
    said = io.StringIO()
    with contextlib.redirect_stdout(said):
        df.explain("formatted")
    return said.getvalue()


def test_the_lateral_search_pairs_no_query_with_all_rows(spark):
    found = queries.QUERIES["knn_lateral"](spark, SMALL)
    assert not any(name in plan(found) for name in ("CartesianProduct", "BroadcastNestedLoopJoin"))
    df = D.vec_raw(spark, SMALL)
    exact = K.knn_exact(df, D.sample_queries(df, 2000), 3).select("query_id", "rank", "vec_id")
    assert sorted(map(tuple, found.select("query_id", "rank", "vec_id").collect())) == sorted(map(tuple, exact.collect()))


def test_range_answers_are_counted_where_they_are_found(spark):
    df = D.vec_raw(spark, SMALL).repartition(3)
    asked, to = D.sample_queries(df, 60), T.keep_dims(list(range(12)), 64)
    exact, less = K.range_exact(df, asked, 1.2), K.range_reduced(df, asked, to, 1.2)
    counts = K.range_hits(df, asked, to, 1.2)
    sums = lambda found: {r.query_id: r["count"] for r in found.groupBy("query_id").count().collect()}
    assert {r.query_id: r["size"] for r in counts.collect()} == sums(exact)
    assert {r.query_id: r.found for r in counts.collect()} == sums(less)
    assert {r.query_id: r.hits / r["size"] for r in counts.collect()} == {r.query_id: r.recall for r in accuracy.recall_per_query(exact, less).collect()}
    assert "Join" not in plan(queries.QUERIES["recall_range"](spark, SMALL))


def test_range_counts_of_nothing(spark):
    df = D.vec_raw(spark, SMALL)
    to = T.keep_dims([0], 64)
    assert K.range_hits(df, D.sample_queries(df.limit(0), 5), to, 1.2).count() == 0
    none = K.range_hits(df.limit(0), D.sample_queries(df, 5), to, 1.2)
    assert none.agg(F.coalesce(F.sum("size"), F.lit(0))).first()[0] == 0


def test_schemes_walk_the_read_nodes_once(spark, monkeypatch):
    trial = workloads.Trial(D.vec_drift(spark, SMALL), 20)
    index = workloads.stale_index(trial, 4, 8)[0]
    walks, walk = [], search.nodes_read
    monkeypatch.setattr(search, "nodes_read", lambda *a: walks.append(a) or walk(*a))
    monkeypatch.setattr(workloads, "nodes_read", search.nodes_read)
    schemes = workloads._schemes()
    monkeypatch.setattr(workloads, "_schemes", lambda: schemes[1:3])
    rows = workloads._incorporation(trial, "vec_drift", basis_full(trial.df), {4: index})
    assert [r[1] for r in rows] == ["rebuild pack", "refit"] and len(walks) == 2
    for after, asked, found in list(walks):
        seen = walk(after, asked, found)
        for count in (search.node_reads, search.disk_reads):
            a, b = (sorted(map(tuple, f.collect())) for f in (count(after, asked, found), count(after, asked, found, seen=seen)))
            assert a == b


def test_calls_side_by_side_keep_their_order():
    assert workloads.side_by_side([lambda i=i: i * i for i in range(9)]) == [i * i for i in range(9)]


#: Queries that made their rows up, or took them from literals, and read a table now.
MOVED = ["expected_points_table", "page_capacity_table", "split_size_table", "synthetic_rows"]


@pytest.mark.parametrize("name", MOVED)
def test_moved_queries_read_a_table_and_equal_their_sql(spark, name):
    con = duckdb.connect()
    for t in ("embeddings", "lineitem", "events"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SMALL}/{t}.parquet'")
    relation = con.execute(queries.ORACLES[name])
    found = queries.QUERIES[name](spark, SMALL)
    assert found.columns == [d[0] for d in relation.description] and "Scan parquet" in plan(found)
    assert sorted(map(tuple, found.collect())) == sorted(relation.fetchall())


def test_axes_of_line_items_and_of_supplier_centroids(spark):
    rows = {r.source: r for r in queries.QUERIES["w10_nine_points"](spark, SMALL).collect()}
    items = spark.read.parquet(f"{SMALL}/lineitem.parquet").select("l_suppkey", "l_quantity", "l_extendedprice").toPandas()
    x = np.column_stack([items.l_quantity.astype(float) / 50, items.l_extendedprice.astype(float) / 104997.88])
    keys = items.l_suppkey.to_numpy()
    sets = {"line items": x, "supplier centroids": np.array([x[keys == s].mean(0) for s in np.unique(keys)])}
    axes = {name: np.abs(np.linalg.svd(a, full_matrices=False)[2][0]) for name, a in sets.items()}
    degrees = np.degrees(np.arccos(min(1.0, axes["line items"] @ axes["supplier centroids"])))
    assert rows.keys() == sets.keys()
    for name, r in rows.items():
        assert np.allclose(np.abs([r.x, r.y]), axes[name], atol=1e-4) and abs(r.degrees - degrees) < 0.011
