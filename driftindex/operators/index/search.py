"""Search through the index: bounds from extents level by level, then the surviving leaves.

Queries descend together. At each level the frontier (query, node) meets the node's children by an equi-join on the
parent; the children's farthest points bound the m-th distance, and children nearer than no bound go. A query never
loops on the driver.

Nodes and queries up to ``CELLS_IN_MEMORY`` travel with the tasks instead: a task walks the tree for its queries, and the
leaves that stay meet their entries by a shuffle of leaf numbers, so that distances are taken in blocks, a leaf at a time.
Entries up to that size travel too, and a query is answered in one task. Larger tables are never broadcast.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window, functions as F

from ...functions.vectors import matrix, mindist_box, mindist_sphere, vec_l2
from ...storage import written
from ..knn import NEIGHBOURS, reduced_queries, rerank, top_m
from .model import CELLS_IN_MEMORY, Index, nodes_here

#: Keeps rounding from dropping an equal distance.
SLACK = 1 + 1e-9


#: Leaves a row of a query's list, and queries a block of distances, at most.
LIST, BLOCK = 512, 4096


def _mindist(kind: str):
    sphere, box = mindist_sphere("qvec", "center", F.col("radius")), mindist_box("qvec", "lo", "hi")
    return {"sphere": sphere, "box": box, "both": F.greatest(sphere, box)}[kind]


def _children(frontier: DataFrame, index: Index, level: int, kind: str) -> DataFrame:
    nodes = index.nodes.where(F.col("level") == level).select("node_id", "parent_id", "center", "radius", "lo", "hi", "cnt")
    met = frontier.select("query_id", "qvec", "tau", F.col("node_id").alias("parent_id")).join(nodes, "parent_id")
    return met.select("query_id", "qvec", "node_id", "tau", _mindist(kind).alias("near"), (vec_l2("qvec", "center") + F.col("radius")).alias("far"), "cnt")


def _root(queries: DataFrame, index: Index, tau) -> DataFrame:
    root = index.nodes.where(F.col("level") == index.height).select("node_id")
    return queries.select("query_id", "qvec", tau.cast("double").alias("tau")).crossJoin(F.broadcast(root))  # one row


def _bounded(met: DataFrame, m: int) -> DataFrame:
    """tau: the least farthest distance within which m rows lie for certain."""
    so_far = F.sum("cnt").over(Window.partitionBy("query_id").orderBy("far", "node_id"))
    met = met.withColumn("enough", F.when(so_far >= m, F.col("far")))
    bound = F.min("enough").over(Window.partitionBy("query_id"))
    return met.withColumn("tau", F.least("tau", F.coalesce(bound, F.lit(float("inf"))))).where(F.col("near") <= F.col("tau") * SLACK)


def surviving_leaves(index: Index, queries: DataFrame, m: int, kind: str = "both") -> DataFrame:
    """(query_id, qvec, node_id, near, cnt) of the leaves that may hold one of the m nearest."""
    frontier = _root(queries, index, F.lit(float("inf")))
    if index.height == 1:
        return frontier.select("query_id", "qvec", "node_id", F.lit(0.0).alias("near"), F.lit(m).cast("long").alias("cnt"))
    for level in range(index.height - 1, 0, -1):
        frontier = _bounded(_children(frontier, index, level, kind), m)
    return frontier.select("query_id", "qvec", "node_id", "near", "cnt")


def _scan(leaves: DataFrame, index: Index, exclude_self: bool) -> DataFrame:
    rows = leaves.select("query_id", "qvec", F.col("node_id").alias("leaf_id")).join(index.entries, "leaf_id")
    rows = rows.where("query_id <> vec_id") if exclude_self else rows
    return rows.select("query_id", "vec_id", vec_l2("qvec", "z").alias("dist"))


def _found(index: Index, qz: DataFrame, m: int, exclude_self: bool, kind: str) -> tuple[DataFrame, DataFrame]:
    want = m + exclude_self
    leaves = written(surviving_leaves(index, qz, want, kind), "leaves")
    before = F.sum("cnt").over(Window.partitionBy("query_id").orderBy("near", "node_id")) - F.col("cnt")
    ranked = leaves.withColumn("before", before)
    first = written(top_m(_scan(ranked.where(F.col("before") < want), index, exclude_self), m), "first")  # read twice
    tau = first.groupBy(F.col("query_id").alias("q")).agg(F.when(F.count(F.lit(1)) == m, F.max("dist")).alias("t"))
    rest = ranked.where(F.col("before") >= want).join(tau, F.col("query_id") == F.col("q"), "left").where(F.col("near") <= F.coalesce("t", F.lit(float("inf"))) * SLACK)
    scanned = ranked.where(F.col("before") < want).select("query_id", "node_id").unionByName(rest.select("query_id", "node_id"))
    return top_m(first.select("query_id", "vec_id", "dist").unionByName(_scan(rest, index, exclude_self)), m), scanned


# -- with the tree in the tasks ----------------------------------------------------------------------
class _Tree:
    """The node table as blocks, a level each from below the root: children of one node lie together."""

    def __init__(self, nodes: pa.Table, height: int):
        level = nodes.column("level").to_numpy()
        ids, up = nodes.column("node_id").to_numpy(), nodes.column("parent_id").fill_null(-1).to_numpy()
        blocks = {c: matrix(nodes.column(c), nodes.num_rows) for c in ("center", "lo", "hi")}
        flat = {c: nodes.column(c).to_numpy() for c in ("radius", "cnt", "created")}
        top = np.flatnonzero(level == height)
        self.height, self.root, self.root_created = height, int(ids[top[0]]), int(flat["created"][top[0]])
        self.levels, above = [], ids[top]
        for at in range(height - 1, 0, -1):
            rows = np.flatnonzero(level == at)
            place = np.argsort(above)
            parent = place[np.searchsorted(above[place], up[rows])]
            order = np.lexsort((ids[rows], parent))
            rows, parent = rows[order], parent[order]
            bounds = np.searchsorted(parent, np.arange(len(above) + 1))
            self.levels.append((bounds, ids[rows], {c: x[rows] for c, x in (blocks | flat).items()}))
            above = ids[rows]


def _under(frontier: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    first = bounds[frontier]
    many = bounds[frontier + 1] - first
    return np.repeat(first - np.r_[0, np.cumsum(many)[:-1]], many) + np.arange(many.sum())


def _length(x: np.ndarray) -> np.ndarray:
    return np.sqrt(np.einsum("ij,ij->i", x, x))


def _near_far(q: np.ndarray, x: dict[str, np.ndarray], rows: np.ndarray, kind: str) -> tuple[np.ndarray, np.ndarray]:
    away, radius = _length(x["center"][rows] - q), x["radius"][rows]
    near = np.maximum(away - radius, 0)
    if kind != "sphere":
        box = _length(np.maximum(np.maximum(x["lo"][rows] - q, q - x["hi"][rows]), 0))
        near = box if kind == "box" else np.maximum(near, box)
    return near, away + radius


def _walk(q: np.ndarray, tree: _Tree, want: int, kind: str) -> tuple[np.ndarray, np.ndarray, int]:
    """The leaves that may hold one of the ``want`` nearest, by their least distance, this distance, and how many of the first hold so many rows."""
    tau, at, near, ids, cnt = np.inf, np.zeros(1, np.int64), np.zeros(1), np.array([tree.root]), np.array([want])
    for bounds, names, x in tree.levels:
        at = _under(at, bounds)
        near, far = _near_far(q, x, at, kind)
        order = np.lexsort((names[at], far))
        enough = int(np.searchsorted(np.cumsum(x["cnt"][at][order]), want))
        if enough < len(order):
            tau = min(tau, far[order[enough]])
        stay = near <= tau * SLACK
        at, near = at[stay], near[stay]
        ids, cnt = names[at], x["cnt"][at]
    order = np.lexsort((ids, near))
    ids, near, cnt = ids[order], near[order], cnt[order]
    return ids, near, int(np.searchsorted(np.cumsum(cnt) - cnt, want))


def _nearest_leaves(batches: Iterator[pa.RecordBatch], tree: _Tree, want: int, kind: str) -> Iterator[pa.RecordBatch]:
    """The walk of each query as lists: step 0 the leaves that hold ``want`` rows, step 1 the others."""
    for b in batches:
        found: list[tuple] = []
        held = 0
        for query, q in zip(b.column("query_id").to_pylist(), matrix(b.column("qvec"), b.num_rows), strict=True):
            ids, near, first = _walk(q, tree, want, kind)
            for step, low, high in ((0, 0, first), (1, first, len(ids))):
                found += [(query, step, ids[i : min(i + LIST, high)], near[i : min(i + LIST, high)]) for i in range(low, high, LIST)]
            held += len(ids)
            if held > 1 << 20:
                yield _lists(found)
                found, held = [], 0
        if found:
            yield _lists(found)


_LISTS = "query_id long, step int, nodes array<long>, near array<double>"


def _lists(found: list[tuple]) -> pa.RecordBatch:
    query, step, nodes, near = zip(*found, strict=True)
    ends = pa.array(np.r_[0, np.cumsum([len(x) for x in nodes])], pa.int32())
    lists = (pa.ListArray.from_arrays(ends, pa.array(np.concatenate(x))) for x in (nodes, near))
    return pa.RecordBatch.from_arrays([pa.array(query, pa.int64()), pa.array(step, pa.int32()), *lists], names=["query_id", "step", "nodes", "near"])


def _flat(b: pa.RecordBatch, bound: Callable[[np.ndarray], np.ndarray] | None) -> tuple[np.ndarray, np.ndarray]:
    """(query, leaf) pairs of a batch of lists, those within the queries' bounds."""
    many = b.column("nodes").value_lengths().to_numpy()
    query, leaf, near = np.repeat(b.column("query_id").to_numpy(), many), b.column("nodes").flatten().to_numpy(), b.column("near").flatten().to_numpy()
    if bound is not None:
        stay = near <= bound(query) * SLACK
        query, leaf = query[stay], leaf[stay]
    return query, leaf


_MET = "leaf_id long, kind int, id long, z array<double>, asked array<long>"


def _by_leaf(batches: Iterator[pa.RecordBatch], bound: Callable[[np.ndarray], np.ndarray] | None) -> Iterator[pa.RecordBatch]:
    """A row a leaf with the queries that look into it."""
    for b in batches:
        query, leaf = _flat(b, bound)
        if len(leaf):
            order = np.lexsort((query, leaf))
            query, leaf = query[order], leaf[order]
            starts = np.flatnonzero(np.r_[True, leaf[1:] != leaf[:-1]])
            n, asked = len(starts), pa.ListArray.from_arrays(pa.array(np.r_[starts, len(leaf)], pa.int32()), pa.array(query))
            yield pa.RecordBatch.from_arrays([pa.array(leaf[starts]), pa.array(np.ones(n, np.int32)), pa.nulls(n, pa.int64()), pa.nulls(n, pa.list_(pa.float64())), asked], names=["leaf_id", "kind", "id", "z", "asked"])


def _meet(batches: Iterator[pa.RecordBatch], queries: _Asked, bound: Callable[[np.ndarray], np.ndarray] | None, m: int, exclude_self: bool) -> Iterator[pa.RecordBatch]:
    """Distances of the queries to the entries of their leaves, the m least of each leaf. Sorted by leaf, entries first; only a leaf's entries are kept."""
    now, parts, ids, z = None, [], None, None
    for b in batches:
        leaf, kind = b.column("leaf_id").to_numpy(), b.column("kind").to_numpy()
        starts = np.flatnonzero(np.r_[True, (leaf[1:] != leaf[:-1]) | (kind[1:] != kind[:-1])])
        for low, high in zip(starts.tolist(), [*starts[1:].tolist(), len(leaf)], strict=True):
            run = b.slice(low, high - low)
            if leaf[low] != now:
                now, parts = leaf[low], []
            if kind[low] == 0:
                parts.append((run.column("id").to_numpy(), matrix(run.column("z"), high - low)))
                continue
            if not parts:
                continue
            ids, z = (np.concatenate(x) for x in zip(*parts, strict=True))
            asked = run.column("asked").flatten().to_numpy()
            for at in range(0, len(asked), BLOCK):
                names = asked[at : at + BLOCK]
                q = queries.block[queries.places(names)]
                dist = np.zeros((len(names), len(ids)))
                for i in range(z.shape[1]):  # coordinate by coordinate, the order in which Spark adds
                    gap = q[:, i, None] - z[None, :, i]
                    gap *= gap
                    dist += gap
                np.sqrt(dist, out=dist)
                if exclude_self:
                    dist[names[:, None] == ids[None]] = np.inf
                most = np.full(len(names), np.inf) if bound is None else bound(names)
                if len(ids) > m:
                    most = np.minimum(most, np.partition(dist, m - 1, axis=1)[:, m - 1])
                row, column = np.nonzero((dist <= most[:, None]) & (dist < np.inf))
                if len(row):
                    yield pa.RecordBatch.from_arrays([pa.array(names[row]), pa.array(ids[column]), pa.array(dist[row, column])], names=["query_id", "vec_id", "dist"])


class _Asked:
    """Queries by id."""

    def __init__(self, ids: np.ndarray, block: np.ndarray):
        order = np.argsort(ids, kind="stable")
        self.ids, self.block = ids[order], block[order]

    def places(self, names: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.ids, names)


def _opened(lists: DataFrame, index: Index, asked, taus, m: int, exclude_self: bool, tasks: int) -> DataFrame:
    """(query_id, vec_id, dist) of what is near in the listed leaves; ``taus``: a bound for each query in their order."""
    bound = None if taus is None else lambda names: taus.value[asked.value.places(names)]
    pairs = lists.mapInArrow(lambda b: _by_leaf(b, bound), _MET)
    entries = index.entries.select("leaf_id", F.lit(0).alias("kind"), F.col("vec_id").alias("id"), "z", F.lit(None).cast("array<long>").alias("asked"))
    met = pairs.unionByName(entries).repartition(tasks, "leaf_id").sortWithinPartitions("leaf_id", "kind")
    return met.mapInArrow(lambda b: _meet(b, asked.value, bound, m, exclude_self), NEIGHBOURS)


def _asked_here(qz: DataFrame, k: int) -> _Asked | None:
    most = CELLS_IN_MEMORY // max(k, 1)
    table = qz.select("query_id", "qvec").limit(most + 1).toArrow()
    return _Asked(table.column("query_id").to_numpy(), matrix(table.column("qvec"), table.num_rows)) if table.num_rows <= most else None


def _dealt(qz: DataFrame, index: Index) -> DataFrame:
    """The queries over all tasks."""
    return written(qz.repartition(index.spark.sparkContext.defaultParallelism), "queries")


def _found_here(index: Index, qz: DataFrame, m: int, exclude_self: bool, kind: str) -> tuple[DataFrame, DataFrame] | None:
    """What ``_found`` gives, or None where nodes or queries are too many to travel."""
    asked = _asked_here(qz, index.to.k)
    nodes = None if asked is None or not len(asked.ids) else nodes_here(index)
    if nodes is None:
        return None
    share, want = index.spark.sparkContext.broadcast, m + exclude_self
    tree, queries = share(_Tree(nodes, index.height)), share(asked)
    rows = pc.sum(nodes.filter(pc.equal(nodes.column("level"), 1)).column("cnt")).as_py() + 100 * len(asked.ids)
    tasks = max(index.spark.sparkContext.defaultParallelism, min(int(index.spark.conf.get("spark.sql.shuffle.partitions")), rows // 50_000))
    lists = written(qz.mapInArrow(lambda b: _nearest_leaves(b, tree.value, want, kind), _LISTS), "leaves")
    first = written(top_m(_opened(lists.where("step = 0"), index, queries, None, m, exclude_self, tasks), m), "first")
    last = first.groupBy("query_id").agg(F.count(F.lit(1)).alias("n"), F.max("dist").alias("tau")).where(F.col("n") == m).select("query_id", "tau").toArrow()
    bounds = np.full(len(asked.ids), np.inf)
    bounds[asked.places(last.column("query_id").to_numpy())] = last.column("tau").to_numpy()
    taus = share(bounds)

    def chosen(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for step, bound in ((0, None), (1, lambda names: taus.value[queries.value.places(names)])):
                query, leaf = _flat(b.filter(pa.array(b.column("step").to_numpy() == step)), bound)
                yield pa.RecordBatch.from_arrays([pa.array(query), pa.array(leaf)], names=["query_id", "node_id"])

    rest = _opened(lists.where("step = 1"), index, queries, taus, m, exclude_self, tasks)
    return top_m(first.select("query_id", "vec_id", "dist").unionByName(rest), m), lists.mapInArrow(chosen, "query_id long, node_id long")


class _Pages:
    """Entries by leaf."""

    def __init__(self, entries: pa.Table):
        order = np.lexsort((entries.column("vec_id").to_numpy(), entries.column("leaf_id").to_numpy()))
        leaf = entries.column("leaf_id").to_numpy()[order]
        self.ids, self.z = entries.column("vec_id").to_numpy()[order], matrix(entries.column("z"), entries.num_rows)[order]
        starts = np.flatnonzero(np.r_[True, leaf[1:] != leaf[:-1]])
        self.leaves, self.bounds = leaf[starts], np.r_[starts, len(leaf)]

    def near(self, query: int, q: np.ndarray, leaves: np.ndarray, m: int, exclude_self: bool) -> tuple[np.ndarray, np.ndarray]:
        """(vec_id, dist) of the m nearest in these leaves, ties to the lesser id."""
        if not len(leaves):
            return np.zeros(0, np.int64), np.zeros(0)
        rows = _under(np.searchsorted(self.leaves, leaves), self.bounds)
        ids, z = self.ids[rows], self.z[rows]
        if exclude_self:
            ids, z = ids[ids != query], z[ids != query]
        dist = np.zeros(len(ids))
        for i in range(z.shape[1]):  # coordinate by coordinate, the order in which Spark adds
            dist += (z[:, i] - q[i]) ** 2
        return least(ids, np.sqrt(dist), m)


def least(ids: np.ndarray, dist: np.ndarray, m: int) -> tuple[np.ndarray, np.ndarray]:
    if len(ids) > m:
        near = dist <= np.partition(dist, m - 1)[m - 1]
        ids, dist = ids[near], dist[near]
    order = np.lexsort((ids, dist))[:m]
    return ids[order], dist[order]


def _searches(batches: Iterator[pa.RecordBatch], tree: _Tree, pages: _Pages, m: int, exclude_self: bool, kind: str, leaves: bool) -> Iterator[pa.RecordBatch]:
    """Both steps of each query in one task: the m nearest entries, or the leaves that were opened for them."""
    for b in batches:
        found: list[tuple] = []
        for query, q in zip(b.column("query_id").to_pylist(), matrix(b.column("qvec"), b.num_rows), strict=True):
            nodes, near, first = _walk(q, tree, m + exclude_self, kind)
            ids, dist = pages.near(query, q, nodes[:first], m, exclude_self)
            rest = nodes[first:][near[first:] <= (dist[-1] if len(ids) == m else np.inf) * SLACK]
            if leaves:
                found.append((query, np.r_[nodes[:first], rest]))
                continue
            more = pages.near(query, q, rest, m, exclude_self)
            found.append((query, *least(np.r_[ids, more[0]], np.r_[dist, more[1]], m)))
        if found:
            many = [len(x[1]) for x in found]
            columns = [pa.array(np.repeat(np.array([x[0] for x in found], np.int64), many)), *(pa.array(np.concatenate(x)) for x in list(zip(*found, strict=True))[1:])]
            if leaves:
                yield pa.RecordBatch.from_arrays(columns, names=["query_id", "node_id"])
            else:
                rank = pa.array(np.concatenate([np.arange(1, n + 1) for n in many]), pa.int32())
                yield pa.RecordBatch.from_arrays([columns[0], rank, *columns[1:]], names=["query_id", "rank", "vec_id", "dist"])


def _found_by_tasks(index: Index, qz: DataFrame, m: int, exclude_self: bool, kind: str) -> tuple[DataFrame, DataFrame] | None:
    """What ``_found`` gives where the entries, too, may travel with the tasks; else None."""
    nodes = nodes_here(index)
    if nodes is None or pc.sum(nodes.filter(pc.equal(nodes.column("level"), index.height)).column("cnt")).as_py() * max(index.to.k, 1) > CELLS_IN_MEMORY:
        return None
    shared = index.spark.sparkContext.broadcast((_Tree(nodes, index.height), _Pages(index.entries.toArrow())))  # its size is checked
    run = lambda leaves, schema: qz.select("query_id", "qvec").mapInArrow(lambda b: _searches(b, *shared.value, m, exclude_self, kind, leaves), schema)
    return run(False, "query_id long, rank int, vec_id long, dist double"), run(True, "query_id long, node_id long")


def _searched(index: Index, queries: DataFrame, m: int, exclude_self: bool, kind: str) -> tuple[DataFrame, DataFrame]:
    qz = reduced_queries(queries, index.to)
    found = _found_by_tasks(index, qz.repartition(index.spark.sparkContext.defaultParallelism), m, exclude_self, kind)
    if found is None:
        qz = _dealt(qz, index)
        found = _found_here(index, qz, m, exclude_self, kind) or _found(index, qz, m, exclude_self, kind)
    return found


def _within_here(batches: Iterator[pa.RecordBatch], tree: _Tree, kind: str) -> Iterator[pa.RecordBatch]:
    """The nodes within tau of each query, from the root."""

    def rows(parts: list[tuple]) -> pa.RecordBatch:
        query, node, level, created = (np.concatenate(x) for x in zip(*parts, strict=True))
        return pa.RecordBatch.from_arrays([pa.array(query), pa.array(node), pa.array(level, pa.int32()), pa.array(created)], names=["query_id", "node_id", "level", "created"])

    for b in batches:
        parts, held = [], 0
        for query, q, tau in zip(b.column("query_id").to_pylist(), matrix(b.column("qvec"), b.num_rows), b.column("tau").to_numpy(), strict=True):
            at = np.zeros(1, np.int64)
            parts.append((np.array([query]), np.array([tree.root]), np.array([tree.height]), np.array([tree.root_created])))
            for level, (bounds, names, x) in zip(range(tree.height - 1, 0, -1), tree.levels, strict=True):
                at = _under(at, bounds)
                at = at[_near_far(q, x, at, kind)[0] <= tau * SLACK]
                parts.append((np.full(len(at), query), names[at], np.full(len(at), level), x["created"][at]))
                held += len(at)
            if held > 1 << 20:
                yield rows(parts)
                parts, held = [], 0
        if parts:
            yield rows(parts)


def knn_index(index: Index, queries: DataFrame, m: int, *, exclude_self: bool = False, kind: str = "both") -> DataFrame:
    """(query_id, rank, vec_id, dist) in the reduced space, the same rows as a scan of it."""
    return _searched(index, queries, m, exclude_self, kind)[0]


def leaves_scanned(index: Index, queries: DataFrame, m: int, *, kind: str = "both") -> DataFrame:
    """(query_id, leaves) that the two-step search opens."""
    scanned = _searched(index, queries, m, False, kind)[1]
    return scanned.groupBy("query_id").agg(F.count(F.lit(1)).alias("leaves"))


def _within(index: Index, frontier: DataFrame, kind: str) -> list[DataFrame]:
    """The nodes within tau of each query, a frame a level, from the root."""
    out = [frontier.select("query_id", "qvec", "node_id", "tau")]
    for level in range(index.height - 1, 0, -1):
        out.append(_children(out[-1], index, level, kind).where(F.col("near") <= F.col("tau") * SLACK).select("query_id", "qvec", "node_id", "tau"))
    return out


def range_index(index: Index, queries: DataFrame, eps: float, *, exclude_self: bool = False, kind: str = "both") -> DataFrame:
    """(query_id, vec_id, dist) within ``eps`` in the reduced space."""
    qz = reduced_queries(queries, index.to)
    leaves = _within(index, _root(qz, index, F.lit(eps)), kind)[-1]
    return _scan(leaves, index, exclude_self).where(F.col("dist") <= eps)


def knn_refine(index: Index, queries: DataFrame, m: int, *, exclude_self: bool = False, kind: str = "both") -> DataFrame:
    """Exact answers in all dimensions: an orthonormal map never lengthens a distance.

    The m nearest of the index are fetched; their m-th full distance bounds every other answer's reduced distance, so
    one range search with it holds them all, and its objects are ranked by full distance.
    """
    near = rerank(knn_index(index, queries, m, exclude_self=exclude_self, kind=kind), index.source, queries, m)
    bound = near.groupBy("query_id").agg(F.max("dist").alias("tau"))
    qz = written(reduced_queries(queries, index.to).join(bound, "query_id"), "queries")
    leaves = _within(index, _root(qz, index, F.col("tau")), kind)[-1]
    rows = leaves.select("query_id", "qvec", "tau", F.col("node_id").alias("leaf_id")).join(index.entries, "leaf_id").where(vec_l2("qvec", "z") <= F.col("tau") * SLACK)
    rows = rows.where("query_id <> vec_id") if exclude_self else rows
    return rerank(rows.select("query_id", "vec_id"), index.source, queries, m)


def knn_self(index: Index, m: int) -> DataFrame:
    """The m nearest others of every object, in the reduced space."""
    queries = index.source.select(F.col("vec_id").alias("query_id"), F.col("vec").alias("qvec"))
    return knn_index(index, queries, m, exclude_self=True)


def nodes_read(index: Index, queries: DataFrame, results: DataFrame, kind: str = "sphere") -> DataFrame:
    """(query_id, node_id, level, created) of the nodes within the final m-th distance: what the best order of reading opens."""
    last = results.groupBy("query_id").agg(F.max("dist").alias("tau"))
    qz = reduced_queries(queries, index.to).join(last, "query_id")
    nodes = nodes_here(index)
    if nodes is not None:
        qz = qz.repartition(index.spark.sparkContext.defaultParallelism)
        tree = index.spark.sparkContext.broadcast(_Tree(nodes, index.height))
        return qz.select("query_id", "qvec", "tau").mapInArrow(lambda b: _within_here(b, tree.value, kind), "query_id long, node_id long, level int, created long")
    levels = _within(index, _root(written(qz, "queries"), index, F.col("tau")), kind)
    seen = levels[0].select("query_id", "node_id")
    for level in levels[1:]:
        seen = seen.unionByName(level.select("query_id", "node_id"))
    return seen.join(index.nodes.select("node_id", "level", "created"), "node_id").select("query_id", "node_id", "level", "created")


def node_reads(index: Index, queries: DataFrame, results: DataFrame, kind: str = "sphere", *, seen: DataFrame | None = None) -> DataFrame:
    """(query_id, reads). ``seen``: what ``nodes_read`` gave, where both kinds of reads are wanted."""
    return (nodes_read(index, queries, results, kind) if seen is None else seen).groupBy("query_id").agg(F.count(F.lit(1)).alias("reads"))


def disk_reads(index: Index, queries: DataFrame, results: DataFrame, cache_share: float = 0.25, kind: str = "sphere", *, seen: DataFrame | None = None) -> DataFrame:
    """(query_id, reads) of nodes that the cache does not hold: all inner nodes, then leaves in order of creation."""
    sizes = {r.leaf: r.n for r in index.nodes.groupBy((F.col("level") == 1).alias("leaf")).agg(F.count(F.lit(1)).alias("n")).collect()}
    total, inner = sum(sizes.values()), sizes.get(False, 0)
    held = max(0, round(total * cache_share) - inner)
    cached = index.nodes.where("level = 1").orderBy("created", "node_id").limit(held).select("node_id")
    seen = nodes_read(index, queries, results, kind) if seen is None else seen
    leaves = seen.where("level = 1").join(cached, "node_id", "left_anti")
    counts = leaves.groupBy(F.col("query_id").alias("q")).agg(F.count(F.lit(1)).alias("n"))
    return queries.select("query_id").join(counts, F.col("query_id") == F.col("q"), "left").select("query_id", F.coalesce("n", F.lit(0)).alias("reads"))
