"""Batches of inserts and deletes, with forced reinsertion, page splits and growth of the upper levels.

A batch descends to the leaf of nearest centres, level by level. Leaves over capacity give their farthest share back to
the root once a batch, then split; new leaves stay under the same parent, and parents over their fan-out split
alike, up to a new root. The result depends on the batch as a set, not on the order of its rows.

Entries are stored by bucket (a packed part, so neighbours lie together), and only the buckets of touched leaves are
read and written; extents are derived anew for these leaves and for the nodes above. The objects that were there
before are not read: known sums of untouched leaves stay, those of touched ones are forgotten until asked for.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, functions as F

from ...functions.vectors import matrix, vec_l2sq, vectors
from ...storage import written
from ..transforms import LinearMap, project
from .build import build_index
from .model import CELLS_IN_MEMORY, COLUMNS, ENTRIES, NODES_IN_MEMORY, Index, fresh_ids, leaf_stats, lifted, lifted_here, nodes_here, page_extents


_Levels = list[dict[int, tuple[np.ndarray, np.ndarray]]]


def _placed(z: np.ndarray, levels: _Levels, root: int) -> np.ndarray:
    """The leaf of each row: the nearest child at each level."""
    at = np.full(len(z), root, np.int64)
    for children in levels:
        for node in np.unique(at).tolist():
            rows = np.flatnonzero(at == node)
            ids, c = children[node]
            gap = ((z[rows, None, :] - c[None]) ** 2).sum(2) if len(rows) * len(ids) < 4_000_000 else np.stack([((z[rows] - x) ** 2).sum(1) for x in c], 1)
            at[rows] = ids[gap.argmin(1)]
    return at


def _descend(batches: Iterator[pa.RecordBatch], levels: _Levels, root: int) -> Iterator[pa.RecordBatch]:
    for b in batches:
        at = _placed(matrix(b.column("z"), b.num_rows), levels, root)
        yield pa.RecordBatch.from_arrays([b.column("vec_id"), pa.array(at), b.column("z")], names=["vec_id", "leaf_id", "z"])


def nearest_leaf(index: Index, rows: DataFrame, limit: int = NODES_IN_MEMORY) -> DataFrame:
    """(vec_id, leaf_id, z) of (vec_id, z): the nearest child at each level, ties to the lesser node."""
    rows = rows.select("vec_id", "z")
    root = index.nodes.where(F.col("level") == index.height).first().node_id
    if index.nodes.count() <= limit:
        found = index.nodes.select("node_id", "parent_id", "level", "center").where("parent_id IS NOT NULL").orderBy("node_id").collect()
        levels = []  # at most ``limit`` centres, as a broadcast
        for level in range(index.height - 1, 0, -1):
            by: dict[int, list] = {}
            for r in found:
                if r.level == level:
                    by.setdefault(r.parent_id, []).append(r)
            levels.append({p: (np.array([c.node_id for c in cs]), np.array([c.center for c in cs])) for p, cs in by.items()})
        shared = index.spark.sparkContext.broadcast(levels)
        return rows.mapInArrow(lambda b: _descend(b, shared.value, root), "vec_id long, leaf_id long, z array<double>")
    at = rows.withColumn("node", F.lit(root))
    for level in range(index.height - 1, 0, -1):
        nodes = index.nodes.where(F.col("level") == level).select("node_id", F.col("parent_id").alias("node"), "center")
        met = at.join(nodes, "node").select("vec_id", "z", "node_id", vec_l2sq("z", "center").alias("d"))
        at = met.groupBy("vec_id", "z").agg(F.min_by("node_id", F.struct("d", "node_id")).alias("node"))
    return at.select("vec_id", F.col("node").alias("leaf_id"), "z")


def split_local(z: np.ndarray, ids: np.ndarray, capacity: int, min_fill: float) -> np.ndarray:
    """Part of each row: the widest axis is cut where the summed variance is least, each side keeping ``min_fill``."""
    parts = np.zeros(len(ids), np.int64)
    made, stack = 1, [np.arange(len(ids))]
    while stack:
        rows = stack.pop()
        n = len(rows)
        if n <= capacity:
            continue
        x = z[rows]
        dim = int(np.round(x.var(0), 12).argmax())
        order = rows[np.lexsort((ids[rows], x[:, dim]))]
        v = z[order]
        low = max(1, int(np.ceil(min_fill * n)))
        at = np.arange(low, max(n - low, low) + 1)
        s, q = np.cumsum(v, 0), np.cumsum(v * v, 0)
        left = (q[at - 1] - s[at - 1] ** 2 / at[:, None]).sum(1)
        right = ((q[-1] - q[at - 1]) - (s[-1] - s[at - 1]) ** 2 / (n - at)[:, None]).sum(1)
        m = int(at[np.round(left + right, 12).argmin()])
        parts[order[m:]] = made
        made += 1
        stack += [order[m:], order[:m]]
    return parts


def _over(entries: DataFrame, capacity: int) -> DataFrame:
    return entries.groupBy("leaf_id").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > capacity).select("leaf_id")


def farthest(z: np.ndarray, ids: np.ndarray, share: float, capacity: int) -> np.ndarray:
    """The rows of a page (as a mask) that lie farthest from its centre: a share of its capacity."""
    out = np.zeros(len(ids), bool)
    out[np.lexsort((ids, -((z - z.mean(0)) ** 2).sum(1)))[: int(share * capacity)]] = True
    return out


def _farthest(share: float, capacity: int):
    def run(table: pa.Table) -> pa.Table:
        return table.append_column("out", pa.array(farthest(matrix(table.column("z"), table.num_rows), table.column("vec_id").to_numpy(), share, capacity)))

    return run


def _split_rows(capacity: int, min_fill: float):
    def run(table: pa.Table) -> pa.Table:
        return table.append_column("part", pa.array(split_local(matrix(table.column("z"), table.num_rows), table.column("vec_id").to_numpy(), capacity, min_fill)))

    return run


def _split_level(rows: DataFrame, parents: DataFrame, tree: DataFrame, base: int, capacity: int, min_fill: float, level: int) -> tuple[DataFrame, DataFrame]:
    """Splits the groups of ``rows`` (vec_id, leaf_id, z) that are listed in ``parents``: (rows, tree) with new nodes."""
    cut = rows.join(parents, "leaf_id").select("vec_id", "leaf_id", "z").groupBy("leaf_id").applyInArrow(_split_rows(capacity, min_fill), ENTRIES + ", part long")
    cut = written(cut, "split")
    new = fresh_ids(cut.where("part > 0").select("leaf_id", "part").distinct(), base)
    moved = cut.join(new, ["leaf_id", "part"], "left").select("vec_id", F.coalesce("new_id", "leaf_id").alias("leaf_id"), "z")
    kept = rows.join(parents, "leaf_id", "left_anti").select("vec_id", "leaf_id", "z")
    up = tree.where(F.col("level") == level).select(F.col("node_id").alias("leaf_id"), "parent_id", "bucket")
    grown = new.join(up, "leaf_id").select(F.col("new_id").alias("node_id"), "parent_id", F.lit(level).alias("level"), F.col("new_id").alias("created"), "bucket")
    return written(kept.unionByName(moved), "rows"), written(tree.unionByName(grown), "tree")


def _highest(tree: DataFrame) -> int:
    return tree.agg(F.max("node_id")).first()[0]


def _stored(index: Index, touched: list[int], rows: DataFrame, tree: DataFrame) -> Index:
    """The index with ``rows`` (vec_id, leaf_id, z) as all entries of the touched buckets; extents follow."""
    places = tree.where("level = 1").select(F.col("node_id").alias("leaf_id"), "bucket")
    store = index.store.replaced(touched, rows.join(places, "leaf_id"))
    stats = leaf_stats(store.of(touched)).join(tree.where("level = 1"), "node_id")
    others = index.nodes.where((F.col("level") == 1) & ~F.col("bucket").isin(touched))
    nodes = lifted(written(others.unionByName(stats.select(*others.columns)), "leaves"), tree, 1, index.height)
    sums = index.sums
    if sums is not None:
        sums = sums.join(others.select(F.col("node_id").alias("leaf_id")), "leaf_id", "left_semi")
    return index.with_(store=store, nodes=nodes, sums=sums)


def settled(index: Index, rows: DataFrame, *, touched: list[int] | None = None, kept: DataFrame | None = None, reinsert: bool = True) -> Index:
    """The index with ``rows`` (vec_id, leaf_id, z) in the leaves they name, its pages and fan-outs fitting again.

    ``kept``: what the ``touched`` buckets hold without them, if that has changed too.
    """
    rows = written(rows, "placed")
    more = {r.bucket for r in rows.select("leaf_id").distinct().join(index.buckets(), "leaf_id").select("bucket").distinct().collect()}
    touched, before = sorted(more | set(touched or ())), set(touched or ())
    held = index.store.of(b for b in touched if kept is None or b not in before)
    entries = held if kept is None else held.unionByName(kept.select("vec_id", "leaf_id", "z"))
    entries = written(entries.unionByName(rows.select("vec_id", "leaf_id", "z")), "rows")
    tree = index.tree()
    over = written(_over(entries, index.capacity), "over")
    if not over.isEmpty():
        if reinsert and index.reinsert > 0:
            far = entries.join(over, "leaf_id").select("vec_id", "leaf_id", "z").groupBy("leaf_id").applyInArrow(_farthest(index.reinsert, index.capacity), ENTRIES + ", out boolean")
            marked = written(far, "marked")
            staying = entries.join(over, "leaf_id", "left_anti").select("vec_id", "leaf_id", "z").unionByName(marked.where("NOT out").select("vec_id", "leaf_id", "z"))
            now = _stored(index, touched, written(staying, "staying"), tree)
            return settled(now, nearest_leaf(now, marked.where("out")), touched=touched, reinsert=False)
        entries, tree = _split_level(entries, over, tree, _highest(tree), index.capacity, index.min_fill, 1)
    return _fitted(_stored(index, touched, entries, tree) if index.height > 1 or over.isEmpty() else _rooted(index, touched, entries, tree))


def _rooted(index: Index, touched: list[int], entries: DataFrame, tree: DataFrame) -> Index:
    """A lone leaf was split: its parts get a root."""
    top = _highest(tree) + 1
    tree = tree.withColumn("parent_id", F.lit(top)).unionByName(index.spark.createDataFrame([(top, None, 2, top, None)], _LINKS))
    return _stored(index.with_(height=2), touched, entries, written(tree, "tree"))


_LINKS = "node_id long, parent_id long, level int, created long, bucket int"


def _fitted(index: Index) -> Index:
    """Nodes over the fan-out are split, level by level, up to a new root; only the node table is read."""
    level = 2
    while level <= index.height:
        children = index.nodes.where(F.col("level") == level - 1).select(F.col("node_id").alias("vec_id"), F.col("parent_id").alias("leaf_id"), F.col("center").alias("z"))
        wide = written(_over(children, index.fanout), "over")
        if not wide.isEmpty():
            tree = index.tree()
            rows, tree = _split_level(children, wide, tree, _highest(tree), index.fanout, index.min_fill, level)
            parents = rows.select(F.col("vec_id").alias("node_id"), F.lit(level - 1).alias("level"), F.col("leaf_id").alias("up"))
            tree = tree.join(parents, ["node_id", "level"], "left").select("node_id", F.coalesce("up", "parent_id").alias("parent_id"), "level", "created", "bucket")
            height = index.height
            if level == height:  # the root was split
                tree = written(tree, "tree")
                top = _highest(tree) + 1
                tree = tree.withColumn("parent_id", F.when(F.col("level") == height, F.lit(top)).otherwise(F.col("parent_id"))).unionByName(index.spark.createDataFrame([(top, None, height + 1, top, None)], _LINKS))
                height += 1
            tree = written(tree, "tree")
            leaves = index.nodes.where("level = 1").drop("parent_id").join(tree.where("level = 1").select("node_id", "parent_id"), "node_id")
            index = index.with_(nodes=lifted(written(leaves.select(*index.nodes.columns), "leaves"), tree, 1, height), height=height)
        level += 1
    return index


def _runs(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts of the runs of equal keys, and the end of the last beside them."""
    starts = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]]) if len(keys) else np.zeros(0, np.int64)
    return starts, np.r_[starts[1:], len(keys)]


class _Here:
    """An index of which the nodes and the entries that a change touches are in the driver's memory; the steps are those of ``settled``."""

    def __init__(self, index: Index, nodes: pa.Table):
        self.index, self.height, self.nodes = index, index.height, nodes
        links = nodes.select(["node_id", "parent_id", "level", "created", "bucket"]).to_pydict()
        self.tree = {node: [*link] for node, *link in zip(*links.values(), strict=True)}
        self.touched: list[int] = []
        self.ids, self.leaf, self.z = np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros((0, index.to.k))

    def placed(self, z: np.ndarray) -> np.ndarray:
        ids, level = self.nodes.column("node_id").to_numpy(), self.nodes.column("level").to_numpy()
        up, center = self.nodes.column("parent_id").fill_null(-1).to_numpy(), matrix(self.nodes.column("center"), self.nodes.num_rows)
        levels = []
        for at in range(self.height - 1, 0, -1):
            rows = np.flatnonzero(level == at)
            rows = rows[np.lexsort((ids[rows], up[rows]))]
            levels.append({int(up[rows[a]]): (ids[rows[a:b]], center[rows[a:b]]) for a, b in zip(*_runs(up[rows]), strict=True)})
        return _placed(z, levels, int(ids[level == self.height][0]))

    def held(self, buckets: set[int]) -> int:
        """Entries of these buckets."""
        counts = zip(self.nodes.column("bucket").to_pylist(), self.nodes.column("cnt").to_pylist(), self.nodes.column("level").to_pylist(), strict=True)
        return sum(n for bucket, n, level in counts if level == 1 and bucket in buckets)

    def enter(self, ids: np.ndarray, z: np.ndarray) -> bool:
        """Puts rows into their nearest leaves, whose buckets are fetched; False where they are too many to be held."""
        leaf = self.placed(z)
        new = {self.tree[i][3] for i in np.unique(leaf).tolist()} - set(self.touched)
        if (len(self.ids) + len(ids) + self.held(new)) * max(self.index.to.k, 1) > CELLS_IN_MEMORY:
            return False
        parts = [(self.ids, self.leaf, self.z), (ids, leaf, z)]
        if new:
            t = self.index.store.of(sorted(new)).select("vec_id", "leaf_id", "z").toArrow()
            if t.num_rows:
                parts.append((t.column("vec_id").to_numpy(), t.column("leaf_id").to_numpy(), matrix(t.column("z"), t.num_rows)))
        self.touched = sorted(new | set(self.touched))
        self.ids, self.leaf, self.z = (np.concatenate(x) for x in zip(*parts, strict=True))
        order = np.lexsort((self.ids, self.leaf))
        self.ids, self.leaf, self.z = self.ids[order], self.leaf[order], self.z[order]
        return True

    def derive(self) -> None:
        """The node table anew: leaves of the touched buckets from their entries, the levels above from these."""
        starts, _ = _runs(self.leaf)
        center, radius, lo, hi, cnt = page_extents(self.z, starts)
        names = self.leaf[starts]
        mine = pa.array(np.isin(self.nodes.column("bucket").fill_null(-1).to_numpy(), self.touched))
        others = self.nodes.filter(pc.and_(pc.equal(self.nodes.column("level"), 1), pc.invert(mine)))
        old = others.column("node_id").to_numpy()
        parent, _, created, bucket = zip(*(self.tree[i] for i in [*old.tolist(), *names.tolist()]), strict=True)
        both = lambda c, x: vectors(np.concatenate([matrix(others.column(c), len(old)), x]) if len(old) else x)
        flat = lambda c, x, kind: pa.array(np.concatenate([others.column(c).to_numpy(), x]), kind)
        n = len(old) + len(names)
        columns = [flat("node_id", names, pa.int64()), pa.array(parent, pa.int64()), pa.array(np.ones(n, np.int32)), pa.array(created, pa.int64()), pa.array(bucket, pa.int32())]
        below = pa.Table.from_arrays([*columns, both("center", center), flat("radius", radius, pa.float64()), both("lo", lo), both("hi", hi), flat("cnt", cnt, pa.int64())], names=list(COLUMNS))
        self.lift(below)

    def lift(self, below: pa.Table) -> None:
        above = [(i, parent, level, created) for i, (parent, level, created, _) in self.tree.items() if level > 1]
        links = pa.table([pa.array(x, pa.int64()) for x in zip(*above, strict=True)] if above else [pa.array([], pa.int64())] * 4, names=["node_id", "parent_id", "level", "created"])
        self.nodes = pa.concat_tables([t.cast(below.schema) for t in (below, *lifted_here(below, links, 1, self.height))]).combine_chunks()

    def over(self) -> list[tuple[int, int]]:
        """The runs of entries in leaves over capacity."""
        return [(a, b) for a, b in zip(*_runs(self.leaf), strict=True) if b - a > self.index.capacity]

    def reinsert(self) -> bool:
        """The farthest share of each leaf over capacity goes back to the root; False where too many rows would be held."""
        index, out = self.index, np.zeros(len(self.ids), bool)
        for a, b in self.over():
            out[a:b] = farthest(self.z[a:b], self.ids[a:b], index.reinsert, index.capacity)
        ids, z = self.ids[out], self.z[out]
        self.ids, self.leaf, self.z = self.ids[~out], self.leaf[~out], self.z[~out]
        self.derive()
        return not len(ids) or self.enter(ids, z)

    def split(self) -> None:
        """Leaves over capacity are split under their parents, a lone one gets a root."""
        free, over = max(self.tree) + 1, self.over()
        for a, b in over:
            parts = split_local(self.z[a:b], self.ids[a:b], self.index.capacity, self.index.min_fill)
            parent, level, _, bucket = self.tree[int(self.leaf[a])]
            for part in range(1, int(parts.max()) + 1):
                self.tree[free] = [parent, level, free, bucket]
                self.leaf[a:b][parts == part] = free
                free += 1
        if over and self.height == 1:
            self.root()
        order = np.lexsort((self.ids, self.leaf))
        self.ids, self.leaf, self.z = self.ids[order], self.leaf[order], self.z[order]
        self.derive()

    def root(self) -> None:
        top = max(self.tree) + 1
        for link in self.tree.values():
            if link[1] == self.height:
                link[0] = top
        self.height += 1
        self.tree[top] = [None, self.height, top, None]

    def fit(self) -> None:
        """Nodes over the fan-out are split, level by level, up to a new root."""
        level = 2
        while level <= self.height:
            children = self.nodes.filter(pc.equal(self.nodes.column("level"), level - 1))
            ids, up, center = children.column("node_id").to_numpy(), children.column("parent_id").to_numpy(), matrix(children.column("center"), children.num_rows)
            order = np.lexsort((ids, up))
            ids, up, center = ids[order], up[order], center[order]
            wide = [(a, b) for a, b in zip(*_runs(up), strict=True) if b - a > self.index.fanout]
            free = max(self.tree) + 1
            for a, b in wide:
                parts = split_local(center[a:b], ids[a:b], self.index.fanout, self.index.min_fill)
                for part in range(1, int(parts.max()) + 1):
                    self.tree[free] = [self.tree[int(up[a])][0], level, free, None]
                    for i in ids[a:b][parts == part].tolist():
                        self.tree[i][0] = free
                    free += 1
            if wide:
                if level == self.height:
                    self.root()
                below = self.nodes.filter(pc.equal(self.nodes.column("level"), 1))
                parents = pa.array([self.tree[i][0] for i in below.column("node_id").to_pylist()], pa.int64())
                self.lift(below.set_column(below.schema.get_field_index("parent_id"), "parent_id", parents).combine_chunks())
            level += 1

    def stored(self) -> Index:
        index, spark = self.index, self.index.spark
        bucket = pa.array([self.tree[i][3] for i in self.leaf.tolist()], pa.int32())
        rows = spark.createDataFrame(pa.table({"vec_id": self.ids, "leaf_id": self.leaf, "z": vectors(self.z), "bucket": bucket}))
        sums = index.sums
        if sums is not None:
            kept = index.nodes.where((F.col("level") == 1) & ~F.col("bucket").isin(self.touched))
            sums = sums.join(kept.select(F.col("node_id").alias("leaf_id")), "leaf_id", "left_semi")
        nodes = written(spark.createDataFrame(self.nodes).coalesce(1), "nodes")  # a few numbers a node
        return index.with_(store=index.store.replaced(self.touched, rows.coalesce(len(self.touched))), nodes=nodes, height=self.height, sums=sums)


def _entered_here(index: Index, rows: DataFrame, reinsert: bool) -> Index | None:
    most = CELLS_IN_MEMORY // max(index.to.k, 1)
    batch = rows.limit(most + 1).toArrow()
    nodes = nodes_here(index) if batch.num_rows <= most else None
    if nodes is None:
        return None
    if not batch.num_rows:
        return index
    here = _Here(index, nodes)
    if not here.enter(batch.column("vec_id").to_numpy(), matrix(batch.column("z"), batch.num_rows)):
        return None
    if reinsert and index.reinsert > 0 and here.over() and not here.reinsert():
        return None
    here.split()
    here.fit()
    return here.stored()


def entered(index: Index, rows: DataFrame, *, reinsert: bool = True) -> Index:
    """The index with ``rows`` (vec_id, z) in their nearest leaves, pages and fan-outs fitting again.

    As long as the nodes, and the entries of the touched buckets, fit the driver's memory they are worked out there; beyond that, by tables.
    """
    rows = rows if hasattr(rows, "stored_at") else written(rows.select("vec_id", "z"), "entering")
    done = _entered_here(index, rows, reinsert)
    return settled(index, nearest_leaf(index, rows), reinsert=reinsert) if done is None else done


def insert(index: Index, df: DataFrame) -> Index:
    """The index with the rows (vec_id, vec) added; ids must be new."""
    batch = written(project(df.select("vec_id", "vec"), index.to), "batch")
    if batch.isEmpty():
        return index
    return entered(index.with_batch(batch), batch)


def delete(index: Index, ids: DataFrame) -> Index:
    """The index without the rows whose vec_id is in ``ids``; leaves under the minimum fill are dissolved and reinserted.

    One scan of the entries' ids finds the leaves. Inner nodes stay while anything is below them, with one child too,
    so that all leaves keep their depth.
    """
    gone = written(ids.select("vec_id").distinct(), "gone")
    hit = written(index.entries.select("vec_id", "leaf_id").join(gone, "vec_id", "left_semi").select("leaf_id").distinct().join(index.buckets(), "leaf_id"), "hit")
    touched = sorted(r.bucket for r in hit.select("bucket").distinct().collect())
    if not touched:
        return index
    kept = written(index.store.of(touched).join(gone, "vec_id", "left_anti").select("vec_id", "leaf_id", "z"), "kept")
    counts = kept.groupBy("leaf_id").agg(F.count(F.lit(1)).alias("n"))
    low = written(counts.join(hit.select("leaf_id"), "leaf_id", "left_semi").where(F.col("n") < index.min_fill * index.capacity).select("leaf_id"), "low")
    whole = kept.join(low, "leaf_id", "left_anti").select("vec_id", "leaf_id", "z")
    index = index.with_batch(deletes=gone)
    if whole.isEmpty() and len(touched) == len(index.store.paths):  # too few rows to dissolve a leaf
        if kept.isEmpty():
            raise ValueError("the index would be empty")
        return _stored(index, touched, kept, index.tree())
    now = _stored(index, touched, whole, index.tree())
    return now if low.isEmpty() else entered(now, kept.join(low, "leaf_id", "left_semi"))


def build_dynamic(df: DataFrame, first: DataFrame, to: LinearMap, capacity: int, fanout: int | None = None, batches: int = 2) -> Index:
    """An index begun on ``first`` and grown by batches of the other rows of ``df``, in order of their ids."""
    first = written(first.select("vec_id", "vec"), "first")
    index = build_index(first, to, capacity, fanout)
    rest = df.select("vec_id", "vec").join(first.select("vec_id"), "vec_id", "left_anti")
    cuts = rest.approxQuantile("vec_id", [i / batches for i in range(1, batches)], 0.001) if batches > 1 else []
    bounds = [None, *cuts, None]
    for low, high in zip(bounds, bounds[1:], strict=False):
        part = rest if low is None else rest.where(F.col("vec_id") > low)
        part = part if high is None else part.where(F.col("vec_id") <= high)
        index = insert(index, part)
    return index
