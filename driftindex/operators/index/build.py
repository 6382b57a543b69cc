"""Building: page capacity, the packing by variance splits, the levels above, and the whole index."""

from __future__ import annotations

from collections.abc import Iterator
from math import ceil, floor

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, functions as F

from ...functions.vectors import matrix
from ...storage import written
from ..transforms import LinearMap, project
from .model import COLUMNS, NODES_IN_MEMORY, Index, Store, leaf_stats, lifted, lifted_here

#: Rows that one task packs by itself; larger sets are first cut into parts, round by round.
LOCAL_ROWS = 200_000
#: Parts that a round makes of one part at most, and the rows it looks at for each of them.
FAN, LOOK = 1024, 100


def page_capacity(k: int, page: int = 8192, coord_bytes: int = 4, overhead: int = 20) -> int:
    """Entries of k coordinates that fit a page."""
    return page // (coord_bytes * k + overhead)


def page_capacity_column(k: Column, page: int = 8192, coord_bytes: int = 4, overhead: int = 20) -> Column:
    return F.floor(F.lit(page) / (k * coord_bytes + overhead)).cast("int")


def split_size(n: int, b: int) -> int:
    """Rows of the first part: half of what fits two pages, else the whole pages nearest to half (halves go up)."""
    return n // 2 if n <= 2 * b else b * floor(n / (2 * b) + 0.5)


def split_size_column(n: Column, b: Column) -> Column:
    return F.when(n <= 2 * b, F.floor(n / 2)).otherwise(b * F.floor(n / (2 * b) + 0.5)).cast("long")


def pack_local(z: np.ndarray, ids: np.ndarray, capacity: int, split: str = "pages") -> np.ndarray:
    """Page number of each row: cut at the widest coordinate until a page fits; ties by id."""
    pages = np.zeros(len(ids), np.int64)
    page, stack = 0, [np.arange(len(ids))]
    while stack:
        rows = stack.pop()
        n = len(rows)
        if n <= capacity:
            pages[rows] = page
            page += 1
            continue
        part = z[rows]
        dim = int(np.round(part.var(0), 12).argmax())
        order = rows[np.lexsort((ids[rows], part[:, dim]))]
        m = split_size(n, capacity) if split == "pages" else n // 2
        stack += [order[m:], order[:m]]
    return pages


# -- cutting large sets ------------------------------------------------------------------------------
def _unit(ids: np.ndarray, salt: int) -> np.ndarray:
    """A number of [0, 1) for each id."""
    with np.errstate(over="ignore"):
        x = (ids.view(np.uint64) + np.uint64(salt * 2 + 1)) * np.uint64(0x9E3779B97F4A7C15)
        x ^= x >> np.uint64(32)
        x *= np.uint64(0xD6E8FEB86659FD93)
    return (x >> np.uint64(11)).astype(float) / (1 << 53)


def cut_tree(z: np.ndarray, ids: np.ndarray, parts: int, salt: int = 0) -> list[tuple[int, float, int, int]]:
    """Nodes (dimension, value, left, right) of cuts into about equal parts, at the widest dimension each.

    Left goes what is at most the value; where all coordinates are equal (dimension -1), a hash of the id decides.
    Children below 0 are parts: -1 is part 0.
    """
    nodes: list[list] = []
    made = 0
    stack = [(np.arange(len(ids)), parts, -1, 0)]
    while stack:
        rows, wanted, above, side = stack.pop()
        if wanted == 1 or (len(rows) < 2 and above >= 0):
            made += 1
            nodes[above][2 + side] = -made
            continue
        half = wanted // 2
        here = len(nodes)
        x = z[rows]
        var = np.round(x.var(0), 12) if len(rows) else np.zeros(1)
        if var.max(initial=0) > 0:
            dim = int(var.argmax())
            v = np.sort(x[:, dim])
            value = float(v[max(1, min(len(v) - 1, len(v) * half // wanted)) - 1])
            if value == v[-1]:
                value = float(v[v < v[-1]][-1])
            left = x[:, dim] <= value
            half = min(max(round(wanted * left.mean()), 1), wanted - 1)  # equal values may leave the sides uneven
        else:
            dim, value = -1, half / wanted
            left = _unit(ids[rows], salt + here) <= value
        nodes.append([dim, value, 0, 0])
        if above >= 0:
            nodes[above][2 + side] = here
        stack += [(rows[~left], wanted - half, here, 1), (rows[left], half, here, 0)]
    return [tuple(n) for n in nodes]


def _parts_of(tree: list[tuple[int, float, int, int]]) -> int:
    return sum((left < 0) + (right < 0) for _, _, left, right in tree)


def placed_by(tree: list[tuple[int, float, int, int]], z: np.ndarray, ids: np.ndarray, salt: int = 0) -> np.ndarray:
    """The part of each row."""
    out = np.zeros(len(ids), np.int64)
    stack = [(0, np.arange(len(ids)))]
    while stack:
        at, rows = stack.pop()
        if at < 0:
            out[rows] = -at - 1
        elif len(rows):
            dim, value, left, right = tree[at]
            low = (z[rows, dim] if dim >= 0 else _unit(ids[rows], salt + at)) <= value
            stack += [(left, rows[low]), (right, rows[~low])]
    return out


def _trees(wanted: dict[int, int], salt: int):
    def run(t: pa.Table) -> pa.Table:
        part, ids = t.column("part")[0].as_py(), t.column("vec_id").to_numpy()
        dims, values, left, right = (list(c) for c in zip(*cut_tree(matrix(t.column("z"), len(ids)), ids, wanted[part], salt), strict=True))
        return pa.table({"part": pa.array([part], pa.int64()), "dims": pa.array([dims], pa.list_(pa.int32())), "values": pa.array([values], pa.list_(pa.float64())), "lefts": pa.array([left], pa.list_(pa.int32())), "rights": pa.array([right], pa.list_(pa.int32()))})

    return run


def _cut(df: DataFrame, local_rows: int) -> DataFrame:
    """(vec_id, z, part) with at most ``local_rows`` rows a part.

    A round looks at a hashed sample of each part that is too large, works a tree of cuts out for it in one task,
    and moves its rows once; parts that fit are left where they are. A round divides by up to ``FAN``, so two do for 1e11
    rows. The driver holds the trees: a few numbers a part.
    """
    spark = df.sparkSession
    open_ = df.withColumn("part", F.lit(0).cast("long"))
    if df.limit(local_rows + 1).count() <= local_rows:
        return open_
    open_, done, free = written(open_, "cut"), None, 1
    for turn in range(60):
        sizes = {r.part: r.n for r in open_.groupBy("part").agg(F.count(F.lit(1)).alias("n")).collect()}
        large = {p: n for p, n in sizes.items() if n > local_rows}
        if not large:
            return open_ if done is None else done.unionByName(open_)
        wanted = {p: max(2, min(FAN, ceil(n / (0.75 * local_rows)))) for p, n in large.items()}
        table = F.broadcast(spark.createDataFrame([(p, min(1.0, LOOK * (wanted[p] + 20) / n)) for p, n in large.items()], "part long, rate double"))
        if len(large) < len(sizes):
            fit = open_.join(table.select("part"), "part", "left_anti").select("vec_id", "z", "part")
            done = fit if done is None else done.unionByName(fit)
        salt = turn << 20

        look = open_.join(table, "part").where(F.pmod(F.xxhash64("vec_id", F.lit(turn)), F.lit(1 << 30)) < F.col("rate") * (1 << 30)).select("vec_id", "z", "part")
        trees = {r.part: list(zip(r.dims, r["values"], r.lefts, r.rights, strict=True)) for r in look.groupBy("part").applyInArrow(_trees(wanted, salt), "part long, dims array<int>, values array<double>, lefts array<int>, rights array<int>").collect()}
        for p in large:  # a part of which the sample has nothing
            trees.setdefault(p, [(-1, 0.5, -1, -2)])
        first = {}
        for p in sorted(trees):
            first[p], free = free, free + _parts_of(trees[p])
        shared = spark.sparkContext.broadcast((trees, first))

        def move(batches: Iterator[pa.RecordBatch], shared=shared, salt=salt) -> Iterator[pa.RecordBatch]:
            trees, first = shared.value
            for b in batches:
                ids, parts = b.column("vec_id").to_numpy(), b.column("part").to_numpy()
                z = matrix(b.column("z"), b.num_rows)
                out = np.zeros(len(ids), np.int64)
                for p in np.unique(parts).tolist():
                    rows = np.flatnonzero(parts == p)
                    out[rows] = first[p] + placed_by(trees[p], z[rows], ids[rows], salt)
                yield pa.RecordBatch.from_arrays([b.column("vec_id"), b.column("z"), pa.array(out)], names=["vec_id", "z", "part"])

        open_ = written(open_.join(table.select("part"), "part").select("vec_id", "z", "part").mapInArrow(move, "vec_id long, z array<double>, part long"), "cut")
    raise RuntimeError("the set could not be cut into parts for one task")


# -- the tree --------------------------------------------------------------------------------------
def pack(df: DataFrame, capacity: int, *, split: str = "pages", local_rows: int = LOCAL_ROWS) -> DataFrame:
    """(vec_id, z, page, part): pages of at most ``capacity`` rows of (vec_id, z); a page's number has its part above bit 32."""

    def local(table: pa.Table) -> pa.Table:
        part = table.column("part")[0].as_py()
        ids = table.column("vec_id").to_numpy()
        pages = pack_local(matrix(table.column("z"), len(ids)), ids, capacity, split)
        return pa.table({"vec_id": table.column("vec_id"), "z": table.column("z"), "page": pa.array((part << 32) + pages), "part": table.column("part").cast(pa.int32())})

    return _cut(df.select("vec_id", "z"), local_rows).groupBy("part").applyInArrow(local, "vec_id long, z array<double>, page long, part int")


def _stacked_here(nodes: pa.Table, fanout: int, level: int, free: int) -> tuple[list[tuple], int]:
    """((node_id, parent_id, level, created) of this level and those above, height) in memory."""
    ids, z = nodes.column("node_id").to_numpy(), matrix(nodes.column("center"), nodes.num_rows)
    order = np.argsort(ids, kind="stable")
    ids, z = ids[order], z[order]
    rows: list[tuple] = []
    while len(ids) > 1:
        page = pack_local(z, ids, fanout)
        rows += [(i, free + p, level, i) for i, p in zip(ids.tolist(), page.tolist(), strict=True)]
        number = int(page.max()) + 1
        center = np.zeros((number, z.shape[1]))
        np.add.at(center, page, z)
        z, ids = center / np.bincount(page)[:, None], free + np.arange(number)
        free, level = free + number, level + 1
    rows.append((int(ids[0]), None, level, int(ids[0])))
    return rows, level


_LINKS = "node_id long, parent_id long, level int, created long"


def stack_levels(leaves: DataFrame, fanout: int, local_rows: int = LOCAL_ROWS) -> tuple[DataFrame, int]:
    """(tree, height) above (node_id, center) leaves: centres are packed level by level to one root.

    A level's numbers start above the greatest of the level below it, so no two nodes share one. Levels of few nodes
    are packed in the driver's memory, larger ones as tables.
    """
    spark, level, tree = leaves.sparkSession, 1, None
    nodes = leaves.select("node_id", "center")
    while True:
        free = nodes.agg(F.max("node_id")).first()[0] + 1
        if nodes.limit(NODES_IN_MEMORY + 1).count() <= NODES_IN_MEMORY:
            rows, height = _stacked_here(nodes.toArrow(), fanout, level, free)
            top = spark.createDataFrame(rows, _LINKS)
            return written(top if tree is None else tree.unionByName(top), "tree"), height
        packed = written(pack(nodes.select(F.col("node_id").alias("vec_id"), F.col("center").alias("z")), fanout, local_rows=local_rows), "stack")
        parent = (F.col("page") + F.lit(free)).alias("parent_id")
        links = packed.select(F.col("vec_id").alias("node_id"), parent, F.lit(level).alias("level"), F.col("vec_id").alias("created"))
        tree = links if tree is None else tree.unionByName(links)
        cells = packed.select(parent, F.posexplode("z").alias("pos", "v")).groupBy("parent_id", "pos").agg(F.avg("v").alias("v"))
        nodes = written(cells.groupBy(F.col("parent_id").alias("node_id")).agg(F.array_sort(F.collect_list(F.struct("pos", "v"))).alias("c")).select("node_id", F.transform("c", lambda x: x["v"]).alias("center")), "stack")
        level += 1


def build_index(df: DataFrame, to: LinearMap, capacity: int, fanout: int | None = None, *, split: str = "pages", local_rows: int = LOCAL_ROWS, bucket_rows: int = LOCAL_ROWS, epoch: int = 0) -> Index:
    """Bulk build over (vec_id, vec): reduce, pack into pages, stack the levels. An empty table raises.

    Parts next to each other share a bucket of about ``bucket_rows`` entries, what a later change reads and writes at least.
    """
    source = df.select("vec_id", "vec")
    z = project(source, to).select("vec_id", "z")
    packed = pack(z, capacity, split=split, local_rows=local_rows)
    bucket_of = lambda names: pa.array((names >> 32) // max(1, bucket_rows // local_rows), pa.int32())
    bucket = lambda part: F.floor(part / max(1, bucket_rows // local_rows)).cast("int")
    store = Store.create(packed.select("vec_id", F.col("page").alias("leaf_id"), "z", bucket(F.col("part")).alias("bucket")))
    if not store.paths:
        raise ValueError("an index needs at least one row")
    fanout = fanout or max(capacity, 2)
    here = leaf_stats(store.df()).limit(NODES_IN_MEMORY + 1).toArrow()
    if here.num_rows <= NODES_IN_MEMORY:
        rows, height = _stacked_here(here, fanout, 1, pc.max(here.column("node_id")).as_py() + 1)
        tree = pa.table([pa.array(c, pa.int64()) for c in zip(*rows, strict=True)], names=["node_id", "parent_id", "level", "created"])
        links = {r[0]: r for r in rows}
        names = here.column("node_id").to_numpy()
        more = [pa.array([links[i][c] for i in names.tolist()], pa.int64()) for c in (1, 3)]
        below = pa.Table.from_arrays([here.column("node_id"), more[0], pa.array(np.ones(len(names), np.int32)), more[1], bucket_of(names), *(here.column(c) for c in COLUMNS[5:])], names=list(COLUMNS))
        nodes = pa.concat_tables([t.cast(below.schema) for t in (below, *lifted_here(below, tree, 1, height))])
        return Index(store, written(df.sparkSession.createDataFrame(nodes).coalesce(1), "nodes"), source, to, capacity, fanout, height, epoch=epoch)
    leaves = written(leaf_stats(store.df()), "leaves")
    tree, height = stack_levels(leaves, fanout, local_rows)
    tree = tree.withColumn("bucket", F.when(F.col("level") == 1, bucket(F.shiftright("node_id", 32))))
    nodes = lifted(written(leaves.join(tree.where("level = 1"), "node_id"), "leaves"), tree, 1, height)
    return Index(store, nodes, source, to, capacity, fanout, height, epoch=epoch)
