"""Putting a recomputed map into an existing index: rebuild, refit, or a hybrid of both."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from ...functions.vectors import matrix
from ...storage import children, new_path
from ..transforms import LinearMap, project
from .build import build_index, pack_local
from .change import build_dynamic, entered
from .model import ENTRIES, Index, Store, dense_ids, lifted, node_extents, page_extents, with_extents


def reproject_entries(index: Index, to: LinearMap) -> DataFrame:
    """The entries with the new reduced coordinates, in the leaves they are in: one join on the id."""
    rows = index.entries.select("vec_id", "leaf_id").join(index.source, "vec_id")
    return project(rows, to).select("vec_id", "leaf_id", "z")


def index_rebuild(index: Index, to: LinearMap, how: str = "pack") -> Index:
    """A new tree: packed in bulk, cut at medians, or grown by batches of inserts."""
    if how == "insert":
        first = index.source.orderBy("vec_id").limit(max(index.capacity, 1))
        return build_dynamic(index.source, first, to, index.capacity, index.fanout).with_(epoch=index.epoch + 1)
    if how not in ("pack", "median"):
        raise ValueError("how is pack, median or insert")
    return build_index(index.source, to, index.capacity, index.fanout, split="pages" if how == "pack" else "median", epoch=index.epoch + 1)


def index_refit(index: Index, to: LinearMap) -> Index:
    """The same structure with new coordinates; extents follow bottom-up. The objects are read once, for their coordinates."""
    store = Store.create(reproject_entries(index, to).join(index.buckets(), "leaf_id"))
    return index.with_(store=store, nodes=with_extents(store.df(), index.tree(), index.height), to=to, epoch=index.epoch + 1)


def misfits(z: np.ndarray, ids: np.ndarray, radius_cut: float = 0.5, max_share: float = 0.05, rule: str = "farthest_prefix", min_one: bool = False) -> np.ndarray:
    """Rows (as a mask) whose removal cuts the radius around the unmoved centre to ``radius_cut`` of it or less.

    farthest_prefix: the fewest farthest rows that do so together. single: the farthest alone, again and again.
    """
    n = len(ids)
    most = max(int(max_share * n), 1 if min_one else 0)
    far = np.sqrt(((z - z.mean(0)) ** 2).sum(1))
    order = np.lexsort((ids, -far))
    d = far[order]
    take = 0
    if rule == "farthest_prefix":
        take = next((t for t in range(1, min(most, n - 1) + 1) if d[t] <= radius_cut * d[0]), 0)
    elif rule == "single":
        while take < min(most, n - 1) and d[take + 1] <= radius_cut * d[take]:
            take += 1
    else:
        raise ValueError("rule is farthest_prefix or single")
    out = np.zeros(n, bool)
    out[order[:take]] = True
    return out


def choose_level(index: Index, mem_bytes: int) -> int:
    """The highest level whose largest subtree fits the memory of a task; at least 1."""
    sizes = {r.level: r.n for r in index.nodes.groupBy("level").agg(F.max("cnt").alias("n")).collect()}
    return max([level for level, n in sizes.items() if n * (index.to.k + 2) * 8 <= mem_bytes], default=1)


_NODE = "level int, radius double, lo array<double>, hi array<double>, cnt long"


def _repack(base: int, level: int, capacity: int, fanout: int, reinsert: bool, radius_cut: float, max_share: float, rule: str, min_one: bool):
    """One subtree in one task: misfits out, pages packed, the levels between packed on the pages' centres, extents of all.

    Rows of kind 0 are entries, of kind 1 new nodes (node in vec_id, parent in leaf_id, centre in z), of kind 2 misfits.
    """

    def run(table: pa.Table) -> pa.Table:
        n = table.num_rows
        z, ids = matrix(table.column("z"), n), table.column("vec_id").to_numpy()
        subtree, order = table.column("subtree")[0].as_py(), table.column("ord")[0].as_py()
        out = misfits(z, ids, radius_cut, max_share, rule, min_one) if reinsert else np.zeros(n, bool)
        leaf = table.column("leaf_id").to_numpy().copy()
        nodes: list[tuple] = []
        if level > 1:
            rows = np.flatnonzero(~out)
            page = pack_local(z[rows], ids[rows], capacity)
            rows, page = rows[np.argsort(page, kind="stable")], np.sort(page)
            parts = page_extents(z[rows], np.flatnonzero(np.r_[True, page[1:] != page[:-1]]))
            free = base + (order << 32)
            leaf[rows] = free + page
            for step in range(1, level):
                center, radius, lo, hi, cnt = parts
                names = free + np.arange(len(cnt))
                free += len(cnt)
                above = pack_local(center, names, fanout) if step < level - 1 else None
                parents = np.full(len(cnt), subtree) if above is None else free + above
                nodes += zip(names.tolist(), parents.tolist(), center.tolist(), [step] * len(cnt), radius.tolist(), lo.tolist(), hi.tolist(), cnt.tolist(), strict=True)
                if above is not None:
                    by = np.argsort(above, kind="stable")
                    starts = np.flatnonzero(np.r_[True, above[by][1:] != above[by][:-1]])
                    parts = node_extents(*(x[by] for x in (center, radius, lo, hi, cnt)), starts)
        bucket = table.column("bucket")[0].as_py()
        m = len(nodes)
        columns = list(zip(*nodes, strict=True)) if m else [()] * 8
        first = pa.table({"kind": pa.array(np.where(out, 2, 0), pa.int32()), "bucket": pa.array([bucket] * n, pa.int32()), "vec_id": table.column("vec_id"), "leaf_id": pa.array(leaf), "z": table.column("z"), "level": pa.nulls(n, pa.int32()), "radius": pa.nulls(n, pa.float64()), "lo": pa.nulls(n, pa.list_(pa.float64())), "hi": pa.nulls(n, pa.list_(pa.float64())), "cnt": pa.nulls(n, pa.int64())})
        more = pa.table({"kind": pa.array([1] * m, pa.int32()), "bucket": pa.array([bucket] * m, pa.int32()), **{name: pa.array(list(c), first.schema.field(name).type) for name, c in zip(("vec_id", "leaf_id", "z", "level", "radius", "lo", "hi", "cnt"), columns, strict=True)}})
        return pa.concat_tables([first.cast(more.schema), more])

    return run


def index_hybrid(index: Index, to: LinearMap, level: int | None = 2, *, mem_bytes: int = 256 << 20, reinsert: bool = True, radius_cut: float = 0.5, max_share: float = 0.05, misfit_rule: str = "farthest_prefix", min_one: bool = False) -> Index:
    """Structure reused from ``level`` up, each subtree there packed anew, its misfits inserted from the root.

    One shuffle by subtree carries the reduced rows, and its tasks give the entries and the new nodes with their
    extents; only the levels above are derived after it. With ``level=None`` it is the highest whose subtrees fit
    ``mem_bytes``. Level 1 leaves the pages' members as they are.
    """
    level = choose_level(index, mem_bytes) if level is None else level
    if not 1 <= level <= index.height:
        raise ValueError(f"level is between 1 and {index.height}")
    spark = index.spark
    tops = index.nodes.where(F.col("level") == level).select(F.col("node_id").alias("subtree"))
    base = index.nodes.agg(F.max("node_id")).first()[0] + 1
    share = len(index.store.paths) / tops.count()
    below = index.ancestors(level).withColumnRenamed("ancestor", "subtree").join(dense_ids(tops, "ord"), "subtree")
    if level == 1:
        below = below.join(index.buckets(), "leaf_id")
    else:
        below = below.withColumn("bucket", F.floor(F.col("ord") * share).cast("int"))
    run = _repack(base, level, index.capacity, index.fanout, reinsert, radius_cut, max_share, misfit_rule, min_one)
    tagged = reproject_entries(index, to).join(below, "leaf_id").select("vec_id", "subtree", "ord", "bucket", "leaf_id", "z")
    path = new_path(spark, "repacked")
    tagged.groupBy("subtree").applyInArrow(run, f"kind int, bucket int, {ENTRIES}, {_NODE}").write.partitionBy("kind", "bucket").parquet(path)
    kinds = children(spark, path, "kind=")
    store = Store.found(spark, f"{path}/kind=0")
    if level == 1:
        nodes = with_extents(store.df(), index.tree(), index.height)
    else:
        made = spark.read.schema(f"bucket int, {ENTRIES}, {_NODE}").option("basePath", f"{path}/kind=1").parquet(f"{path}/kind=1")
        made = made.select(F.col("vec_id").alias("node_id"), F.col("leaf_id").alias("parent_id"), "level", F.col("vec_id").alias("created"), F.when(F.col("level") == 1, F.col("bucket")).alias("bucket"), F.col("z").alias("center"), "radius", "lo", "hi", "cnt")
        nodes = lifted(made, index.tree().where(F.col("level") >= level), level - 1, index.height)
    now = index.with_(store=store, nodes=nodes, to=to, epoch=index.epoch + 1, sums=index.sums if level == 1 else None)
    if "kind=2" not in kinds:
        return now
    moved = spark.read.schema(ENTRIES).parquet(f"{path}/kind=2")
    return entered(now, moved, reinsert=False)
