"""The index as tables: entries (objects in leaf pages, stored by bucket) and nodes (the tree above them, with extents)."""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from ...functions.vectors import matrix, vectors, whole_keys
from ...storage import children, new_path, written
from ..transforms import LinearMap

VECTORS = "vec_id long, vec array<double>"
ENTRIES = "vec_id long, leaf_id long, z array<double>"
#: ``bucket`` is set at level 1: where the leaf's entries are stored.
TREE = "node_id long, parent_id long, level int, created long, bucket int"
_STATS = "node_id long, center array<double>, radius double, lo array<double>, hi array<double>, cnt long"
#: Leaves up to so many have the levels above worked out in the driver's memory; above more of them a shuffle a level does it.
NODES_IN_MEMORY = 100_000
#: Coordinates (of nodes, or of the entries that a change touches) that the driver holds, or that travel with the tasks: 64 MB of doubles.
CELLS_IN_MEMORY = 8_000_000
#: Batches of changed objects that are kept as tables of their own before they are put together.
PIECES = 32


class Store:
    """Entries by bucket, each bucket a few Parquet folders: a change reads and writes the buckets it touches."""

    def __init__(self, spark: SparkSession, paths: dict[int, tuple[str, ...]]):
        self.spark, self.paths = spark, paths

    @classmethod
    def create(cls, rows: DataFrame) -> Store:
        """From (vec_id, leaf_id, z, bucket)."""
        return cls(rows.sparkSession, {}).replaced((), rows)

    @classmethod
    def found(cls, spark: SparkSession, folder: str) -> Store:
        """The buckets written to a folder by ``partitionBy("bucket")``."""
        return cls(spark, {int(name.split("=")[1]): (f"{folder}/{name}",) for name in children(spark, folder, "bucket=")})

    def of(self, buckets: Iterable[int]) -> DataFrame:
        paths = [p for b in buckets for p in self.paths.get(b, ())]
        return self.spark.read.schema(ENTRIES).parquet(*paths) if paths else self.spark.createDataFrame([], ENTRIES)

    def df(self) -> DataFrame:
        return self.of(sorted(self.paths))

    def replaced(self, buckets: Iterable[int], rows: DataFrame) -> Store:
        """These buckets hold ``rows`` from now on; the others stay as they are."""
        path = new_path(self.spark, "entries")
        rows.select("vec_id", "leaf_id", "z", "bucket").write.partitionBy("bucket").parquet(path)
        left = {b: p for b, p in self.paths.items() if b not in set(buckets)}
        return Store(self.spark, left | Store.found(self.spark, path).paths)


@dataclass
class Index:
    """Entries, nodes, and the full vectors they point to; level 1 are leaf pages, the greatest level is the root.

    ``base`` with the tables of later batches (``added``, and ids in ``gone``) makes up ``source``. ``sums`` holds the
    sums of the full vectors of leaves as far as they are known; a change forgets those of the leaves it touches.
    """

    store: Store
    nodes: DataFrame
    base: DataFrame
    to: LinearMap
    capacity: int
    fanout: int
    height: int
    min_fill: float = 0.4
    reinsert: float = 0.3
    epoch: int = 0
    added: tuple[str, ...] = ()
    gone: tuple[str, ...] = ()
    sums: DataFrame | None = None

    @property
    def spark(self):
        return self.nodes.sparkSession

    @property
    def entries(self) -> DataFrame:
        return self.store.df()

    @property
    def source(self) -> DataFrame:
        """(vec_id, vec) of all objects: a plan of constant size, however many batches came."""
        df = self.base.select("vec_id", "vec")
        if self.added:
            df = df.unionByName(self.spark.read.schema(VECTORS).parquet(*self.added))
        return df.join(self.spark.read.schema("vec_id long").parquet(*self.gone), "vec_id", "left_anti") if self.gone else df

    def with_batch(self, inserts: DataFrame | None = None, deletes: DataFrame | None = None) -> Index:
        """The index with a batch in its source; many batches are put together now and then."""
        out = self
        if inserts is not None:
            back = self.gone and not inserts.join(self.spark.read.schema("vec_id long").parquet(*self.gone), "vec_id", "left_semi").isEmpty()
            if back or len(self.added) + len(self.gone) >= PIECES:
                out = replace(out, base=written(out.source, "source"), added=(), gone=())
            path = getattr(inserts, "stored_at", None)
            if path is None:
                path = new_path(self.spark, "added")
                inserts.select("vec_id", "vec").write.parquet(path)
            out = replace(out, added=(*out.added, path))
        if deletes is not None:
            path = new_path(self.spark, "gone")
            deletes.select("vec_id").write.parquet(path)
            out = replace(out, gone=(*out.gone, path))
        return out

    def stored(self) -> set[str]:
        """The folders that hold this index's own tables."""
        frames = {getattr(f, "stored_at", None) for f in (self.nodes, self.base, self.sums)} - {None}
        return frames | {p.rsplit("/bucket=", 1)[0].removesuffix("/kind=0") for ps in self.store.paths.values() for p in ps} | {*self.added, *self.gone}

    def tree(self) -> DataFrame:
        return self.nodes.select("node_id", "parent_id", "level", "created", "bucket")

    def buckets(self) -> DataFrame:
        return self.nodes.where("level = 1").select(F.col("node_id").alias("leaf_id"), "bucket")

    def leaf_sums(self) -> DataFrame:
        """(leaf_id, sum_vec) of all leaves; only those not known yet are added up from their objects."""
        rows = self.entries.select("vec_id", "leaf_id")
        if self.sums is not None:
            rows = rows.join(self.buckets().select("leaf_id").join(self.sums, "leaf_id", "left_anti"), "leaf_id", "left_semi")
        found = vector_sums(rows.join(self.source, "vec_id").select("leaf_id", "vec"), "leaf_id")
        self.sums = written(found if self.sums is None else self.sums.unionByName(found), "sums")
        return self.sums

    def centroids(self, level: int = 1) -> DataFrame:
        """(node_id, vec, cnt): centroids, in all dimensions, of the subtrees at a level; level 0 are the rows."""
        if level == 0:
            return self.source.join(self.entries.select("vec_id"), "vec_id", "left_semi").select(F.col("vec_id").alias("node_id"), "vec", F.lit(1).cast("long").alias("cnt"))
        sums = self.leaf_sums().join(self.buckets().select("leaf_id"), "leaf_id", "left_semi").withColumnRenamed("leaf_id", "node_id")
        if level > 1:
            above = sums.join(self.ancestors(level).withColumnRenamed("leaf_id", "node_id"), "node_id")
            sums = vector_sums(above.select("ancestor", F.col("sum_vec").alias("vec")), "ancestor").withColumnRenamed("ancestor", "node_id")
        counts = self.nodes.where(F.col("level") == level).select("node_id", "cnt")
        return sums.join(counts, "node_id").select("node_id", F.transform("sum_vec", lambda x: x / F.col("cnt")).alias("vec"), "cnt")

    def centroids_by_scan(self, level: int = 1) -> DataFrame:
        """The same by walking the leaves and fetching the objects: what known sums save, and their check."""
        rows = self.entries.select("vec_id", "leaf_id").join(self.ancestors(level), "leaf_id").join(self.source, "vec_id")
        counts = self.nodes.where(F.col("level") == level).select("node_id", "cnt")
        sums = vector_sums(rows.select("ancestor", "vec"), "ancestor").withColumnRenamed("ancestor", "node_id").join(counts, "node_id")
        return sums.select("node_id", F.transform("sum_vec", lambda x: x / F.col("cnt")).alias("vec"), "cnt")

    def ancestors(self, level: int) -> DataFrame:
        """(leaf_id, ancestor): the node above each leaf at a level (1: itself)."""
        up = self.tree()
        found = up.where("level = 1").select(F.col("node_id").alias("leaf_id"), F.col("node_id").alias("ancestor"))
        for at in range(1, level):
            step = up.where(F.col("level") == at).select(F.col("node_id").alias("ancestor"), "parent_id")
            found = found.join(step, "ancestor").select("leaf_id", F.col("parent_id").alias("ancestor"))
        return found

    def with_(self, **changes) -> Index:
        return replace(self, **changes)


# -- statistics ------------------------------------------------------------------------------------
def grouped(df: DataFrame, key: str, stats: Callable[[pa.Table, np.ndarray, np.ndarray], pa.RecordBatch], schema: str = _STATS) -> DataFrame:
    """One shuffle by ``key``, sorted, then block statistics of complete keys."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table, keys, starts in whole_keys(batches, key):
            yield stats(table, keys, starts)

    return df.repartition(key).sortWithinPartitions(key).mapInArrow(run, schema)


def vector_sums(df: DataFrame, key: str) -> DataFrame:
    """(key, sum_vec) of (key, vec); each task sends one sum of what it has of a key."""

    def part(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                keys, at = np.unique(b.column(key).to_numpy(), return_inverse=True)
                x = matrix(b.column("vec"), b.num_rows)
                sums = np.zeros((len(keys), x.shape[1]))
                np.add.at(sums, at, x)
                yield pa.RecordBatch.from_arrays([pa.array(keys), vectors(sums)], names=[key, "vec"])

    def whole(table: pa.Table, keys: np.ndarray, starts: np.ndarray) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(keys), vectors(np.add.reduceat(matrix(table.column("vec"), table.num_rows), starts, axis=0))], names=[key, "sum_vec"])

    return grouped(df.mapInArrow(part, f"{key} long, vec array<double>"), key, whole, f"{key} long, sum_vec array<double>")


def _batch(keys, center, radius, lo, hi, cnt) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(keys, pa.int64()), vectors(center), pa.array(radius, pa.float64()), vectors(lo), vectors(hi), pa.array(cnt, pa.int64())], names=["node_id", "center", "radius", "lo", "hi", "cnt"])


def page_extents(z: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, ...]:
    """(center, radius, lo, hi, cnt) of runs of rows."""
    cnt = np.diff(np.r_[starts, len(z)])
    center = np.add.reduceat(z, starts, axis=0) / cnt[:, None]
    far = np.sqrt(((z - np.repeat(center, cnt, axis=0)) ** 2).sum(1))
    return center, np.maximum.reduceat(far, starts), np.minimum.reduceat(z, starts, axis=0), np.maximum.reduceat(z, starts, axis=0), cnt


def node_extents(center: np.ndarray, radius: np.ndarray, lo: np.ndarray, hi: np.ndarray, own: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, ...]:
    """The same of parents from runs of children: valid, not minimal."""
    cnt = np.add.reduceat(own, starts)
    size = np.diff(np.r_[starts, len(own)])
    middle = np.add.reduceat(center * own[:, None], starts, axis=0) / cnt[:, None]
    reach = np.sqrt(((center - np.repeat(middle, size, axis=0)) ** 2).sum(1)) + radius
    return middle, np.maximum.reduceat(reach, starts), np.minimum.reduceat(lo, starts, axis=0), np.maximum.reduceat(hi, starts, axis=0), cnt


def _leaf_stats(table: pa.Table, keys: np.ndarray, starts: np.ndarray) -> pa.RecordBatch:
    return _batch(keys, *page_extents(matrix(table.column("z"), table.num_rows), starts))


def _parent_stats(table: pa.Table, keys: np.ndarray, starts: np.ndarray) -> pa.RecordBatch:
    n = table.num_rows
    c, lo, hi = (matrix(table.column(x), n) for x in ("center", "lo", "hi"))
    return _batch(keys, *node_extents(c, table.column("radius").to_numpy(), lo, hi, table.column("cnt").to_numpy(), starts))


def leaf_stats(entries: DataFrame) -> DataFrame:
    return grouped(entries.select("leaf_id", "z"), "leaf_id", _leaf_stats)


COLUMNS = ("node_id", "parent_id", "level", "created", "bucket", "center", "radius", "lo", "hi", "cnt")


def lifted_here(below: pa.Table, above: pa.Table, level: int, height: int) -> list[pa.Table]:
    """The levels over ``below`` (one level of nodes) in memory."""
    above = above.to_pydict()
    places: dict[int, dict[int, tuple]] = {}
    for node, parent, at, created in zip(above["node_id"], above["parent_id"], above["level"], above["created"], strict=True):
        places.setdefault(at, {})[node] = (parent, created)
    n = below.num_rows
    parents = below.column("parent_id").to_numpy()
    parts = (matrix(below.column("center"), n), below.column("radius").to_numpy(), matrix(below.column("lo"), n), matrix(below.column("hi"), n), below.column("cnt").to_numpy())
    out = []
    for at in range(level + 1, height + 1):
        order = np.argsort(parents, kind="stable")
        ordered = parents[order]
        starts = np.flatnonzero(np.r_[True, ordered[1:] != ordered[:-1]])
        ids = ordered[starts]
        parts = node_extents(*(p[order] for p in parts), starts)
        found = [places[at][i] for i in ids.tolist()]
        center, radius, lo, hi, cnt = parts
        up = pa.array([p for p, _ in found], pa.int64())
        columns = [pa.array(ids), up, pa.array(np.full(len(ids), at, np.int32)), pa.array([c for _, c in found], pa.int64()), pa.nulls(len(ids), pa.int32()), vectors(center), pa.array(radius), vectors(lo), vectors(hi), pa.array(cnt, pa.int64())]
        out.append(pa.Table.from_arrays(columns, names=list(COLUMNS)))
        parents = up.to_numpy(zero_copy_only=False) if at < height else parents
    return out


def nodes_here(index: Index) -> pa.Table | None:
    """The node table in the driver's memory, or None where it is too large for that: one row more than may be held is asked for."""
    most = min(NODES_IN_MEMORY, CELLS_IN_MEMORY // (3 * max(index.to.k, 1)))
    table = index.nodes.select(*COLUMNS).limit(most + 1).toArrow()
    return table if table.num_rows <= most else None


def lifted(below: DataFrame, tree: DataFrame, level: int, height: int) -> DataFrame:
    """The node table from the finished nodes of ``below`` (levels 1 to ``level``) and the tree over them, bottom-up.

    Nodes of the tree without anything below are left out.
    """
    top = below.where(F.col("level") == level)
    above = tree.where(F.col("level") > level)
    here = top.select(*COLUMNS).limit(NODES_IN_MEMORY + 1).toArrow()
    if here.num_rows <= NODES_IN_MEMORY:
        tables = lifted_here(here, above.select("node_id", "parent_id", "level", "created").toArrow(), level, height)
        nodes = below.select(*COLUMNS)
        return written(nodes.unionByName(below.sparkSession.createDataFrame(pa.concat_tables(tables)).select(*COLUMNS)) if tables else nodes, "nodes")
    nodes, now = below.select(*COLUMNS), top
    for at in range(level + 1, height + 1):
        stats = grouped(now.select("parent_id", "center", "radius", "lo", "hi", "cnt"), "parent_id", _parent_stats)
        now = written(stats.join(tree.where(F.col("level") == at), "node_id").select(*COLUMNS), "level")
        nodes = nodes.unionByName(now)
    return written(nodes, "nodes")


def with_extents(entries: DataFrame, tree: DataFrame, height: int) -> DataFrame:
    """The node table of a structure, extents derived bottom-up: a shuffle by leaf, then the levels above."""
    return lifted(written(leaf_stats(entries).join(tree.where("level = 1"), "node_id"), "leaves"), tree, 1, height)


def fresh_ids(keys: DataFrame, base: int, name: str = "new_id") -> DataFrame:
    """``keys`` with a number of its own above ``base`` each; written, so that the numbers stay."""
    return written(keys.withColumn(name, F.monotonically_increasing_id() + base + 1), "ids")


def dense_ids(keys: DataFrame, name: str) -> DataFrame:
    """``keys`` numbered from 0 without gaps, in a column ``name``: by place in the partition, and one offset a partition."""
    rows = written(keys.withColumn("place", F.monotonically_increasing_id()), "numbered")
    part = F.shiftright("place", 33)
    offsets, free = [], 0
    for r in sorted(rows.groupBy(part.alias("p")).agg(F.count(F.lit(1)).alias("n")).collect()):
        offsets.append((r.p, free))
        free += r.n
    table = F.broadcast(keys.sparkSession.createDataFrame(offsets, "of_part long, offset long"))
    return rows.join(table, part == F.col("of_part")).withColumn(name, F.col("offset") + F.col("place").bitwiseAND(F.lit((1 << 33) - 1))).drop("place", "of_part", "offset")
