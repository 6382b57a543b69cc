"""Readers and writers: vector files, epochs of an index, and a generating data source."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession, functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..operators.basis import BASES, Basis
from ..operators.index.model import Index, Store
from ..operators.transforms import LinearMap

META = "epoch int, k int, capacity int, fanout int, height int, min_fill double, reinsert double, map_name string, map array<array<double>>, mean array<double>"


def read_vectors(spark: SparkSession, path: str, kind: str, *, vec_id: str = "vec_id", vec: str = "vec") -> DataFrame:
    """(vec_id, vec) from parquet, orc, json, or csv with the vector as a JSON array; the schema is given, not inferred."""
    if kind in ("parquet", "orc"):
        return spark.read.format(kind).load(path).select(F.col(vec_id).cast("long").alias("vec_id"), F.col(vec).cast("array<double>").alias("vec"))
    if kind == "json":
        return spark.read.schema(f"`{vec_id}` long, `{vec}` array<double>").json(path).select(F.col(vec_id).alias("vec_id"), F.col(vec).alias("vec"))
    if kind == "csv":
        rows = spark.read.schema(f"`{vec_id}` long, `{vec}` string").option("header", True).option("escape", '"').csv(path)
        return rows.select(F.col(vec_id).alias("vec_id"), F.from_json(vec, "array<double>").alias("vec"))
    raise ValueError("kind is parquet, orc, json or csv")


def write_vectors(df: DataFrame, path: str, kind: str = "parquet") -> None:
    if kind == "csv":
        df.select("vec_id", F.to_json("vec").alias("vec")).write.option("header", True).option("escape", '"').csv(path)
    else:
        df.select("vec_id", "vec").write.format(kind).save(path)


def write_basis(basis: Basis, spark: SparkSession, path: str, epoch: int) -> None:
    basis.to_df(spark).withColumn("epoch", F.lit(epoch)).write.mode("append").parquet(path)


def read_basis(spark: SparkSession, path: str, epoch: int) -> Basis:
    return Basis.from_df(spark.read.schema(BASES).parquet(path), epoch)


def publish_epoch(index: Index, path: str) -> None:
    """Writes the epoch's tables, entries by bucket; the row of ``meta`` goes last, so readers never see half an epoch.

    The first coordinates also stand as plain columns, so that Parquet's statistics can skip row groups.
    """
    first = [F.get("z", F.lit(i)).alias(f"z{i}") for i in range(min(4, index.to.k))]
    rows = index.entries.join(index.buckets(), "leaf_id").select("vec_id", "leaf_id", "z", *first, "bucket")
    rows.repartition("bucket").sortWithinPartitions("bucket", "leaf_id").write.partitionBy("bucket").parquet(f"{path}/entries/epoch={index.epoch}")
    index.nodes.write.parquet(f"{path}/nodes/epoch={index.epoch}")
    meta = [(index.epoch, index.to.k, index.capacity, index.fanout, index.height, index.min_fill, index.reinsert, index.to.name, index.to.matrix.tolist(), None if index.to.mean is None else index.to.mean.tolist())]
    index.spark.createDataFrame(meta, META).coalesce(1).write.mode("append").parquet(f"{path}/meta")


def load_epoch(spark: SparkSession, path: str, source: DataFrame, epoch: int | None = None) -> Index:
    """The index of an epoch (the newest unless given), with the map of the same epoch."""
    import numpy as np

    meta = spark.read.schema(META).parquet(f"{path}/meta")
    row = (meta if epoch is None else meta.where(F.col("epoch") == epoch)).orderBy(F.desc("epoch")).first()
    to = LinearMap(np.array(row.map), row.map_name, None if row["mean"] is None else np.array(row["mean"]))
    store = Store.found(spark, f"{path}/entries/epoch={row.epoch}")
    nodes = spark.read.parquet(f"{path}/nodes/epoch={row.epoch}")
    return Index(store, nodes, source.select("vec_id", "vec"), to, row.capacity, row.fanout, row.height, row.min_fill, row.reinsert, row.epoch)


class SyntheticSource(DataSource):
    """``spark.read.format("synthetic_vectors")``: rows of uniform vectors whose spread halves every ``step`` dimensions.

    Options: rows, dims, step, seed, partitions.
    """

    @classmethod
    def name(cls) -> str:
        return "synthetic_vectors"

    def schema(self) -> str:
        return "vec_id long, vec array<double>"

    def reader(self, schema) -> DataSourceReader:
        return _SyntheticReader({k: int(v) for k, v in self.options.items()})


class _Range(InputPartition):
    def __init__(self, low: int, high: int):
        self.low, self.high = low, high


class _SyntheticReader(DataSourceReader):
    def __init__(self, options: dict[str, int]):
        self.rows, self.dims, self.step, self.seed, self.parts = (options.get(k, v) for k, v in (("rows", 1000), ("dims", 100), ("step", 20), ("seed", 0), ("partitions", 4)))

    def partitions(self) -> list[InputPartition]:
        edges = [self.rows * i // self.parts for i in range(self.parts + 1)]
        return [_Range(a, b) for a, b in zip(edges, edges[1:], strict=False)]

    def read(self, partition: _Range) -> Iterator[tuple]:
        import numpy as np

        spread = 0.5 ** (np.arange(self.dims) // self.step)
        for i in range(partition.low, partition.high):
            yield i, (np.random.default_rng([self.seed, i]).random(self.dims) * spread).tolist()


def register_source(spark: SparkSession) -> None:
    spark.dataSource.register(SyntheticSource)
