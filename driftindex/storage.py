"""Where intermediate tables go: the folder that driver and executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir of the session; only where that is unset in local mode (tests) a temporary folder is set."""
    found = spark.conf.get("spark.checkpoint.dir", None) or getattr(spark.sparkContext, "_driftindex_dir", None)
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        found = spark.sparkContext._driftindex_dir = "file://" + tempfile.mkdtemp(prefix="driftindex-")
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def new_path(spark: SparkSession, name: str) -> str:
    """A fresh path there, removed when the application ends."""
    path = f"{shared_dir(spark)}/driftindex-{uuid.uuid4().hex}/{name}"
    made(spark).append(path)
    folder = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path.rsplit("/", 1)[0])
    store = folder.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    store.mkdirs(folder)
    store.deleteOnExit(folder)
    return path


def made(spark: SparkSession) -> list[str]:
    """The paths given out so far and not released."""
    if not hasattr(spark.sparkContext, "_driftindex_made"):
        spark.sparkContext._driftindex_made = []
    return spark.sparkContext._driftindex_made


def remove(spark: SparkSession, path: str) -> None:
    folder = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    folder.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(folder, True)


def release(spark: SparkSession, keep: set[str], since: int = 0) -> None:
    """Deletes the tables made after the first ``since`` ones, but for those that ``keep`` names: for long-running feeds."""
    paths = made(spark)
    for path in [p for p in paths[since:] if p not in keep]:
        remove(spark, path.rsplit("/", 1)[0])
        paths.remove(path)


def written(df: DataFrame, name: str = "table") -> DataFrame:
    """``df`` written as Parquet and read back: cuts the lineage where several branches or rounds read it."""
    path = new_path(df.sparkSession, name)
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out.stored_at = path
    return out


def children(spark: SparkSession, path: str, prefix: str) -> list[str]:
    """Names of the folder's entries that begin so, in order."""
    folder = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    found = folder.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).listStatus(folder)
    return sorted(n for n in (f.getPath().getName() for f in found) if n.startswith(prefix))
