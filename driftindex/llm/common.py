"""What the operators of this subpackage share: word rule, shared storage, Arrow plumbing."""

from __future__ import annotations

import ctypes
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession, functions as F

ARROW_ROWS = 1500
_ARROW = "spark.sql.execution.arrow.maxRecordsPerBatch"
#: A word: a maximal run of characters other than space, tab, newline, VT, FF and CR.
WORD = r"[^\x20\x09-\x0D]+"


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir of the session.

    Only where that is unset in local mode (tests) a temporary folder is made and set; a cluster without it raises,
    as the driver's temporary folder is no place that executors see.
    """
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not found:
        found = getattr(spark.sparkContext, "_driftindex_shared", None)
        if not found:
            if not spark.sparkContext.master.startswith("local"):
                raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
            found = "file://" + tempfile.mkdtemp(prefix="driftindex-")
            spark.sparkContext._driftindex_shared = found
            spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def new_path(spark: SparkSession, name: str) -> str:
    """A fresh path in the shared folder; Hadoop removes it when the application ends."""
    path = f"{shared_dir(spark)}/driftindex-{uuid.uuid4().hex}/{name}"
    made(spark).append(path)
    jvm = spark.sparkContext._jvm
    hadoop = jvm.org.apache.hadoop.fs.Path(path.rsplit("/", 1)[0])
    fs = hadoop.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    fs.mkdirs(hadoop)
    fs.deleteOnExit(hadoop)
    return path


def made(spark: SparkSession) -> list[str]:
    """The paths that operators of this session have made and not released."""
    if not hasattr(spark.sparkContext, "_driftindex_llm_made"):
        spark.sparkContext._driftindex_llm_made = []
    return spark.sparkContext._driftindex_llm_made


def release(spark: SparkSession, since: int, *keep: DataFrame) -> None:
    """Deletes what was made after the first ``since`` paths, but for the given tables: what an operator needs no longer."""
    kept = {df.stored_at for df in keep}
    for path in [p for p in made(spark)[since:] if p not in kept]:
        folder = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path.rsplit("/", 1)[0])
        folder.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(folder, True)
        made(spark).remove(path)


def materialize(df: DataFrame, name: str, partition_by: list[str] | None = None) -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it back.

    Cuts the lineage at a point that several later branches read; survives lost executors. Snappy, not zstd:
    the latter's native buffers stay until a garbage collection, which writers of many small files outrun. While the
    table is written, Arrow batches have at most ``ARROW_ROWS`` rows: whole texts travel in them, and executors hold
    several copies of a batch. The session's own setting is put back.
    """
    spark = df.sparkSession
    path = new_path(spark, name)
    writer = df.write.option("compression", "snappy")
    if partition_by:
        writer = writer.partitionBy(*partition_by)
    before = spark.conf.get(_ARROW)
    spark.conf.set(_ARROW, str(min(ARROW_ROWS, int(before)) if int(before) > 0 else ARROW_ROWS))
    try:
        writer.parquet(path)
    finally:
        spark.conf.set(_ARROW, before)
    out = spark.read.schema(df.schema).parquet(path)
    out.stored_at = path
    return out


def free_name(df: DataFrame, stem: str) -> str:
    """A column name that ``df`` does not have, so that extra input columns never clash."""
    have = {c.lower() for c in df.columns}
    name, n = stem, 0
    while name.lower() in have:
        n += 1
        name = f"{stem}_{n}"
    return name


def text_bytes(col: str | Column) -> Column:
    """A text as UTF-8 bytes; null counts as empty."""
    return F.coalesce(F.col(col) if isinstance(col, str) else col, F.lit("")).cast("binary")


def small_batches(batches: Iterator[pa.RecordBatch], column: str, limit: int = 2_000_000) -> Iterator[pa.RecordBatch]:
    """Slices of the batches with at most about ``limit`` bytes in ``column``, one row at least."""
    for batch in batches:
        sizes = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False)
        start, total = 0, 0
        for i, n in enumerate(sizes):
            if total and total + n > limit:
                yield batch.slice(start, i - start)
                start, total = i, 0
            total += int(n)
        if start < batch.num_rows:
            yield batch.slice(start)


def trim() -> None:
    """Gives free memory back to the system at the end of a task: a worker process lives on beside later stages."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library: nothing to trim
        pass


def trimmed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The batches of a task, and ``trim`` after the last."""
    yield from batches
    trim()


def word_lists(found: list[dict], kind: pa.DataType) -> pa.Array:
    """Counts of words, a dict a row, as array<struct<w, n int>>."""
    ends = np.cumsum([0, *map(len, found)]).astype(np.int32)
    words = pa.array([w for f in found for w in f], kind)
    return pa.ListArray.from_arrays(pa.array(ends), pa.StructArray.from_arrays([words, pa.array([n for f in found for n in f.values()], pa.int32())], names=["w", "n"]))


def held_out(doc_id: str, modulus: int, remainder: int) -> Column:
    """crc32 of the id's decimal text modulo ``modulus`` equals ``remainder``; a null id hashes as empty text."""
    return F.crc32(F.coalesce(F.col(doc_id).cast("string"), F.lit("")).cast("binary")) % modulus == remainder
