"""Change feeds as streams: windowed features, a stateful energy monitor, and index maintenance by micro-batches."""

from __future__ import annotations

import pickle
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.cycle import State, maintain
from ..operators.gram import GramState
from ..operators.monitor import Policy
from ..sources.tables import load_epoch, publish_epoch
from ..storage import children, made, new_path, release, remove

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def read_feed(spark: SparkSession, path: str, schema: str, files_per_trigger: int | None = None) -> DataFrame:
    reader = spark.readStream.schema(schema)
    if files_per_trigger:
        reader = reader.option("maxFilesPerTrigger", files_per_trigger)
    return reader.parquet(path)


def windowed_counts(events: DataFrame, width: str = "1 hour", slide: str | None = None, delay: str = "2 hours") -> DataFrame:
    """(start, event_type, n) by tumbling (or sliding) windows; rows later than the watermark are dropped by Spark."""
    window = F.window("ts", width, slide) if slide else F.window("ts", width)
    return events.withWatermark("ts", delay).groupBy(window.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sessions(events: DataFrame, gap: str = "30 minutes", delay: str = "2 hours") -> DataFrame:
    """(user_id, start, end, n) of runs of events less than ``gap`` apart."""
    return events.withWatermark("ts", delay).groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def deduplicated(events: DataFrame, delay: str = "2 hours") -> DataFrame:
    """Each event_id once; state is dropped behind the watermark."""
    stream = events.withWatermark("ts", delay)
    return stream.dropDuplicatesWithinWatermark(["event_id"]) if events.isStreaming else events.dropDuplicates(["event_id"])


def energy_monitor(feed: DataFrame, axes: np.ndarray, shards: int = 8) -> DataFrame:
    """(shard, cnt, kept, total): running energy on the axes and in all, a state of three numbers a shard.

    ``feed`` is a stream of (op, vec_id, vec); op is insert or delete. Adding the shards up gives the share that the
    policy looks at. Rows spread over shards by id, so no state is hot.
    """

    def update(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        cnt, kept, total = state.get if state.exists else (0, 0.0, 0.0)
        for frame in frames:
            x = np.stack(frame["vec"].to_numpy())
            sign = np.where(frame["op"] == "delete", -1.0, 1.0)
            cnt += int(sign.sum())
            kept += float((sign * ((x @ axes) ** 2).sum(1)).sum())
            total += float((sign * (x**2).sum(1)).sum())
        state.update((cnt, kept, total))
        yield pd.DataFrame({"shard": [key[0]], "cnt": [cnt], "kept": [kept], "total": [total]})

    keyed = feed.select(F.pmod(F.xxhash64("vec_id"), F.lit(shards)).alias("shard"), "op", "vec")
    return keyed.groupBy("shard").applyInPandasWithState(update, "shard long, cnt long, kept double, total double", "cnt long, kept double, total double", "update", GroupStateTimeout.NoTimeout)


def run_to_end(stream: DataFrame, name: str, mode: str = "append", checkpoint: str | None = None, report: dict | None = None) -> DataFrame:
    """Drains what the source has now into Parquet in the shared folder and returns that table.

    ``report`` gets the number of rows that came too late and were dropped, as ``late``.
    """
    spark = stream.sparkSession
    schema, out = stream.schema, new_path(spark, name)
    writer = stream.writeStream.trigger(availableNow=True).option("checkpointLocation", checkpoint or new_path(spark, f"{name}-state"))
    if mode == "append":
        query = writer.format("parquet").outputMode("append").start(out)
    else:  # files cannot be updated: each batch is written under its number, so a repeated batch replaces itself
        query = writer.outputMode(mode).foreachBatch(lambda df, n: df.withColumn("batch", F.lit(n)).write.mode("overwrite").parquet(f"{out}/n={n}")).start()
    query.awaitTermination()
    if report is not None:
        report["late"] = sum(o["numRowsDroppedByWatermark"] for p in query.recentProgress for o in p["stateOperators"])
    if mode == "append":
        return spark.read.schema(schema).parquet(out)
    full = stream.schema.add("batch", "long")
    return spark.read.schema(full).option("recursiveFileLookup", True).parquet(out)


def latest(updates: DataFrame, key: str) -> DataFrame:
    """The last update of each key from the output of an update-mode stream."""
    return updates.groupBy(key).agg(F.max_by(F.struct(*(c for c in updates.columns if c not in (key, "batch"))), "batch").alias("v")).select(key, "v.*")


STATE = "batch long, rows long, fired boolean, state binary"


def save_state(state: State, policy: Policy, path: str, row: tuple[int, int, bool]) -> None:
    """All that a feed needs to go on after a batch, in a durable folder: objects, index, and last of all the small state."""
    number, spark = row[0], state.index.spark
    for table in ("source", "entries", "nodes"):  # what an attempt that failed has left
        remove(spark, f"{path}/{table}/epoch={number}")
    state.index.source.write.parquet(f"{path}/source/epoch={number}")
    publish_epoch(state.index.with_(epoch=number), path)
    small = pickle.dumps((state.basis, state.gram, state.updates, state.index.epoch, policy.__dict__))
    spark.createDataFrame([(*row, small)], STATE).coalesce(1).write.mode("overwrite").parquet(f"{path}/states/batch={number}")
    for old in children(spark, f"{path}/states", "batch="):  # one state is kept beside the newest
        at = int(old.split("=")[1])
        if at < number - 1:
            for table in ("source", "entries", "nodes"):
                remove(spark, f"{path}/{table}/epoch={at}")


def load_state(spark: SparkSession, path: str, policy: Policy) -> tuple[State, list[tuple[int, int, bool]]] | None:
    """The newest saved state and the batches done by then; None if there is none. Sets ``policy`` as it was."""
    try:
        found = [n for n in children(spark, f"{path}/states", "batch=") if children(spark, f"{path}/states/{n}", "_SUCCESS")]
    except Exception as e:  # a folder that is not there yet
        if "FileNotFound" not in str(e):
            raise
        found = []
    if not found:
        return None
    rows = sorted(spark.read.schema(STATE).parquet(*(f"{path}/states/{n}" for n in found)).collect(), key=lambda r: r.batch)
    last = rows[-1]
    basis, gram, updates, epoch, kept = pickle.loads(bytes(last.state))
    policy.__dict__.update(kept)
    source = spark.read.schema("vec_id long, vec array<double>").parquet(f"{path}/source/epoch={last.batch}")
    index = load_epoch(spark, path, source, last.batch).with_(epoch=epoch)
    return State(index, basis, gram, updates), [(r.batch, r.rows, r.fired) for r in rows]


def maintain_stream(feed: DataFrame, state: State, policy: Policy, *, k: int, m: int = 21, method: str = "aggregate", scheme: str = "hybrid", checkpoint: str | None = None, epochs: str | None = None) -> tuple[State, list[tuple[int, int, bool]]]:
    """Index maintenance by micro-batches until the source is drained: (state, [(batch, rows, recomputed)]).

    With ``epochs``, a durable folder beside a durable ``checkpoint``, the state is saved there before a batch counts as
    done, and a feed that starts again goes on from the newest one; a batch that comes again is recognised by its
    number. Without it the state lives as long as the driver. Tables that a batch leaves behind are deleted.
    """
    spark = feed.sparkSession
    again = load_state(spark, epochs, policy) if epochs else None
    done = {row[0]: row for row in again[1]} if again else {}
    held = {"state": again[0] if again else state, "mark": len(made(spark))}

    def apply(batch: DataFrame, number: int) -> None:
        if number in done or batch.isEmpty():
            return
        inserts, deletes = batch.where("op = 'insert'").select("vec_id", "vec"), batch.where("op = 'delete'").select("vec_id")
        held["state"], fired = maintain(held["state"], None if inserts.isEmpty() else inserts, None if deletes.isEmpty() else deletes, policy, k=k, m=m, method=method, scheme=scheme)
        row = (number, held["state"].gram.cnt, fired)
        if epochs:
            save_state(held["state"], policy, epochs, row)
        done[number] = row
        release(spark, held["state"].index.stored(), held["mark"])

    location = checkpoint or new_path(spark, "feed-state")
    held["mark"] = len(made(spark))
    options = feed.writeStream.trigger(availableNow=True).option("checkpointLocation", location)
    options.foreachBatch(apply).start().awaitTermination()
    return held["state"], [done[n] for n in sorted(done)]


def batch_share(df: DataFrame, axes: np.ndarray) -> float:
    """What the monitor's shards add up to, from a batch run."""
    return GramState.from_df(df).share(axes)
