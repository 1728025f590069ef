"""Edge streams from event files: windows, sessions, deduplication, per-user threads, dirty targets."""

from __future__ import annotations

import re
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout
from pyspark.sql.types import LongType, StructField, StructType


def event_stream(spark: SparkSession, path: str, late: str = "1 hour", files_at_once: int = 1) -> DataFrame:
    """Events of a folder of Parquet files as a stream with a watermark."""
    shape = spark.read.parquet(path).schema
    raw = spark.readStream.schema(shape).option("maxFilesPerTrigger", files_at_once).parquet(path)
    return raw.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)


def tumbling(events: DataFrame, width: str = "1 day") -> DataFrame:
    return events.groupBy(F.window("ts", width), "user_id").agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").alias("at"), "user_id", "n")


def sliding(events: DataFrame, width: str = "6 hours", slide: str = "1 hour") -> DataFrame:
    return events.groupBy(F.window("ts", width, slide), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").alias("at"), "event_type", "n")


def sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    return events.groupBy(F.session_window("ts", gap), "user_id").agg(F.count(F.lit(1)).alias("n")).select(F.col("session_window.start").alias("at"), "user_id", "n")


def first_sightings(events: DataFrame) -> DataFrame:
    return events.dropDuplicatesWithinWatermark(["event_id"])


def threads(events: DataFrame) -> DataFrame:
    """``user_id, src, dst``: each event of a user and the one before it, with the last event as state."""

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        last = state.get[0] if state.exists else None
        frames = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        ids = frames["event_id"].tolist()
        src = [last, *ids[:-1]]
        state.update((ids[-1],))
        pairs = [(key[0], s, d) for s, d in zip(src, ids, strict=True) if s is not None]
        yield pd.DataFrame(pairs, columns=["user_id", "src", "dst"])

    return events.groupBy("user_id").applyInPandasWithState(step, "user_id long, src long, dst long", "last long", "append", GroupStateTimeout.NoTimeout)


def collect_stream(stream: DataFrame, name: str, mode: str = "append", checkpoint: str | None = None) -> DataFrame:
    """Run a stream over what is there now, into a memory table on the driver: for small results and tests."""
    writer = stream.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True)
    shared = stream.sparkSession.conf.get("spark.checkpoint.dir", None)
    checkpoint = checkpoint or (f"{shared}/{name}_{uuid.uuid4().hex}" if shared else None)
    if checkpoint:
        writer = writer.option("checkpointLocation", checkpoint)
    query = writer.start()
    query.awaitTermination()
    return stream.sparkSession.table(name)


def shared_dir(spark: SparkSession) -> str:
    """The session's shared folder; a local master may do with a temporary one."""
    shared = spark.conf.get("spark.checkpoint.dir", None)
    if not shared and not re.fullmatch(r"local(\[[^\]]*\])?", spark.sparkContext.master):
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    return shared or tempfile.mkdtemp(prefix="edge_credit_stream_")


def latest(stream: DataFrame, keys: list[str], name: str) -> DataFrame:
    """Run an aggregating stream over what is there now: each batch writes the rows it changed to a Parquet folder of
    its own (a replayed batch overwrites its folder), and each key's row of the latest batch is returned."""
    spark, run = stream.sparkSession, uuid.uuid4().hex
    where, mark = f"{shared_dir(spark)}/{name}_{run}", "__batch"
    shape, rest = stream.schema, [c for c in stream.columns if c not in keys]

    def sink(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{where}/rows/{mark}={number}")

    sink(spark.createDataFrame([], shape), -1)  # a folder to read where no batch ran
    stream.writeStream.outputMode("update").foreachBatch(sink).option("checkpointLocation", f"{where}/state").trigger(availableNow=True).start().awaitTermination()
    rows = spark.read.schema(StructType([*shape, StructField(mark, LongType())])).parquet(f"{where}/rows")
    return rows.groupBy(*keys).agg(F.max_by(F.struct(*rest), mark).alias("last")).select(*keys, "last.*")


def refresh_targets(edges: DataFrame, explain: Callable[[DataFrame], None], hops: int = 2) -> Callable[[DataFrame, int], None]:
    """A foreachBatch sink: targets within ``hops`` of a batch's new edges (src, dst) go to ``explain``."""

    def sink(batch: DataFrame, number: int) -> None:
        dirty = batch.select(F.col("dst").alias("target")).distinct()
        for _ in range(hops - 1):
            dirty = dirty.unionByName(edges.join(dirty.withColumnRenamed("target", "src"), "src", "left_semi").select(F.col("dst").alias("target"))).distinct()
        explain(dirty)

    return sink
