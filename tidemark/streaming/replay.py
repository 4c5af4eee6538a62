"""Whole streams over a table: its rows are written as files in time order, streamed file by file, and the written result is read back."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tidemark.streaming import streams

#: Event type of the rows that only move the watermark on.
END = "end of replay"


def shared_folder(spark: SparkSession, name: str) -> str:
    """A new folder that driver and executors see: below spark.checkpoint.dir; only a session on one machine may do without that setting."""
    context = spark.sparkContext
    root = context.getConf().get("spark.checkpoint.dir") or context.getCheckpointDir()
    if root is None:
        if not context.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        root = "file://" + tempfile.mkdtemp(prefix="replay-")
    return f"{root}/{name}-{uuid.uuid4().hex}"


def _in_order(rows: DataFrame, at: Column, cuts: list, folder: str) -> None:
    """One appended write per range of `at` between the cuts, lower ranges first."""
    edges = [None, *sorted(set(cuts)), None]
    for lo, hi in zip(edges, edges[1:], strict=False):
        part = rows if lo is None else rows.where(at > lo)
        (part if hi is None else part.where(at <= hi)).write.mode("append").parquet(folder)


def write_replay(events: DataFrame, folder: str, files: int = 4) -> None:
    """Events as `files` appended writes in order of ts, and two of a closing row each, years after the last event.

    files is a parameter of the replay, not of the data: each write is a distributed job over its range of ts.
    """
    at = F.unix_micros(F.col("ts").cast("timestamp"))
    cuts = events.select(F.percentile_approx(at, [i / files for i in range(1, files)]).alias("c")).first()["c"] or []
    _in_order(events.select(*[f.name for f in streams.EVENTS.fields]), at, cuts, folder)
    last = events.agg(F.max("ts").alias("ts"))
    for days in (4000, 4001):
        end = last.select(F.lit(-1).cast("long").alias("event_id"), (F.coalesce("ts", F.lit("2000-01-01").cast("timestamp_ntz")) + F.expr(f"INTERVAL {days} DAYS")).cast("timestamp_ntz").alias("ts"), F.lit(-1).cast("long").alias("user_id"), F.lit(END).alias("event_type"), F.lit(0.0).alias("value"), F.lit(None).cast("string").alias("props"))
        end.coalesce(1).write.mode("append").parquet(folder)


def replayed(spark: SparkSession, events: DataFrame, delay: str = "1 hour", files: int = 4, files_per_batch: int = 8) -> tuple[DataFrame, str]:
    """The watermarked stream of a replay, and its folder.

    Rows of one batch are never late against each other; those that a later write holds are at most a batch's files out of order, so none is dropped.
    """
    folder = shared_folder(spark, "replay")
    write_replay(events, f"{folder}/in", files)
    return streams.with_lateness(streams.events_stream(spark, f"{folder}/in", files_per_batch), delay), folder


def to_files(stream: DataFrame, folder: str) -> DataFrame:
    """Run a stream in append mode over what is there into a file sink, which keeps each row once, and read what it wrote."""
    q = stream.writeStream.outputMode("append").format("parquet").option("path", f"{folder}/out").option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    return stream.sparkSession.read.schema(stream.schema).parquet(f"{folder}/out")


def to_sink(spark: SparkSession, rows: DataFrame, sink, folder: str, order: str, files: int = 3):
    """Stream rows to a foreachBatch sink, one batch per range of the column `order`; gives the sink."""
    cuts = rows.select(F.percentile_approx(order, [i / files for i in range(1, files)]).alias("c")).first()["c"] or []
    _in_order(rows, F.col(order), cuts, f"{folder}/in")
    stream = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 8).parquet(f"{folder}/in")
    stream.writeStream.foreachBatch(sink).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start().awaitTermination()
    return sink
