"""Streaming forms give the batch answer on the same rows."""

import pytest
from pyspark.sql import functions as F

from tidemark.operators import segment
from tidemark.params import SHORT
from tidemark.sources import files
from tidemark.sources import signals as s
from tidemark.streaming import streams


@pytest.fixture(scope="module")
def folder(spark, sf, tmp_path_factory):
    """Events by day, as files in time order; a last file only moves the watermark on."""
    path = tmp_path_factory.mktemp("days")
    ev = spark.read.parquet(f"{sf}/events.parquet")
    days = sorted(r[0] for r in ev.select(F.to_date("ts")).distinct().collect())
    step = -(-len(days) // 4)
    for i in range(0, len(days), step):
        ev.where(F.to_date("ts").between(days[i], days[min(i + step, len(days)) - 1])).coalesce(1).write.mode("append").parquet(str(path))
    late = ev.limit(1).select(F.lit(-1).cast("long").alias("event_id"), (F.col("ts") + F.expr("INTERVAL 4000 DAYS")).cast("timestamp_ntz").alias("ts"), F.lit(-1).cast("long").alias("user_id"), F.lit("end").alias("event_type"), F.lit(0.0).alias("value"), "props")
    for i in range(2):
        late.withColumn("ts", (F.col("ts") + F.expr(f"INTERVAL {i} DAYS")).cast("timestamp_ntz")).coalesce(1).write.mode("append").parquet(str(path))
    return str(path)


def test_streamed_marks_are_the_batch_marks(spark, sf, folder, tmp_path):
    stream = streams.with_lateness(streams.events_stream(spark, folder))
    streams.run_available(streams.vl_marks_stream(stream), "marks", str(tmp_path / "c"))
    got = {(r["entity_id"], r["seq"]) for r in spark.table("marks").collect()}
    assert got == {(r["entity_id"], r["seq"]) for r in segment.vl_marks(s.user_signal(spark, sf), SHORT).collect()}


def test_windows(spark, sf, folder, tmp_path):
    stream = streams.with_lateness(streams.events_stream(spark, folder))
    streams.run_available(streams.stream_windows(stream, "1 day"), "days", str(tmp_path / "c"))
    batch = streams.stream_windows(spark.read.parquet(f"{sf}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp")), "1 day")
    key = lambda df: {(r["start"], r["event_type"], r["n"]) for r in df.collect() if r["event_type"] != "end"}
    assert key(spark.table("days")) == key(batch)


def test_sinks(spark, tmp_path):
    coded = spark.createDataFrame([("a", 0, 1), ("a", 1, 5), ("b", 0, 5)], "entity_id string, seg_id int, c1 int")
    sink = streams.ProfileSink(str(tmp_path / "p"), [[1.0], [5.0]], ("c1",))
    sink(coded.where("seg_id = 0"), 0)
    sink(coded.where("seg_id = 1"), 1)
    assert {tuple(r) for r in sink.fingerprints(spark).collect()} == {("a", 0.5, 0.5, 2), ("b", 0.0, 1.0, 1)}
    cuts = streams.CutoffSink(("x",), str(tmp_path / "x"))
    for lo in (0, 500):
        cuts(spark.range(lo, lo + 500).select(F.col("id").cast("double").alias("x")), lo)
    assert cuts.rows[0]["q2"] == pytest.approx(500, abs=20)


def test_sinks_after_replays_and_restarts(spark, tmp_path):
    rows = [("a", 0, 1), ("a", 1, 5), ("b", 0, 5), ("b", 1, 5), ("c", 1, 1), ("a", 2, 1)]
    coded = spark.createDataFrame(rows, "entity_id string, seg_id int, c1 int")
    batches = [coded.where(F.col("seg_id") == i) for i in range(3)]
    make = lambda name: streams.ProfileSink(str(tmp_path / name), [[1.0], [5.0]], ("c1",))
    state = lambda s: [sorted(map(tuple, f(spark).collect())) for f in (s.fingerprints, s.class_profiles, s.membership)]
    plain = make("plain")
    for i, b in enumerate(batches):
        plain(b, i)
    first = make("lost")
    for i in (0, 1, 1):
        first(batches[i], i)
    assert state(make("lost")) == state(first)
    second = make("lost")
    for i in (1, 2, 2):
        second(batches[i], i)
    assert state(second) == state(plain) and second.profiles == plain.profiles
    (tmp_path / "lost" / "version=9").mkdir()
    assert files.versions(spark, str(tmp_path / "lost")) == [1, 2, 3] and files.versions(spark, str(tmp_path / "none")) == []
    values = lambda lo: spark.range(lo, lo + 500).select(F.col("id").cast("double").alias("x"))
    for i, lo in ((0, 0), (1, 500), (1, 500)):
        cuts = streams.CutoffSink(("x",), str(tmp_path / "x"))
        cuts(values(lo), i)
    assert cuts.version == 2 and cuts.rows[0]["q2"] == pytest.approx(500, abs=20)


def test_sessions_dedupe_and_modes(spark, sf, folder, tmp_path):
    batch = spark.read.parquet(f"{sf}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    stream = lambda: streams.with_lateness(streams.events_stream(spark, folder))
    streams.run_available(streams.stream_sessions(stream(), "6 hours"), "sessions", str(tmp_path / "s"))
    key = lambda df: {(r["user_id"], r["start"], r["n"]) for r in df.collect() if r["user_id"] >= 0}
    assert key(spark.table("sessions")) == key(streams.stream_sessions(batch, "6 hours"))
    streams.run_available(streams.dedupe_stream(stream(), ["event_id"]), "once", str(tmp_path / "d"))
    assert spark.table("once").where("event_id >= 0").count() == batch.count()
    streams.run_available(stream().groupBy("event_type").count(), "totals", str(tmp_path / "t"), "complete")
    assert {tuple(r) for r in spark.table("totals").where("event_type <> 'end'").collect()} == {tuple(r) for r in batch.groupBy("event_type").count().collect()}


def test_joins_of_streams(spark, sf, folder, tmp_path):
    batch = spark.read.parquet(f"{sf}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    stream = lambda: streams.with_lateness(streams.events_stream(spark, folder))
    streams.run_available(streams.pair(stream(), stream(), "2 hours"), "pairs", str(tmp_path / "p"))
    key = lambda df: {tuple(r) for r in df.collect() if r["user_a"] >= 0}
    assert key(spark.table("pairs")) == key(streams.pair(batch, batch, "2 hours"))
    names = spark.createDataFrame([(i, f"u{i}") for i in range(5)], "user_id long, name string")
    streams.run_available(streams.enrich(stream(), names, "user_id"), "named", str(tmp_path / "n"))
    assert spark.table("named").count() == batch.where("user_id < 5 AND user_id >= 0").count()


def test_late_rows_are_dropped(spark, sf, tmp_path):
    ev = spark.read.parquet(f"{sf}/events.parquet")
    path = str(tmp_path / "in")
    # rows are held against the watermark of the batch before last, so two files come first
    middle = ev.agg(F.percentile_approx("event_id", 0.5)).first()[0]
    ev.where(F.col("event_id") <= middle).coalesce(1).write.parquet(path)
    ev.where(F.col("event_id") > middle).coalesce(1).write.mode("append").parquet(path)
    late = ev.orderBy("ts").limit(7).withColumn("event_id", F.col("event_id") + 10**6)
    late.coalesce(1).write.mode("append").parquet(path)
    stream = streams.with_lateness(streams.events_stream(spark, path))
    q = streams.run_available(streams.stream_windows(stream, "1 day"), "late_days", str(tmp_path / "c"))
    dropped = sum(s["numRowsDroppedByWatermark"] for p in q.recentProgress for s in p["stateOperators"])
    assert dropped >= 1
