"""Structured Streaming forms: replay, lateness, windows, the segmenter with bounded state, fingerprints and cut points by batch."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tidemark.operators import discretize, profile
from tidemark.params import SHORT, ProfileParams, SegmentParams
from tidemark.sources.files import read_profiles, versions, write_profiles

EVENTS = T.StructType([T.StructField("event_id", T.LongType()), T.StructField("ts", T.TimestampNTZType()), T.StructField("user_id", T.LongType()), T.StructField("event_type", T.StringType()), T.StructField("value", T.DoubleType()), T.StructField("props", T.StringType())])


def events_stream(spark: SparkSession, folder: str, files_per_batch: int = 1) -> DataFrame:
    """Parquet files of events as a stream; ts in UTC as TIMESTAMP, which watermarks need."""
    s = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_batch).parquet(folder)
    return s.withColumn("ts", F.col("ts").cast("timestamp"))


def with_lateness(stream: DataFrame, delay: str = "1 hour") -> DataFrame:
    return stream.withWatermark("ts", delay)


def stream_windows(stream: DataFrame, size: str, slide: str | None = None) -> DataFrame:
    """Count and sum per event type and (sliding) window."""
    return stream.groupBy(F.window("ts", size, slide or size), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total")).select(F.col("window.start").alias("start"), "event_type", "n", "total")


def stream_sessions(stream: DataFrame, gap: str) -> DataFrame:
    return stream.groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), "n")


def dedupe_stream(stream: DataFrame, keys: list[str]) -> DataFrame:
    return stream.dropDuplicatesWithinWatermark(keys)


def enrich(stream: DataFrame, static: DataFrame, on: str) -> DataFrame:
    return stream.join(static, on)


def pair(a: DataFrame, b: DataFrame, within: str = "10 minutes") -> DataFrame:
    """Events of one user in two watermarked streams, b's at most `within` after a's."""
    left = a.select(F.col("user_id").alias("user_a"), F.col("ts").alias("ts_a"), F.col("event_id").alias("id_a"))
    right = b.select(F.col("user_id").alias("user_b"), F.col("ts").alias("ts_b"), F.col("event_id").alias("id_b"))
    return left.join(right, F.expr(f"user_a = user_b AND ts_b > ts_a AND ts_b <= ts_a + INTERVAL {within}")).select("user_a", "id_a", "id_b")


class _Window:
    """Verdicts of the sliding segmenter over the last w + alpha samples."""

    def __init__(self, p: SegmentParams):
        self.p = p

    def verdict(self, x) -> bool:
        """Whether the last of w + alpha samples starts a segment."""
        import numpy as np

        p, win, prior, lagged = self.p, x[-self.p.w :], x[-self.p.w - 1 : -1], x[: self.p.w]
        cuts = [(p.w + a - 1, p.w + b) for a, b in p.thirds]
        recent = prior[cuts[2][0] :]
        band = p.kappa * (recent.max() - recent.min())
        if prior.min() - band <= x[-1] <= prior.max() + band:
            return False
        spread = lambda a: a.max() - a.min()
        iqr = lambda a: round(float(np.subtract(*np.percentile(a, (75, 25)))), 6)
        for kind, name in ((spread, "height"), (iqr, "quartile")):
            use_intra = "intra" in p.checkpoints if name == "height" else "quartile" in p.checkpoints
            use_inter = "inter" in p.checkpoints if name == "height" else "quartile" in p.checkpoints
            if not (use_intra or use_inter):
                continue
            parts = [kind(win[a:b]) for a, b in cuts]
            new, mid, own, lag = abs(parts[2] - parts[0]), abs(parts[1] - parts[0]), kind(win), kind(lagged)
            if use_intra and not (new > 0 and new >= mid) or use_inter and not new * lag > abs(lag - own) * own:
                return False
        return True


def vl_marks_stream(stream: DataFrame, p: SegmentParams = SHORT, entity: str = "user_id", value: str = "value", order: str = "event_id") -> DataFrame:
    """(entity_id, seq) marks of a stream with columns entity, ts, value and order, watermarked on ts.

    State per entity: the samples that the watermark has not passed, the last w + alpha - 1 samples before them, and how many came
    in all. Samples are judged in order of ts once the watermark has passed them; later ones are dropped by then.
    Rows that are still open when a stream ends are judged when the watermark passes them.
    """
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def judge(key, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        import numpy as np

        seen, past, open_ = state.get if state.exists else (0, [], [])
        past, open_ = list(past), [tuple(r) for r in open_]
        mark = state.getCurrentWatermarkMs() * 1000
        for pdf in batches:
            micros = pdf["ts"].astype("datetime64[us]").astype("int64")
            open_ += [(int(t), int(o), float(v)) for t, o, v in zip(micros, pdf[order], pdf[value], strict=True) if t > mark and v == v]
        open_.sort()
        ready = [r for r in open_ if r[0] <= mark]
        open_ = open_[len(ready) :]
        window, out = _Window(p), []
        for _, _, v in ready:
            past.append(v)
            seen += 1
            if len(past) == p.reach:
                if window.verdict(np.array(past)):
                    out.append(seen)
                past.pop(0)
        state.update((seen, past, open_))
        if open_:
            state.setTimeoutTimestamp(max(open_[0][0] // 1000, state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame({"entity_id": pd.Series([str(key[0])] * len(out), dtype=object), "seq": np.array(out, dtype="int64")})

    schema = "seen long, past array<double>, open array<struct<t: long, o: long, v: double>>"
    rows = stream.select(entity, "ts", order, value).where(F.col(value).isNotNull())
    return rows.groupBy(entity).applyInPandasWithState(judge, "entity_id string, seq long", schema, "append", GroupStateTimeout.EventTimeTimeout)


def _prior(spark: SparkSession, path: str, batch_id: int) -> int:
    """The version that the batches before this one left, 0 if none. A batch writes version batch_id + 1, so a replayed one doesn't meet its own."""
    return max((v for v in versions(spark, path) if v <= batch_id), default=0)


class ProfileSink:
    """foreachBatch sink of coded segments (entity_id, seg_id, c1..c5): upserts fingerprints as versions and regroups the classes.

    Counts of hits per entity are what is stored, so a batch is merged by adding. After each upsert all fingerprints are assigned to the
    carried profiles and averaged anew, rounds times (None: until the profiles stay or recur); profiles and membership are written by version, to
    <path>_classes and <path>_members.

    All state lies in these folders: a batch that is replayed starts from the version before it and writes its own again, and a new sink
    goes on where a lost one stopped. One path belongs to one stream checkpoint.
    """

    def __init__(self, path: str, anchors: list, columns: tuple[str, ...], p: ProfileParams | None = None, rounds: int | None = 1):
        self.path, self.anchors, self.columns, self.version = path, anchors, columns, 0
        self.q, self.p, self.rounds, self.profiles, self.converged = len(anchors), replace(p or ProfileParams(), q=len(anchors), mode="batch"), rounds, None, False

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        spark = batch.sparkSession
        hits = [f"h{j}" for j in range(1, self.q + 1)]
        new = profile.assign_anchors(batch, self.anchors, self.columns).groupBy("entity_id").agg(*[F.count_if(F.col("anchor") == j + 1).alias(h) for j, h in enumerate(hits)])
        prior = _prior(spark, self.path, batch_id)
        if prior:
            old = read_profiles(spark, self.path, prior).withColumnsRenamed({h: f"_{h}" for h in hits})
            new = new.join(old, "entity_id", "left").select("entity_id", *[(F.col(h) + F.coalesce(f"_{h}", F.lit(0))).alias(h) for h in hits])
        self.version = batch_id + 1
        write_profiles(new, self.path, ["entity_id"], self.version, prior)
        carried = [[r[f"p{j}"] for j in range(1, self.q + 1)] for r in read_profiles(spark, f"{self.path}_classes", prior).orderBy("class_id").collect()] if prior else None  # 2^q - 1 rows
        self.profiles, sizes, members, _, self.converged = profile.class_profiles(self.fingerprints(spark), self.p, steps=self.rounds, start=carried)
        profile.profiles_frame(spark, self.profiles, sizes).write.mode("overwrite").parquet(f"{self.path}_classes/version={self.version}")
        members.write.mode("overwrite").parquet(f"{self.path}_members/version={self.version}")

    def _newest(self, spark: SparkSession) -> int:
        return self.version or max(versions(spark, f"{self.path}_members"), default=0)

    def fingerprints(self, spark: SparkSession) -> DataFrame:
        rows = read_profiles(spark, self.path, self._newest(spark))
        n = sum((F.col(f"h{j}") for j in range(1, self.q + 1)), F.lit(0))
        return rows.select("entity_id", *[(F.col(f"h{j}") / n).alias(f"f{j}") for j in range(1, self.q + 1)], n.alias("n"))

    def class_profiles(self, spark: SparkSession) -> DataFrame:
        """(class_id, p1..pq, members) of the newest version."""
        return read_profiles(spark, f"{self.path}_classes", self._newest(spark))

    def membership(self, spark: SparkSession) -> DataFrame:
        """All fingerprints of the newest version with class_id and dist."""
        return read_profiles(spark, f"{self.path}_members", self._newest(spark))


class CutoffSink:
    """foreachBatch sink of features: merges each batch's sketches into versions of one row and keeps the newest cut points.

    Replays and new sinks go on from the version before a batch, as those of ProfileSink.
    """

    def __init__(self, columns: tuple[str, ...], path: str):
        self.columns, self.path, self.rows, self.version = columns, path, None, 0

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        spark = batch.sparkSession
        prior, self.version = _prior(spark, self.path, batch_id), batch_id + 1
        empty = spark.createDataFrame([], ", ".join(f"{c} binary" for c in self.columns))
        merged, _ = discretize.update_cutoffs(read_profiles(spark, self.path, prior) if prior else empty, batch, self.columns, self.version)
        write_profiles(merged, self.path, [], self.version, 0)
        self.rows = discretize.sketched_cutoffs(read_profiles(spark, self.path, self.version), self.columns, self.version).collect()  # a row per feature


def run_available(frame: DataFrame, name: str, checkpoint: str, mode: str = "append"):
    """Run a stream over what is there into an in-memory table and stop."""
    q = frame.writeStream.outputMode(mode).format("memory").queryName(name).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return q
