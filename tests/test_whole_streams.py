"""Left trims, recording time, scores of members, orders of anchors, counters and replays on small data."""

import random

import pytest
from pyspark.sql import functions as F

from tidemark.operators import measures, profile, score, segment
from tidemark.params import SegmentParams
from tidemark.streaming import replay, streams

TINY = SegmentParams(w=6, alpha=3)


def noise(spark, entities=3, n=70):
    rng = random.Random(4)
    data = [(f"e@{e}", i + 1, round(rng.gauss(0, 3 if i > n // 2 else 1), 3)) for e in range(entities) for i in range(n)]
    return data, spark.createDataFrame(data, "entity_id string, seq long, value double")


def test_area_over_all_left_trims(spark):
    data, sig = noise(spark)
    whole = {(r["entity_id"], r["seq"]) for r in segment.vl_marks(sig, TINY).collect()}
    due = found = extra = area = 0
    span = 2 * TINY.reach
    parts = {}
    for e in {r[0] for r in data}:
        for trim in range(1, 70):
            parts[f"{e}/{trim}"] = [(f"{e}/{trim}", r[1] - trim, r[2]) for r in data if r[0] == e and r[1] > trim]
    cut = spark.createDataFrame([r for p in parts.values() for r in p], "entity_id string, seq long, value double")
    marks = {(r["entity_id"], r["seq"]) for r in segment.vl_marks(cut, TINY).collect()}
    for key in parts:
        e, trim = key.rsplit("/", 1)
        old = {s - int(trim) for x, s in whole if x == e and 1 <= s - int(trim) <= span}
        new = {s for x, s in marks if x == key and s <= span}
        due, found, extra = due + len(old), found + len(old & new), extra + len(new - old)
        area = max([area, *(old ^ new)])
    got = segment.start_area(sig, TINY).first().asDict()
    assert got == {"trims": 3 * 69, "due": due, "found": found, "extra": extra, "area": area}
    assert whole and area < TINY.reach


def test_fixed_segments_never_agree(spark):
    got = segment.start_area(noise(spark)[1], TINY, "fixed", 5).first()
    assert got["area"] == 10 and got["found"] < got["due"]


def test_area_of_no_samples(spark):
    got = segment.start_area(spark.createDataFrame([], "entity_id string, seq long, value double"), TINY).first().asDict()
    assert got == {"trims": 0, "due": 0, "found": 0, "extra": 0, "area": 0}


def test_recording_time(spark):
    rows = [("a", "2024-01-01 00:00:00"), ("a", "2024-01-01 00:02:00"), ("b", "2024-01-01 00:00:00"), (None, "2024-01-01 00:00:00"), ("a", None)]
    df = spark.createDataFrame(rows, "user_id string, t string").withColumn("ts", F.col("t").cast("timestamp_ntz"))
    assert measures.recording_time(df).first().asDict() == {"recordings": 2, "samples": 3, "shortest_s": 0.0, "longest_s": 120.0, "total_s": 120.0, "per_minute": 1.5}
    assert measures.recording_time(df.limit(0)).first()["recordings"] == 0


def test_scores_of_members_and_of_profiles(spark):
    members = spark.createDataFrame([("a", 1.0, 0.0, 0.0, 0.0, 1), ("b", 0.0, 1.0, 0.0, 0.0, 1), ("c", 0.0, 0.0, 1.0, 0.0, 2)], "entity_id string, f1 double, f2 double, f3 double, f4 double, class_id int")
    profiles = profile.profiles_frame(spark, [[0.5, 0.5, 0.0, 0.0], [0.0, 0.0, 1.0, 0.0], [0.0, 0.0, 0.0, 1.0]], [2, 1, 0])
    one = {r["class_id"]: r for r in score.class_scores(profiles, members).collect()}
    own = {r["class_id"]: r for r in score.class_scores(profiles, members, "members").collect()}
    each = [score.template_scores(profile.profiles_frame(spark, [r], [1])).first() for r in ([1.0, 0.0, 0.0, 0.0], [0.0, 1.0, 0.0, 0.0])]
    assert set(one) == {1, 2, 3} and set(own) == {1, 2}
    for p in score.PATTERNS:
        assert own[1][f"score_{p}"] == pytest.approx(sum(r[f"score_{p}"] for r in each) / 2, abs=1e-4) and own[2][f"score_{p}"] == one[2][f"score_{p}"]
    with pytest.raises(ValueError):
        score.class_scores(profiles, members, "both")


def test_order_of_anchors():
    stat = lambda a, trend, ct_max, amplitude: {"anchor": a, "trend": trend, "ct_max": ct_max, "amplitude": amplitude}
    stats = [stat(1, -0.9, 1.0, 2.0), stat(2, 0.0, 1.5, 1.0), stat(3, 0.8, 4.0, 3.0), stat(4, 0.1, 1.1, 9.0)]
    # 1 and 3 move most: 3 by more of a jump; of the calm ones 4 has the higher amplitude
    assert profile.order_anchors(stats) == [4, 2, 3, 1]
    assert profile.order_anchors(stats, [2, 1, 4, 3]) == [2, 1, 4, 3]
    level = [stat(a, 0.5, 1.0, 1.0) for a in (3, 1, 4, 2)]
    assert profile.order_anchors(level) == [3, 4, 1, 2]


def test_counters_ride_along(spark):
    df, seen = measures.observed(spark.range(10), rows=F.count("*"), even=F.count_if(F.col("id") % 2 == 0))
    assert df.count() == 10 and seen.get == {"rows": 10, "even": 5}


def test_replay_keeps_every_row_once(spark, sf):
    events = spark.read.parquet(f"{sf}/events.parquet")
    stream, folder = replay.replayed(spark, events, files_per_batch=1)
    got = replay.to_files(streams.dedupe_stream(stream, ["event_id"]).select("event_id", "event_type"), folder)
    kept = got.where(F.col("event_type") != replay.END)
    assert kept.count() == events.count() == kept.distinct().count()


def test_replay_of_no_rows(spark, sf):
    events = spark.read.parquet(f"{sf}/events.parquet").limit(0)
    stream, folder = replay.replayed(spark, events)
    got = replay.to_files(streams.stream_windows(stream, "1 day"), folder)
    assert got.where(F.col("event_type") != replay.END).count() == 0
