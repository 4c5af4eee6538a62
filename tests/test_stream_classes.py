"""Streamed class profiles and membership are the batch ones."""

import random

import pytest

from tidemark.operators import profile
from tidemark.params import ProfileParams
from tidemark.streaming import streams


def test_streamed_classes(spark, tmp_path):
    rng = random.Random(3)
    rows = [(f"e{e}", i, rng.choice((1, 1, 5) if e % 2 else (5, 5, 1))) for e in range(12) for i in range(8)]
    coded = spark.createDataFrame(rows, "entity_id string, seg_id int, c1 int").coalesce(1).sortWithinPartitions("seg_id")
    for i, part in enumerate(("seg_id < 3", "seg_id >= 3")):
        coded.where(part).write.mode("append").parquet(str(tmp_path / f"in/{i}"))
    anchors, columns = [[1.0], [5.0]], ["c1"]
    fps = lambda df: profile.fingerprints(profile.assign_anchors(df, anchors, columns), 2)
    of = lambda df: {r["entity_id"]: r["class_id"] for r in df.collect()}
    for rounds in (1, None):
        sink = streams.ProfileSink(str(tmp_path / f"p{rounds}"), anchors, tuple(columns), rounds=rounds)
        stream = spark.readStream.schema(coded.schema).option("recursiveFileLookup", "true").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
        stream.writeStream.foreachBatch(sink).option("checkpointLocation", str(tmp_path / f"c{rounds}")).trigger(availableNow=True).start().awaitTermination()
        assert sink.version == 2
        first = profile.class_profiles(fps(coded.where("seg_id < 3")), ProfileParams(q=2), steps=rounds)
        profiles, sizes, members, _, _ = profile.class_profiles(fps(coded), ProfileParams(q=2), steps=rounds, start=first[0])
        got = sink.class_profiles(spark).orderBy("class_id").collect()
        assert [[r["p1"], r["p2"]] for r in got] == [pytest.approx(r) for r in profiles] and [r["members"] for r in got] == sizes
        assert of(sink.membership(spark)) == of(members) and len(of(members)) == 12
    whole = streams.ProfileSink(str(tmp_path / "w"), anchors, tuple(columns), rounds=None)
    whole(coded, 0)
    profiles, sizes, members, _, converged = profile.class_profiles(fps(coded), ProfileParams(q=2))
    assert whole.profiles == [pytest.approx(r) for r in profiles] and whole.converged == converged and of(whole.membership(spark)) == of(members)
