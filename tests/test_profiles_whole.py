"""Class profiles take every segment, every round and every fingerprint."""

import pytest
from pyspark.sql import functions as F

from tidemark.operators import profile
from tidemark.params import ProfileParams
from tidemark.plans import experiments
from tidemark.plans.registry import QUERIES


def test_temporal_goes_to_the_longest_entity(spark, sf):
    assigned = experiments._assigned(spark, sf)
    longest = assigned.groupBy("entity_id").count().agg(F.max("count")).first()[0]
    out = QUERIES["class_profiles_temporal"](spark, sf)
    assert {r["rounds"] for r in out.collect()} == {longest} and "converged" in out.columns
    late = spark.createDataFrame([("e", i, 1 if i < 8 else 2) for i in range(16)], "entity_id string, seg_id int, anchor int")
    profiles, sizes, _, steps, _ = profile.class_profiles(profile.fingerprints(late, 2), ProfileParams(q=2, mode="temporal"), profile.fingerprint_trajectory(late, 2))
    assert steps == 16 and [0.5, 0.5] in profiles and sum(sizes) == 1
    assert profile.class_profiles(profile.fingerprints(late, 2), ProfileParams(q=2, mode="temporal"), profile.fingerprint_trajectory(late, 2), steps=6)[4] is False


def test_batch_stops_at_the_fixpoint_only(spark, sf):
    assert ProfileParams().max_iter is None
    fps = experiments._fps(spark, sf)
    profiles, _, _, rounds, converged = profile.class_profiles(fps)
    if converged:
        assert profile.class_profiles(fps, steps=rounds + 3)[0] == [pytest.approx(r) for r in profiles]
    assert {r["converged"] for r in QUERIES["class_profiles"](spark, sf).collect()} == {converged}


def test_recurring_profiles_end_the_rounds(spark, monkeypatch):
    fps = spark.createDataFrame([("a", 1.0, 0.0, 1)], "entity_id string, f1 double, f2 double, n long")
    turns = iter([[[0.0, 1.0]] * 3, [[1.0, 0.0]] * 3] * 50)
    monkeypatch.setattr(profile, "_means", lambda members, old, q: (next(turns), [1, 0, 0]))
    _, _, _, rounds, converged = profile.class_profiles(fps, ProfileParams(q=2))
    assert rounds == 3 and not converged


def test_plus_plus_draws_from_all_fingerprints(spark):
    # one fingerprint far off among 2,500: it has nearly all the chance of the second draw
    fps = spark.range(2_500).select(F.col("id").cast("string").alias("entity_id"), F.when(F.col("id") == 77, 0.0).otherwise(1.0).alias("f1"), F.when(F.col("id") == 77, 1.0).otherwise(0.0).alias("f2"))
    for odd in range(6):
        moved = fps.withColumn("entity_id", F.concat("entity_id", F.lit(f"-{odd}")))
        assert sorted(profile.seed_rows(2, "kmeans++", fps=moved)) == [[0.0, 1.0], [1.0, 0.0]]
