"""Segments and features in one exchange: the same as marks, segments and samples joined, without samples written."""

import numpy as np
import pytest

from tidemark.operators import features, segment
from tidemark.params import SHORT, ProfileParams, SegmentParams
from tidemark.plans import experiments, stages


def _signal(spark):
    """Entities that change, that repeat values, that are constant, and shorter than the reach."""
    rng = np.random.default_rng(12)
    data = [(f"e{e}", f"e{e}", i + 1, float(np.round((1 + 2 * (i > 40 + e)) * np.sin(i * (e + 3) / 7) + rng.normal() / 9, 6))) for e in range(8) for i in range(90)]
    data += [("steps", "s", i + 1, float(rng.integers(0, 3) * (1 + 3 * (i % 40 > 20)))) for i in range(400)]
    data += [("flat", "f", i + 1, 2.5) for i in range(130)] + [("brief", "b", i + 1, float(i)) for i in range(7)]
    return spark.createDataFrame(data, "entity_id string, group_id string, seq long, value double")


def _sorted(df):
    return sorted(map(tuple, df.collect()))


@pytest.mark.parametrize("p", [SHORT, SegmentParams(w=10, alpha=4), SegmentParams(w=11, alpha=3, kappa=0.0), SegmentParams(w=12, alpha=6, checkpoints=("inter",)), SegmentParams(w=9, alpha=5, checkpoints=("intra", "quartile"), fallback_length=20)])
def test_samples_get_the_segments_that_joins_give(spark, p):
    sig = _signal(spark)
    segments = segment.segment(sig, p)
    got = segment.segmented(sig, p)
    assert got.where("method = 'adaptive' AND seg_id > 0").count() and got.where("method = 'fixed'").count()
    assert _sorted(got.drop("method")) == _sorted(segment.attach_segments(sig.drop("group_id"), segments).select("entity_id", "seq", "value", "seg_id"))
    assert segment.segments_of(got).dtypes == segments.dtypes and _sorted(segment.segments_of(got)) == _sorted(segments)
    alone = segment.segmented(sig, p, fallback=False).drop("method")
    assert _sorted(alone) == _sorted(segment.attach_segments(sig.drop("group_id"), segment.marks_to_segments(sig, segment.vl_marks(sig, p))).select("entity_id", "seq", "value", "seg_id"))


def _exchanges(df):
    return df._jdf.queryExecution().executedPlan().toString().count("Exchange hashpartitioning")


def test_features_of_class_profiles_plus_plus_take_one_exchange(spark, sf):
    assert _exchanges(features.moment_features(experiments._segmented("dense")(spark, sf))) == 1


def test_class_profiles_plus_plus_segments_once(spark, sf, monkeypatch):
    seen = []
    monkeypatch.setattr(experiments, "kept", lambda df, held, f=experiments.kept: seen.append(df.columns) or f(df, held))
    experiments._classes(spark, sf, seeding="kmeans++")
    assert seen == [["entity_id", "seg_id", *features.MOMENTS]]


def test_runs_of_reference_framework_write_no_samples(spark, monkeypatch):
    sig, seen = _signal(spark), []
    monkeypatch.setattr(stages, "kept", lambda df, held, f=stages.kept: seen.append(df) or f(df, held))
    run = stages.profiled(sig, SHORT, ProfileParams(lam=0.0, feature_sets="same"), initial=0.2)
    assert len(seen) > 3 and not any("seq" in df.columns for df in seen)
    given = stages.profiled(sig, SHORT, ProfileParams(lam=0.0, feature_sets="same"), segment.segment(sig, SHORT), initial=0.2)
    assert (run.anchors, run.profiles, run.sizes, run.rounds) == (given.anchors, given.profiles, given.sizes, given.rounds)
    for frame in ("segments", "shapes", "moments", "shape_codes", "moment_codes", "fingerprints", "membership"):
        assert _sorted(getattr(run, frame)) == _sorted(getattr(given, frame)), frame
