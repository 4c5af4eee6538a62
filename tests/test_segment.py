"""Segmentation against a plain loop, and its stated properties."""

from dataclasses import replace

import numpy as np
import pytest
from pyspark.sql import functions as F

from tidemark.operators import segment
from tidemark.params import SHORT, SegmentParams
from tidemark.sources import signals as s

TINY = SegmentParams(w=6, alpha=3)


def frame(spark, series):
    data = [(e, "g", i + 1, float(v)) for e, xs in series.items() for i, v in enumerate(xs)]
    return spark.createDataFrame(data, "entity_id string, group_id string, seq long, value double")


def slow_marks(x, p):
    """Sample by sample, from the definitions."""
    out = []
    spread = lambda a: max(a) - min(a)
    iqr = lambda a: round(float(np.percentile(a, 75) - np.percentile(a, 25)), 6)
    t = p.w // 3
    for n in range(p.w + p.alpha, len(x) + 1):
        now, past, lag = x[n - p.w : n], x[n - 1 - p.w : n - 1], x[n - p.alpha - p.w : n - p.alpha]
        band = p.kappa * spread(past[2 * t :])
        if min(past) - band <= x[n - 1] <= max(past) + band:
            continue
        ok = True
        for size in (spread, iqr):
            a, b, c = size(now[:t]), size(now[t : 2 * t]), size(now[2 * t :])
            ok &= abs(c - a) > 0 and abs(c - a) >= abs(b - a) and abs(c - a) * size(lag) > abs(size(lag) - size(now)) * size(now)
        if ok:
            out.append(n)
    return out


def noisy(seed, n=80):
    rng = np.random.default_rng(seed)
    return np.round(rng.normal(0, 1, n) * np.where(np.arange(n) > n // 2, 3, 1) + np.where(np.arange(n) > 60, 2, 0), 3).tolist()


@pytest.fixture(scope="module")
def noise(spark):
    series = {f"e{i}": noisy(i) for i in range(12)}
    return series, frame(spark, series)


def found(df):
    return sorted((r["entity_id"], r["seq"]) for r in df.collect())


def test_marks_equal_a_plain_loop(noise):
    series, sig = noise
    want = sorted((e, n) for e, x in series.items() for n in slow_marks(x, TINY))
    assert want
    assert found(segment.vl_marks(sig, TINY)) == want
    assert found(segment.vl_marks(sig, TINY, quartiles="dense")) == want
    for rows in (5, 17, 1000):
        assert found(segment.vl_marks_chunked(sig, TINY, rows)) == want


def test_scaling_keeps_marks(noise):
    _, sig = noise
    want = found(segment.vl_marks(sig, TINY))
    for a in (2.0, -1.0):
        assert found(segment.vl_marks(sig.withColumn("value", F.col("value") * a), TINY)) == want


def test_marks_do_not_depend_on_the_start(noise):
    r = segment.start_robustness(noise[1], (1, 4, 20), TINY).collect()
    assert all(x["due"] == x["found"] for x in r) and sum(x["due"] for x in r) > 0
    signs = noise[1].withColumn("entity_id", F.concat(F.lit("@"), "entity_id", F.lit("@1")))
    assert segment.start_robustness(signs, (1, 4, 20), TINY).collect() == r


def test_edge_signals(spark):
    sig = frame(spark, {"one": [1], "short": [1, 2, 3], "flat": [5] * 40, "ramp": list(range(40)), "spike": [0, 1, 0, -1] * 6 + [9] + [0, 1, 0, -1] * 6})
    marks = found(segment.vl_marks(sig, TINY))
    assert not [m for m in marks if m[0] in ("one", "short", "flat")]
    segs = segment.segment(sig, TINY).collect()
    assert {r["entity_id"] for r in segs} == {"one", "short", "flat", "ramp", "spike"}
    by = {}
    for r in sorted(segs, key=lambda r: r["start_seq"]):
        assert r["start_seq"] == by.get(r["entity_id"], 0) + 1 and r["n"] == r["end_seq"] - r["start_seq"] + 1
        by[r["entity_id"]] = r["end_seq"]
    assert by == {"one": 1, "short": 3, "flat": 40, "ramp": 40, "spike": 49}


def test_nulls_and_empty(spark):
    df = spark.createDataFrame([("a", 1, 1.0), ("a", 2, None), ("a", 3, float("nan")), ("a", 4, 2.0)], "e string, t int, v double")
    assert [(r["seq"], r["value"]) for r in s.as_signal(df, "e", ["t"], "v").orderBy("seq").collect()] == [(1, 1.0), (2, 2.0)]
    with pytest.raises(Exception, match="no value"):
        s.as_signal(df, "e", ["t"], "v", on_null="error").collect()
    assert segment.segment(s.as_signal(df.limit(0), "e", ["t"], "v"), TINY).count() == 0


def test_one_exchange_for_all_frames(spark, sf):
    plan = segment.window_stats(s.user_signal(spark, sf), SHORT, True)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 1
    assert "Python" not in segment.vl_marks(s.user_signal(spark, sf), SHORT)._jdf.queryExecution().executedPlan().toString()


def test_ablation_windows_and_gap(noise):
    _, sig = noise
    for mode in ("grow", "reset"):
        assert segment.vl_marks(sig, replace(TINY, on_change=mode)).count() > 0
    spaced = found(segment.vl_marks(sig, replace(TINY, min_gap=10)))
    assert set(spaced) <= set(found(segment.vl_marks(sig, TINY)))


def test_published_funnel_of_the_probe(spark, sf):
    from tidemark.params import LONG

    assert segment.funnel(s.user_signal(spark, sf), SHORT).first().asDict() == {"judged": 745, "perceived": 56, "cp_intra": 41, "cp_inter": 24, "cp_quartile_intra": 17, "marks": 15}
    assert segment.funnel(s.supplier_signal(spark, sf), LONG).first()["marks"] == 15
    assert segment.vl_marks(s.supplier_signal(spark, sf), SHORT).count() == 206
    assert segment.vl_marks(s.supplier_walk(spark, sf), LONG).count() == 10
