"""Cut points don't turn approximate with size."""

import numpy as np
from pyspark.sql import functions as F

from tidemark.operators import discretize
from tidemark.plans import stages


def test_cut_points_are_exact_at_every_size(spark, monkeypatch):
    monkeypatch.setattr(discretize, "EXACT_ROWS", 10, raising=False)
    df = spark.range(20_001).select(F.lit("e").alias("entity_id"), F.col("id").alias("seg_id"), F.pmod(F.xxhash64("id"), F.lit(1_000_003)).cast("double").alias("x"))
    values = np.array([r["x"] for r in df.collect()])
    got = discretize.fit_cutoffs(df, ["x"]).first()
    assert [got[q] for q in ("q1", "q2", "q3")] == np.round(np.percentile(values, (25, 50, 75)), 6).tolist()
    edges = [got[c] for c in ("lo", "q1", "q2", "q3", "hi")]
    want = {r["seg_id"]: int(sum(r["x"] >= e for e in edges)) for r in df.collect()}
    assert {r["seg_id"]: r["c1"] for r in stages.coded(df, ("x",)).collect()} == want
