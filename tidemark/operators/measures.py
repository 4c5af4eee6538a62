"""Measures of cost and accuracy."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tidemark.operators.segment import attach_segments
from tidemark.params import LONG, SegmentParams

DIGITS = 6


def signal_census(sig: DataFrame) -> DataFrame:
    """One row: groups, entities, samples, shortest and longest entity."""
    per = sig.groupBy("entity_id").agg(F.count("*").alias("n"), F.min("group_id").alias("group_id"))
    return per.agg(F.count_distinct("group_id").alias("groups"), F.count("*").alias("entities"), F.sum("n").alias("samples"), F.min("n").alias("shortest"), F.max("n").alias("longest"))


def recording_time(df: DataFrame, entity: str = "user_id", ts: str = "ts") -> DataFrame:
    """One row: recordings, samples, seconds of the shortest and longest recording and of all, and samples a minute over all.

    Taken from the table that a signal is made of, as signals number their samples and keep no time; rows without
    entity or time don't count. One partial aggregate, no sort.
    """
    t = F.col(ts).cast("timestamp")
    per = df.where(F.col(entity).isNotNull() & F.col(ts).isNotNull()).groupBy(entity).agg(F.count("*").alias("n"), (F.unix_micros(F.max(t)) - F.unix_micros(F.min(t))).alias("us"))
    seconds = lambda c: F.round(c / F.lit(1e6), 3)
    rate = F.round(F.coalesce(F.try_divide(F.sum("n") * F.lit(6e7), F.sum("us")), F.lit(0.0)), DIGITS)
    return per.agg(F.count("*").alias("recordings"), F.coalesce(F.sum("n"), F.lit(0)).alias("samples"), seconds(F.min("us")).alias("shortest_s"), seconds(F.max("us")).alias("longest_s"), seconds(F.sum("us")).alias("total_s"), rate.alias("per_minute"))


def segment_census(segments: DataFrame) -> DataFrame:
    """Per method: segments, entities, mean, least and greatest length."""
    return segments.groupBy("method").agg(F.count("*").alias("segments"), F.count_distinct("entity_id").alias("entities"), F.round(F.avg("n"), DIGITS).alias("mean_length"), F.min("n").alias("shortest"), F.max("n").alias("longest"))


def check_mass(fps: DataFrame, q: int) -> DataFrame:
    """One row: fingerprints, and how many don't sum to 1 within 1e-5."""
    total = sum((F.col(f"f{j}") for j in range(1, q + 1)), F.lit(0.0))
    return fps.agg(F.count("*").alias("fingerprints"), F.count_if(F.abs(total - 1) > 1e-5).alias("off"))


def mark_accuracy(marks: DataFrame, truth: DataFrame, tolerance: int) -> DataFrame:
    """One row: a true change counts as found by a mark from it to `tolerance` samples later; a mark counts as right if it lies so after a change.

    truth: (entity_id, at). Gives changes, marks, found, right, precision, recall, f1 and the mean delay of first marks.
    """
    late = F.col("seq") - F.col("at")
    pairs = truth.join(marks, "entity_id").where(late.between(0, tolerance))
    found = pairs.groupBy("entity_id", "at").agg(F.min(late).alias("delay")).agg(F.count("*").alias("found"), F.avg("delay").alias("delay"))
    right = pairs.select("entity_id", "seq").distinct().agg(F.count("*").alias("right"))
    out = truth.agg(F.count("*").alias("changes")).crossJoin(marks.agg(F.count("*").alias("marks"))).crossJoin(found).crossJoin(right)
    p, r = F.coalesce(F.try_divide("right", "marks"), F.lit(0.0)), F.coalesce(F.try_divide("found", "changes"), F.lit(0.0))
    rounded = lambda c: F.round(c, DIGITS)
    return out.select("changes", "marks", "found", "right", rounded(p).alias("precision"), rounded(r).alias("recall"), rounded(F.coalesce(F.try_divide(2 * p * r, p + r), F.lit(0.0))).alias("f1"), rounded("delay").alias("delay"))


def spike_rejection(marks: DataFrame, spikes: DataFrame, tolerance: int) -> DataFrame:
    """One row: planted single-sample spikes, and how many got a mark within the tolerance after them."""
    hit = spikes.join(marks, "entity_id").where((F.col("seq") - F.col("at")).between(0, tolerance)).select("entity_id", "at").distinct()
    return spikes.agg(F.count("*").alias("spikes")).crossJoin(hit.agg(F.count("*").alias("marked")))


def agreement(a: DataFrame, b: DataFrame) -> DataFrame:
    """Two labellings (entity_id, label): entities, Rand index, homogeneity, completeness, V-measure. Sums over the table of label pairs, not over entities' pairs."""
    both = a.select("entity_id", F.col("label").alias("x")).join(b.select("entity_id", F.col("label").alias("y")), "entity_id").groupBy("x", "y").agg(F.count("*").cast("double").alias("n"))
    pairs = lambda c: c * (c - 1) / 2
    t, n = F.col("t"), F.col("n")
    over = lambda *keys: F.sum("n").over(Window.partitionBy(*keys))
    # margins as windows over the table of label pairs, so the two labellings are joined once
    cell = both.select("n", over(F.lit(0)).alias("t"), over("x").alias("cx"), over("y").alias("cy"))
    entropy = lambda c: -F.sum(n / t * F.ln(F.col(c) / t))
    z = cell.agg(
        F.first("t").alias("t"), F.sum(pairs(n)).alias("same"), entropy("n").alias("hxy"),
        F.sum(n * (F.col("cx") - 1) / 2).alias("px"), entropy("cx").alias("hx"), F.sum(n * (F.col("cy") - 1) / 2).alias("py"), entropy("cy").alias("hy"),
    )
    rand = F.coalesce(F.try_divide(pairs(t) + 2 * F.col("same") - F.col("px") - F.col("py"), pairs(t)), F.lit(1.0))
    # how much of one labelling's entropy the other explains; 1 where there is none to explain
    part = lambda own: F.when(F.col(own) < 1e-12, 1.0).otherwise(F.try_divide(F.col("hx") + F.col("hy") - F.col("hxy"), F.col(own)))
    h, c = part("hx"), part("hy")
    return z.select(t.cast("long").alias("entities"), F.round(rand, DIGITS).alias("rand"), F.round(h, DIGITS).alias("homogeneity"), F.round(c, DIGITS).alias("completeness"), F.round(F.coalesce(F.try_divide(2 * h * c, h + c), F.lit(0.0)), DIGITS).alias("v_measure"))


def segment_homogeneity(sig: DataFrame, segments: DataFrame, p: SegmentParams = LONG) -> DataFrame:
    """Per method: segments, and the mean over segments of the population deviation of trailing window heights that lie inside the segment (0 where fewer than two)."""
    by = Window.partitionBy("entity_id", "seg_id").orderBy("seq").rowsBetween(-(p.w // 3) + 1, 0)
    s = attach_segments(sig.select("entity_id", "seq", "value"), segments)
    h = s.select("entity_id", "seg_id", (F.max("value").over(by) - F.min("value").over(by)).alias("h"), F.count("*").over(by).alias("k")).where(F.col("k") == p.w // 3)
    per = h.groupBy("entity_id", "seg_id").agg(F.stddev_pop("h").alias("spread"))
    out = segments.join(per, ["entity_id", "seg_id"], "left").groupBy("method")
    return out.agg(F.count("*").alias("segments"), F.round(F.avg(F.coalesce("spread", F.lit(0.0))), 4).alias("spread"))


def split_patterns(truth: DataFrame, segments: DataFrame) -> DataFrame:
    """truth (entity_id, first, last): patterns, and how many have a segment start strictly inside."""
    inside = truth.join(segments.select("entity_id", "start_seq"), "entity_id").where((F.col("start_seq") > F.col("first")) & (F.col("start_seq") <= F.col("last")))
    return truth.agg(F.count("*").alias("patterns")).crossJoin(inside.select("entity_id", "first", "last").distinct().agg(F.count("*").alias("split")))


def cut_agreement(a: DataFrame, b: DataFrame, tolerance: int) -> DataFrame:
    """Inner cuts of segmentation b, and how many lie within the tolerance of one of a's. Cuts meet by blocks of the tolerance, so long entities aren't multiplied out."""
    size = tolerance + 1
    cuts = lambda s: s.where("start_seq > 1").select("entity_id", "start_seq")
    block = F.floor(F.col("start_seq") / size)
    near = cuts(a).select("entity_id", F.col("start_seq").alias("other"), F.explode(F.array(block - 1, block, block + 1)).alias("block"))
    hit = cuts(b).withColumn("block", block).join(near, ["entity_id", "block"]).where(F.abs(F.col("start_seq") - F.col("other")) <= tolerance).select("entity_id", "start_seq").distinct()
    return cuts(b).agg(F.count("*").alias("cuts")).crossJoin(hit.agg(F.count("*").alias("near")))


def amplitude(sig: DataFrame) -> DataFrame:
    """(entity_id, amplitude): half the range of each entity."""
    return sig.groupBy("entity_id").agg(((F.max("value") - F.min("value")) / 2).alias("amplitude"))


def observed(df: DataFrame, **counters: Column) -> tuple[DataFrame, object]:
    """df with counters gathered while another action runs over it: (frame, observation)."""
    from pyspark.sql import Observation

    o = Observation()
    return df.observe(o, *[c.alias(n) for n, c in counters.items()]), o
