"""Joins that the methods need and Spark has no operator for."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

BROADCAST_ROWS = 100_000


def small(df: DataFrame, rows: int = BROADCAST_ROWS) -> DataFrame:
    """df with a broadcast hint if it has at most `rows` rows (counted), else as it is."""
    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else df


def range_join(sig: DataFrame, segments: DataFrame, block: int = 64) -> DataFrame:
    """Samples with the segments that hold them: an equi-join on entity and block of seq, then the exact test."""
    spans = segments.select("entity_id", "seg_id", "start_seq", "end_seq", F.explode(F.sequence(F.floor(F.col("start_seq") / block), F.floor(F.col("end_seq") / block))).alias("block"))
    own = sig.withColumn("block", F.floor(F.col("seq") / block))
    return own.join(spans, ["entity_id", "block"]).where(F.col("seq").between(F.col("start_seq"), F.col("end_seq"))).drop("block", "start_seq", "end_seq")


def asof_join(sig: DataFrame, marks: DataFrame, name: str = "mark") -> DataFrame:
    """Samples with the last mark at or before each: one sort of both together, no join."""
    both = sig.select("entity_id", "seq", "value", F.lit(None).cast("long").alias(name)).unionByName(marks.select("entity_id", "seq", F.lit(None).cast("double").alias("value"), F.col("seq").alias(name)))
    by = Window.partitionBy("entity_id").orderBy("seq", F.col(name).isNull()).rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("_m", F.last(name, ignorenulls=True).over(by)).where(F.col(name).isNull()).select("entity_id", "seq", "value", F.col("_m").alias(name))


def interval_join(a: DataFrame, b: DataFrame, block: int = 64) -> DataFrame:
    """Overlapping segments of two segmentations: (entity_id, a_seg, b_seg, overlap). Each pair is kept in the block where its overlap starts."""
    side = lambda s, x: s.select("entity_id", F.col("seg_id").alias(f"{x}_seg"), F.col("start_seq").alias(f"{x}_start"), F.col("end_seq").alias(f"{x}_end"), F.explode(F.sequence(F.floor(F.col("start_seq") / block), F.floor(F.col("end_seq") / block))).alias("block"))
    both = side(a, "a").join(side(b, "b"), ["entity_id", "block"])
    start, end = F.greatest("a_start", "b_start"), F.least("a_end", "b_end")
    return both.where((start <= end) & (F.col("block") == F.floor(start / block))).select("entity_id", "a_seg", "b_seg", (end - start + 1).alias("overlap"))


def nearest_join(left: DataFrame, right: DataFrame, columns: list[str], k: int = 1) -> DataFrame:
    """The k nearest rows (by Euclidean distance, then anchor) of a small right side (anchor, columns) for each row of left (entity_id, seg_id, columns).

    The right side becomes one broadcast array, so left isn't multiplied out."""
    arr = lambda: F.array(*[F.col(c).cast("double") for c in columns])
    packed = small(right).groupBy().agg(F.collect_list(F.struct("anchor", arr().alias("x"))).alias("_r"))
    x = left.select("entity_id", "seg_id", arr().alias("_x")).crossJoin(F.broadcast(packed))
    near = F.transform("_r", lambda r: F.struct(F.aggregate(F.zip_with(F.col("_x"), r["x"], lambda p, q: (p - q) * (p - q)), F.lit(0.0), lambda s, v: s + v).alias("d"), r["anchor"].alias("anchor")))
    return x.select("entity_id", "seg_id", F.posexplode(F.slice(F.array_sort(near), 1, k)).alias("k", "n")).select("entity_id", "seg_id", (F.col("k") + 1).alias("k"), "n.anchor", F.round(F.sqrt("n.d"), 6).alias("dist"))
