"""Features of segments: shape of the crest-to-trough distances, and moments of the amplitude.

Input: segmented samples (entity_id, seg_id, seq, value). One exchange by segment serves all of it.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

SHAPE = ("ct_mean", "ct_var", "ct_min", "ct_max", "ct_iqr", "ct_median", "peak_rate", "trend")
MOMENTS = ("m1", "m2", "m3", "m4", "m5")
KEY = ("entity_id", "seg_id")
DIGITS = 6


def _by() -> Window:
    return Window.partitionBy(*KEY).orderBy("seq")


def crests(seg: DataFrame, plateaus: bool = False) -> DataFrame:
    """Samples with crest: strictly above both neighbours of their segment; with plateaus, a flat top counts at its first sample."""
    by = _by()
    if plateaus:
        turn = F.col("value") != F.lag("value").over(by)
        runs = seg.where("1 = 1").withColumn("_t", F.coalesce(turn, F.lit(True)))
        tops = runs.where("_t")
        marked = tops.select(*KEY, "seq", ((F.col("value") > F.lag("value").over(by)) & (F.col("value") > F.lead("value").over(by))).alias("_c"))
        return seg.join(marked, [*KEY, "seq"], "left").withColumn("crest", F.coalesce("_c", F.lit(False))).drop("_c")
    up = F.col("value") > F.lag("value").over(by)
    down = F.col("value") > F.lead("value").over(by)
    return seg.withColumn("crest", F.coalesce(up & down, F.lit(False)))


def crest_troughs(seg: DataFrame, plateaus: bool = False) -> DataFrame:
    """Per crest: its height over the lowest sample before the next crest, and the ratio to the crest before (null for the first)."""
    by = _by()
    c = crests(seg, plateaus).withColumn("crest_no", F.count_if("crest").over(by.rowsBetween(Window.unboundedPreceding, 0)))
    c = c.where("crest_no > 0").groupBy(*KEY, "crest_no").agg((F.max(F.when(F.col("crest"), F.col("value"))) - F.min("value")).alias("dist"))
    ratio = F.try_divide("dist", F.lag("dist").over(Window.partitionBy(*KEY).orderBy("crest_no")))
    return c.select(*KEY, "crest_no", "dist", ratio.alias("ratio"))


def shape_features(seg: DataFrame, plateaus: bool = False) -> DataFrame:
    """Eight features per segment; with fewer than two distances the ratios count as "no change" (1, spread 0)."""
    r = crest_troughs(seg, plateaus).where("ratio IS NOT NULL")
    q = F.percentile("ratio", F.array(F.lit(0.25), F.lit(0.5), F.lit(0.75)))
    ratios = r.groupBy(*KEY).agg(F.avg("ratio").alias("ct_mean"), F.var_pop("ratio").alias("ct_var"), F.min("ratio").alias("ct_min"), F.max("ratio").alias("ct_max"), q.alias("q"))
    peaks = crests(seg, plateaus)
    x, y = F.col("seq").cast("double"), F.col("value")
    whole = Window.partitionBy(*KEY)
    peaks = peaks.select(*KEY, "crest", (x - F.avg(x).over(whole)).alias("dx"), (y - F.avg(y).over(whole)).alias("dy"))
    per = peaks.groupBy(*KEY).agg(F.count("*").alias("n"), F.count_if("crest").alias("peaks"), F.sum(F.col("dx") * F.col("dy")).alias("sxy"), F.sum(F.col("dx") * F.col("dx")).alias("sxx"), F.sum(F.col("dy") * F.col("dy")).alias("syy"))
    scale = F.sqrt(F.col("sxx")) * F.sqrt(F.col("syy"))
    trend = F.when(scale > 1e-9, F.try_divide("sxy", scale)).otherwise(0.0)
    out = per.join(ratios, list(KEY), "left")
    rounded = lambda c, d: (F.round(F.coalesce(c, F.lit(float(d))), DIGITS) + 0.0)
    return out.select(
        *KEY, rounded(F.col("ct_mean"), 1).alias("ct_mean"), rounded(F.col("ct_var"), 0).alias("ct_var"), rounded(F.col("ct_min"), 1).alias("ct_min"), rounded(F.col("ct_max"), 1).alias("ct_max"),
        rounded(F.col("q")[2] - F.col("q")[0], 0).alias("ct_iqr"), rounded(F.col("q")[1], 1).alias("ct_median"), rounded(F.col("peaks") / F.col("n"), 0).alias("peak_rate"), rounded(trend, 0).alias("trend"),
    )


def moment_features(seg: DataFrame, standardised: bool = True) -> DataFrame:
    """Mean, population variance and third to fifth central moments, over powers of the deviation unless told (0 for a constant segment)."""
    mean = F.avg("value").over(Window.partitionBy(*KEY))
    d = seg.select(*KEY, "value", (F.col("value") - mean).alias("d"))
    power = lambda k: F.avg(F.pow("d", F.lit(float(k))))
    m = d.groupBy(*KEY).agg(F.avg("value").alias("m1"), power(2).alias("m2"), *[power(k).alias(f"c{k}") for k in (3, 4, 5)])
    s = F.sqrt("m2")
    high = lambda k: F.when(s > 1e-9, F.try_divide(F.col(f"c{k}"), F.pow(s, F.lit(float(k))))).otherwise(0.0) if standardised else F.col(f"c{k}")
    tidy = lambda c, digits: F.round(c, digits) + 0.0
    return m.select(*KEY, tidy(F.col("m1"), DIGITS).alias("m1"), tidy(F.col("m2"), 4).alias("m2"), *[tidy(high(k), 4).alias(f"m{k}") for k in (3, 4, 5)])


def vector(df: DataFrame, columns: tuple[str, ...], name: str = "x") -> DataFrame:
    return df.select(*KEY, F.array(*[F.col(c).cast("double") for c in columns]).alias(name))


def squared_distance(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, x: s + x)


def manhattan_distance(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: F.abs(x - y)), F.lit(0.0), lambda s, x: s + x)
