"""Discretisation: cut points from quartiles and outlier fences, and bin codes.

tukey6: bins 0..5 cut at Q1 - 1.5 IQR, Q1, median, Q3, Q3 + 1.5 IQR; quartile4: bins 0..3 cut at the quartiles.
A value on a cut point belongs to the bin above it. Cut points are one small row per feature.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

DIGITS = 6


def fit_cutoffs(df: DataFrame, columns: Sequence[str], exact: bool = True, version: int = 1) -> DataFrame:
    """(feature, lo, q1, q2, q3, hi, version). exact: interpolated percentiles, at any number of rows; else KLL sketches, whose memory doesn't grow."""
    at = F.array(F.lit(0.25), F.lit(0.5), F.lit(0.75))
    if exact:
        stats = df.agg(*[F.percentile(c, at).alias(c) for c in columns])
    else:
        sketched = sketch(df, columns)
        stats = sketched.select(*[F.kll_sketch_get_quantile_double(c, at).alias(c) for c in columns])
    return _cutoffs(stats, columns, version)


def sketch(df: DataFrame, columns: Sequence[str]) -> DataFrame:
    """One row with a KLL sketch per feature."""
    return df.agg(*[F.kll_sketch_agg_double(F.col(c).cast("double")).alias(c) for c in columns])


def update_cutoffs(state: DataFrame, batch: DataFrame, columns: Sequence[str], version: int) -> tuple[DataFrame, DataFrame]:
    """Merge a batch into the sketches of the state; the new state and the cut points it gives."""
    merged = state.unionByName(sketch(batch, columns)).agg(*[F.kll_merge_agg_double(c).alias(c) for c in columns])
    return merged, sketched_cutoffs(merged, columns, version)


def sketched_cutoffs(state: DataFrame, columns: Sequence[str], version: int) -> DataFrame:
    """The cut points that merged sketches give."""
    at = F.array(F.lit(0.25), F.lit(0.5), F.lit(0.75))
    return _cutoffs(state.select(*[F.kll_sketch_get_quantile_double(c, at).alias(c) for c in columns]), columns, version)


def _cutoffs(stats: DataFrame, columns: Sequence[str], version: int) -> DataFrame:
    rows = stats.select(F.explode(F.array(*[F.struct(F.lit(c).alias("feature"), F.col(c).alias("q")) for c in columns])).alias("r")).select("r.feature", *[F.round(F.col("r.q")[i], DIGITS).alias(f"q{i + 1}") for i in range(3)])
    fence = F.lit(1.5) * (F.col("q3") - F.col("q1"))
    return rows.select("feature", F.round(F.col("q1") - fence, DIGITS).alias("lo"), "q1", "q2", "q3", F.round(F.col("q3") + fence, DIGITS).alias("hi"), F.lit(version).alias("version"))


def code(value: Column, cuts: Sequence[Column]) -> Column:
    """Number of cut points at or below a value."""
    out = F.lit(0)
    for c in cuts:
        out = out + F.when(value >= c, 1).otherwise(0)
    return out.cast("int")


def discretize(df: DataFrame, cutoffs: DataFrame, columns: Sequence[str], method: str = "tukey6", prefix: str = "c") -> DataFrame:
    """df's keys (all columns but the features) and codes c1, c2, ...; cutoffs is a few rows and broadcast."""
    names = {"tukey6": ("lo", "q1", "q2", "q3", "hi"), "quartile4": ("q1", "q2", "q3")}[method]
    keys = [c for c in df.columns if c not in columns]
    one = cutoffs.groupBy().agg(F.map_from_entries(F.collect_list(F.struct("feature", F.array(*names)))).alias("_cuts"))
    out = df.crossJoin(F.broadcast(one))
    return out.select(*keys, *[code(F.col(c), [F.col("_cuts")[c][i] for i in range(len(names))]).alias(f"{prefix}{k + 1}") for k, c in enumerate(columns)])
