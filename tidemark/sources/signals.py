"""Signals: ordered samples of entities, made from any table.

A signal frame has entity_id STRING, group_id STRING, seq BIGINT (1, 2, ... without gaps in each entity)
and value DOUBLE. seq comes from a total order; samples without a value are dropped before.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

SMOOTH, CENTRE, DIGITS, GROUPS = 25, 52950.0, 6, 46


def load_table(spark: SparkSession, sf_dir: str, name: str, columns: Sequence[str] | None = None, where: str | Column | None = None) -> DataFrame:
    """A parquet table; the filter and the columns reach the scan."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    df = df.where(where) if where is not None else df
    return df.select(*columns) if columns else df


def as_signal(df: DataFrame, entity: str | Column, order: Sequence[str], value: str | Column, group: str | Column | None = None, on_null: str = "drop") -> DataFrame:
    """Canonical signal of a table; on_null: "drop" or "error" for values that are null or NaN."""
    if on_null not in ("drop", "error"):
        raise ValueError("on_null is drop or error")
    col = lambda c: F.col(c) if isinstance(c, str) else c
    v = F.nanvl(col(value).cast("double"), F.lit(None).cast("double"))
    v = F.when(v.isNull(), F.raise_error(F.lit("a sample has no value")).cast("double")).otherwise(v) if on_null == "error" else v
    own = df.select(col(entity).cast("string").alias("entity_id"), (col(group) if group is not None else col(entity)).cast("string").alias("group_id"), *[F.col(c).alias(f"_o{i}") for i, c in enumerate(order)], v.alias("value"))
    own = own.where(F.col("value").isNotNull() & F.col("entity_id").isNotNull())
    by = Window.partitionBy("entity_id").orderBy(*[f"_o{i}" for i in range(len(order))])
    return own.select("entity_id", "group_id", F.row_number().over(by).cast("long").alias("seq"), "value")


def _by_seq() -> Window:
    return Window.partitionBy("entity_id").orderBy("seq")


def smooth(sig: DataFrame, k: int = SMOOTH, digits: int = DIGITS) -> DataFrame:
    """Trailing mean of k samples, of fewer at the start."""
    return sig.withColumn("value", F.round(F.avg("value").over(_by_seq().rowsBetween(-k + 1, 0)), digits))


def walk(sig: DataFrame, centre: float = CENTRE, digits: int = DIGITS) -> DataFrame:
    """Running sum of deviations from centre: a drifting baseline."""
    return sig.withColumn("value", F.round(F.sum(F.col("value") - F.lit(centre)).over(_by_seq().rowsBetween(Window.unboundedPreceding, 0)), digits))


def zscore(sig: DataFrame) -> DataFrame:
    """(value - mean) / population deviation of the entity; 0 for a constant one."""
    whole = Window.partitionBy("entity_id")
    sd = F.stddev_pop("value").over(whole)
    return sig.withColumn("value", F.when(sd == 0, 0.0).otherwise(F.try_divide(F.col("value") - F.avg("value").over(whole), sd)))


def unit_scale(sig: DataFrame) -> DataFrame:
    """Each entity mapped linearly to [-1, 1]; a constant one to 0."""
    whole = Window.partitionBy("entity_id")
    lo, hi = F.min("value").over(whole), F.max("value").over(whole)
    return sig.withColumn("value", F.when(hi == lo, 0.0).otherwise(F.try_divide(2 * (F.col("value") - lo), hi - lo) - 1))


def resample(df: DataFrame, entity: str, ts: str, value: str, seconds: int) -> DataFrame:
    """Linear fill of an irregular series at multiples of `seconds` between its first and last sample: entity_id, sec, value.

    Each pair of neighbours makes the grid points between them, so no grid is joined.
    """
    by = Window.partitionBy("entity_id").orderBy("sec", "value")
    p = df.select(F.col(entity).cast("string").alias("entity_id"), (F.unix_micros(F.col(ts).cast("timestamp")) / 1e6).alias("sec"), F.col(value).cast("double").alias("value"))
    p = p.select("*", F.lead("sec").over(by).alias("to"), F.lead("value").over(by).alias("then"))
    lo = F.ceil(F.col("sec") / seconds).cast("long")
    hi = F.when(F.col("to").isNull(), F.floor(F.col("sec") / seconds)).otherwise(F.ceil(F.col("to") / seconds) - 1).cast("long")
    grid = p.select("*", lo.alias("lo"), hi.alias("hi")).where("hi >= lo").select("*", F.explode(F.sequence("lo", "hi")).alias("k")).withColumn("at", F.col("k") * seconds)
    part = F.coalesce(F.try_divide(F.col("at") - F.col("sec"), F.col("to") - F.col("sec")), F.lit(0.0))
    return grid.select("entity_id", F.col("at").cast("long").alias("sec"), (F.col("value") + part * (F.coalesce("then", "value") - F.col("value"))).alias("value"))


def axes_to_long(df: DataFrame, ids: Sequence[str], axes: Sequence[str]) -> DataFrame:
    """One row per id and axis: ids, axis, value."""
    return df.select(*ids, *[F.col(a).cast("double").alias(a) for a in axes]).unpivot(list(ids), list(axes), "axis", "value")


def array_to_signal(df: DataFrame, entity: str, values: str, group: str | None = None) -> DataFrame:
    """Array elements as samples, by position."""
    at = df.select(F.col(entity).cast("string").alias("entity_id"), F.col(group or entity).cast("string").alias("group_id"), F.posexplode(values).alias("pos", "v"))
    return at.where(F.col("v").isNotNull()).select("entity_id", "group_id", (F.col("pos") + 1).cast("long").alias("seq"), F.col("v").cast("double").alias("value"))


def text_to_signal(df: DataFrame, entity: str, text: str, group: str | None = None) -> DataFrame:
    """Lengths of the words (divided by single spaces) of a text, by position."""
    return array_to_signal(df.select(F.col(entity).alias("e"), F.col(group or entity).alias("g"), F.transform(F.split(text, " "), lambda w: F.char_length(w)).alias("v")), "e", "v", "g")


def html_to_signal(df: DataFrame, entity: str = "page_id", html: str = "html") -> DataFrame:
    """Lengths of the tags of a page, by position."""
    tags = F.regexp_extract_all(F.coalesce(F.col(html), F.lit("")), F.lit("<[^>]*>"), F.lit(0))
    return array_to_signal(df.select(F.col(entity).alias("e"), F.transform(tags, lambda t: F.char_length(t)).alias("v")), "e", "v")


# ---- the signals of the experiments ----


def user_signal(spark: SparkSession, sf_dir: str) -> DataFrame:
    ev = load_table(spark, sf_dir, "events", ["user_id", "ts", "event_id", "value"])
    return as_signal(ev, "user_id", ["ts", "event_id"], "value", F.col("user_id") % GROUPS)


def type_signal(spark: SparkSession, sf_dir: str) -> DataFrame:
    ev = load_table(spark, sf_dir, "events", ["event_type", "ts", "event_id", "value"])
    return as_signal(ev, "event_type", ["ts", "event_id"], "value")


SUPPLIER_ORDER = ("l_shipdate", "l_orderkey", "l_linenumber", "l_partkey")
AXES = ("l_extendedprice", "l_quantity", "l_discount")


def supplier_raw(spark: SparkSession, sf_dir: str, value: str = "l_extendedprice") -> DataFrame:
    li = load_table(spark, sf_dir, "lineitem", ["l_suppkey", *SUPPLIER_ORDER, value])
    nation = load_table(spark, sf_dir, "supplier", ["s_suppkey", "s_nationkey"])
    li = li.join(F.broadcast(nation) if _small(nation) else nation, li["l_suppkey"] == nation["s_suppkey"], "left")
    return as_signal(li, "l_suppkey", SUPPLIER_ORDER, value, "s_nationkey")


def _small(df: DataFrame, rows: int = 1_000_000) -> bool:
    """Whether a side may be broadcast: counted, at most `rows` rows."""
    return df.limit(rows + 1).count() <= rows


def supplier_signal(spark: SparkSession, sf_dir: str) -> DataFrame:
    return smooth(supplier_raw(spark, sf_dir))


def supplier_walk(spark: SparkSession, sf_dir: str) -> DataFrame:
    return walk(supplier_raw(spark, sf_dir))


def axis_signals(spark: SparkSession, sf_dir: str, axes: Sequence[str] = AXES) -> DataFrame:
    """One entity per supplier and axis, smoothed: entity_id is "supplier|axis", group_id the axis."""
    li = load_table(spark, sf_dir, "lineitem", ["l_suppkey", *SUPPLIER_ORDER, *axes])
    long = axes_to_long(li, ["l_suppkey", *SUPPLIER_ORDER], axes)
    return smooth(as_signal(long, F.concat_ws("|", F.col("l_suppkey").cast("string"), F.col("axis")), SUPPLIER_ORDER, "value", "axis"))


def vector_signal(spark: SparkSession, sf_dir: str) -> DataFrame:
    return array_to_signal(load_table(spark, sf_dir, "embeddings", ["vec_id", "embedding", "label"]), "vec_id", "embedding", "label")


def word_signal(spark: SparkSession, sf_dir: str) -> DataFrame:
    return text_to_signal(load_table(spark, sf_dir, "documents", ["doc_id", "text", "source"]), "doc_id", "text", "source")


PLAN = {"period": 8, "change": 40, "spike": 28, "height": 6.0, "factor": 3.0, "step": 0.0, "step_at": 56, "noise": 500.0}


def planted_signal(sig: DataFrame, plan: dict | None = None) -> DataFrame:
    """A wave along a signal's seq with a range change, a one-sample spike and a step; the signal's own values are faint noise."""
    p = PLAN | (plan or {})
    r = F.col("seq")
    amplitude = F.when(r >= p["change"], F.lit(p["factor"])).otherwise(F.lit(1.0))
    wave = amplitude * F.sin(F.lit(6.283185307179586) * r / p["period"])
    extra = F.when(r == p["spike"], F.lit(p["height"])).otherwise(F.lit(0.0)) + F.when(r >= p["step_at"], F.lit(p["step"])).otherwise(F.lit(0.0))
    return sig.withColumn("value", F.round(wave + extra + F.col("value") / p["noise"], DIGITS))


def planted(spark: SparkSession, sf_dir: str) -> DataFrame:
    return planted_signal(user_signal(spark, sf_dir))
