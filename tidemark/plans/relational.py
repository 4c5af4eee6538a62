"""The surrounding operators as registered queries: scans, filters, joins, aggregates, windows, sets, functions, streams."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tidemark.functions.histograms import hist_distance
from tidemark.operators import joins, score, segment
from tidemark.params import SHORT
from tidemark.plans import sqltext as t
from tidemark.plans.registry import query
from tidemark.sources import files
from tidemark.sources import signals as s

_U = t.sig("user")
_user = s.user_signal


def _load(name, *columns, where=None):
    return lambda spark, d: s.load_table(spark, d, name, columns or None, where)


def _r(c, n=6):
    return F.round(c, n).alias(c)


# ---- scans, adapters ----

query("scan_prune", "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_quantity > 45 AND l_returnflag = 'R'")(_load("lineitem", "l_orderkey", "l_quantity", where="l_quantity > 45 AND l_returnflag = 'R'"))


def _scratch(spark: SparkSession, name: str) -> str:
    """A folder that driver and executors share."""
    root = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.sql.warehouse.dir")
    return f"{root}/{name}-{uuid.uuid4().hex}"


def _round_trip(fmt):
    schema = T.StructType([T.StructField("event_id", T.LongType()), T.StructField("user_id", T.LongType()), T.StructField("event_type", T.StringType()), T.StructField("value", T.DoubleType())])

    def run(spark, d):
        path = _scratch(spark, fmt)
        files.save(s.load_table(spark, d, "events", schema.names), path, fmt)
        return files.load(spark, path, fmt, schema)

    return run


for _fmt in files.FORMATS:
    query(f"roundtrip_{_fmt}", "SELECT event_id, user_id, event_type, value FROM events")(_round_trip(_fmt))
query("signal_canonical", f"WITH {_U} SELECT entity_id, group_id, seq, value FROM sig")(_user)
query("signal_supplier", f"WITH {t.sig('raw')} SELECT entity_id, group_id, seq, value FROM sig")(s.supplier_raw)
query("smooth", f"WITH {t.sig('supplier')} SELECT entity_id, seq, value FROM sig")(lambda spark, d: s.supplier_signal(spark, d).select("entity_id", "seq", "value"))
query("walk", f"WITH {t.sig('walk')} SELECT entity_id, seq, round(value, 4) AS value FROM sig")(lambda spark, d: s.supplier_walk(spark, d).select("entity_id", "seq", _r("value", 4)))
query("axes_signal", f"WITH {t.sig('axes')} SELECT entity_id, seq, value FROM sig")(lambda spark, d: s.axis_signals(spark, d).select("entity_id", "seq", "value"))
query("zscore", f"WITH {_U} SELECT entity_id, seq, round((value - avg(value) OVER w) / nullif(stddev_pop(value) OVER w, 0), 6) + 0.0 AS value FROM sig WINDOW w AS (PARTITION BY entity_id)")(lambda spark, d: s.zscore(_user(spark, d)).select("entity_id", "seq", (F.round("value", 6) + 0.0).alias("value")))
query("unit_scale", f"WITH {_U} SELECT entity_id, seq, round(2 * (value - min(value) OVER w) / nullif(max(value) OVER w - min(value) OVER w, 0) - 1, 6) + 0.0 AS value FROM sig WINDOW w AS (PARTITION BY entity_id)")(lambda spark, d: s.unit_scale(_user(spark, d)).select("entity_id", "seq", (F.round("value", 6) + 0.0).alias("value")))
query("axes_long", "SELECT l_orderkey, l_linenumber, axis, value FROM (" + " UNION ALL ".join(f"SELECT l_orderkey, l_linenumber, '{a}' AS axis, CAST({a} AS DOUBLE) AS value FROM lineitem" for a in s.AXES) + ")")(lambda spark, d: s.axes_to_long(s.load_table(spark, d, "lineitem", ["l_orderkey", "l_linenumber", *s.AXES]), ["l_orderkey", "l_linenumber"], s.AXES))
query("array_signal", f"WITH {t.sig('vector')} SELECT entity_id, group_id, seq, value FROM sig")(s.vector_signal)
query("text_signal", f"WITH {t.sig('words')} SELECT entity_id, group_id, seq, value FROM sig")(s.word_signal)
query("html_signal", "SELECT CAST(page_id AS VARCHAR) AS entity_id, CAST(page_id AS VARCHAR) AS group_id, CAST(i AS BIGINT) AS seq, CAST(length(w[i]) AS DOUBLE) AS value FROM (SELECT page_id, w, unnest(range(1, len(w) + 1)) AS i FROM (SELECT page_id, regexp_extract_all(html, '<[^>]*>') AS w FROM pages))")(lambda spark, d: s.html_to_signal(s.load_table(spark, d, "pages", ["page_id", "html"])))
query("planted_signal", f"WITH {t.sig('planted')} SELECT entity_id, seq, round(value, 5) + 0.0 AS value FROM sig")(lambda spark, d: s.planted(spark, d).select("entity_id", "seq", (F.round("value", 5) + 0.0).alias("value")))
query("resample", """WITH p AS (SELECT CAST(user_id AS VARCHAR) AS entity_id, epoch_us(ts) / 1e6 AS sec, value FROM events),
q AS (SELECT *, lead(sec) OVER w AS nxt, lead(value) OVER w AS then_ FROM p WINDOW w AS (PARTITION BY entity_id ORDER BY sec, value)),
g AS (SELECT *, unnest(range(CAST(ceil(sec / 3600) AS BIGINT), CAST(CASE WHEN nxt IS NULL THEN floor(sec / 3600) ELSE ceil(nxt / 3600) - 1 END AS BIGINT) + 1)) * 3600 AS at_ FROM q)
SELECT entity_id, CAST(at_ AS BIGINT) AS sec, round(value + coalesce((at_ - sec) / nullif(nxt - sec, 0), 0) * (coalesce(then_, value) - value), 4) AS value FROM g""")(lambda spark, d: s.resample(s.load_table(spark, d, "events", ["user_id", "ts", "value"]), "user_id", "ts", "value", 3600).select("entity_id", "sec", _r("value", 4)))


def _bucketed(spark, d):
    name = f"signal_{uuid.uuid4().hex}"
    files.save_signal(_user(spark, d), name, 8)
    return spark.table(name)


query("signal_store", f"WITH {_U} SELECT entity_id, group_id, seq, value FROM sig")(_bucketed)


def _from_source(spark, d):
    """Events' signals with the data source's wave, as long as the longest of them, planted in each."""
    files.planted_source(spark)
    sig = _user(spark, d)
    longest = sig.agg(F.max("seq")).first()[0] or 1
    wave = spark.read.format("planted").option("entities", "1").option("samples", str(longest)).load()
    return sig.select("entity_id", "seq", F.col("value").alias("own")).join(wave.select("seq", "value"), "seq").select("entity_id", "seq", (F.round(F.col("value") + F.col("own") / 500, 4) + 0.0).alias("value"))


query("planted_source", f"WITH {_U} SELECT entity_id, seq, round(round(CASE WHEN seq >= 40 THEN 3.0 ELSE 1.0 END * sin(6.283185307179586 * seq / 8), 6) + value / 500, 4) + 0.0 AS value FROM sig")(_from_source)


def _from_function(spark, d):
    """A planted wave for each supplier, whose spike is as high as its balance in thousands."""
    files.planted_udtf(spark)
    s.load_table(spark, d, "supplier", ["s_suppkey", "s_acctbal"]).createOrReplaceTempView("planted_suppliers")
    return spark.sql("SELECT p.entity_id, p.seq, p.value + 0D AS value FROM planted_suppliers, LATERAL planted(CAST(s_suppkey AS STRING), 80, 40, 3D, 28, coalesce(s_acctbal, 0D) / 1000D) p")


query("planted_function", "SELECT CAST(s_suppkey AS VARCHAR) AS entity_id, CAST(seq AS BIGINT) AS seq, round(CASE WHEN seq >= 40 THEN 3.0 ELSE 1.0 END * sin(6.283185307179586 * seq / 8) + CASE WHEN seq = 28 THEN coalesce(s_acctbal, 0) / 1000 ELSE 0 END, 6) + 0.0 AS value FROM supplier, range(1, 81) AS r(seq)")(_from_function)


def _lateral(spark, d):
    files.segments_udtf(spark)
    sig = _user(spark, d)
    sig.groupBy("entity_id").agg(F.max("seq").alias("last")).join(segment.vl_marks(sig, SHORT).groupBy("entity_id").agg(F.collect_list("seq").alias("marks")), "entity_id", "left").createOrReplaceTempView("entity_marks")
    return spark.sql("SELECT entity_id, s.seg_id, s.start_seq, s.end_seq FROM entity_marks, LATERAL segments_of(last, marks) s")


query("segments_function", "WITH " + ",\n".join((_U, t.marks(SHORT), t.segments())) + " SELECT entity_id, seg_id, start_seq, end_seq FROM segs")(_lateral)

# ---- projections, filters ----

query("project_band", f"WITH {_U} SELECT entity_id, seq, round(lo - 0.1 * (hi - lo), 6) AS low, round(hi + 0.1 * (hi - lo), 6) AS high FROM (SELECT *, min(value) OVER w AS lo, max(value) OVER w AS hi FROM sig WINDOW w AS (PARTITION BY entity_id ORDER BY seq ROWS BETWEEN 11 PRECEDING AND CURRENT ROW))")(
    lambda spark, d: _user(spark, d).select("entity_id", "seq", F.min("value").over(w := Window.partitionBy("entity_id").orderBy("seq").rowsBetween(-11, 0)).alias("lo"), F.max("value").over(w).alias("hi")).select("entity_id", "seq", F.round(F.col("lo") - 0.1 * (F.col("hi") - F.col("lo")), 6).alias("low"), F.round(F.col("hi") + 0.1 * (F.col("hi") - F.col("lo")), 6).alias("high"))
)
query("filter_outside_band", f"WITH {_U} SELECT entity_id, seq, value FROM sig WHERE NOT value BETWEEN 10 AND 120")(lambda spark, d: _user(spark, d).where(~F.col("value").between(10, 120)).select("entity_id", "seq", "value"))
query("filter_in_like", "SELECT e.event_id, e.event_type FROM events e WHERE event_type IN ('click', 'view', 'purchase') AND event_type LIKE '%c%' AND regexp_matches(event_type, '[aeiou]')")(lambda spark, d: s.load_table(spark, d, "events", ["event_id", "event_type"]).where(F.col("event_type").isin("click", "view", "purchase") & F.col("event_type").like("%c%") & F.col("event_type").rlike("[aeiou]")))
query("null_safe_compare", f"WITH {_U} SELECT entity_id, seq, coalesce(before, -1) AS before, value IS NOT DISTINCT FROM before AS same, nullif(seq, 1) AS later FROM (SELECT *, lag(value) OVER (PARTITION BY entity_id ORDER BY seq) AS before FROM sig)")(
    lambda spark, d: _user(spark, d).withColumn("b", F.lag("value").over(Window.partitionBy("entity_id").orderBy("seq"))).select("entity_id", "seq", F.coalesce(F.nanvl("b", F.lit(None).cast("double")), F.lit(-1.0)).alias("before"), F.col("value").eqNullSafe(F.col("b")).alias("same"), F.nullif(F.col("seq"), F.lit(1).cast("long")).alias("later"))
)
query("case_bins", f"WITH {_U} SELECT entity_id, seq, CASE WHEN value < 10 THEN 'low' WHEN value < 100 THEN 'mid' ELSE 'high' END AS bin, CAST(CASE WHEN value < 0 THEN 0 WHEN value >= 200 THEN 11 ELSE floor(value / 20) + 1 END AS BIGINT) AS slot FROM sig")(
    lambda spark, d: _user(spark, d).select("entity_id", "seq", F.when(F.col("value") < 10, "low").when(F.col("value") < 100, "mid").otherwise("high").alias("bin"), F.width_bucket("value", F.lit(0.0), F.lit(200.0), F.lit(10)).alias("slot"))
)
query("sample_modulo", f"WITH {_U} SELECT entity_id, seq, value FROM sig WHERE (seq * 7 + CAST(entity_id AS BIGINT)) % 5 = 0")(lambda spark, d: _user(spark, d).where((F.col("seq") * 7 + F.col("entity_id").cast("long")) % 5 == 0).select("entity_id", "seq", "value"))
query("sample_hash")(lambda spark, d: _user(spark, d).where(F.pmod(F.xxhash64("entity_id", "seq"), F.lit(100)) < 20))

# ---- joins ----

query("join_broadcast", "SELECT n_name, count(*) AS lines, round(sum(l_quantity), 2) AS quantity FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey GROUP BY 1")(
    lambda spark, d: s.load_table(spark, d, "lineitem", ["l_suppkey", "l_quantity"]).join(joins.small(s.load_table(spark, d, "supplier", ["s_suppkey", "s_nationkey"])), F.col("l_suppkey") == F.col("s_suppkey")).join(joins.small(s.load_table(spark, d, "nation", ["n_nationkey", "n_name"])), F.col("s_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("lines"), F.round(F.sum("l_quantity"), 2).alias("quantity"))
)
_ORDER_LINES = "SELECT o_orderpriority, count(*) AS lines, CAST(sum(CAST(l_extendedprice AS DECIMAL(15, 2))) AS DOUBLE) AS price FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1"
for _h in ("merge", "shuffle_hash"):
    query(f"join_{_h}", _ORDER_LINES)(lambda spark, d, h=_h: s.load_table(spark, d, "orders", ["o_orderkey", "o_orderpriority"]).hint(h).join(s.load_table(spark, d, "lineitem", ["l_orderkey", "l_extendedprice"]), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderpriority").agg(F.count("*").alias("lines"), F.sum(F.col("l_extendedprice").cast("decimal(15, 2)")).cast("double").alias("price")))
_SEGS = (_U, t.marks(SHORT), t.segments())


def _segs(spark, d):
    sig = _user(spark, d)
    return segment.marks_to_segments(sig, segment.vl_marks(sig, SHORT))


query("join_range", "WITH " + ", ".join((*_SEGS, t.seg())) + " SELECT entity_id, seq, seg_id FROM seg")(lambda spark, d: joins.range_join(_user(spark, d), _segs(spark, d)).select("entity_id", "seq", "seg_id"))
query("join_asof", "WITH " + ", ".join((_U, t.marks(SHORT))) + " SELECT sig.entity_id, sig.seq, value, (SELECT max(m.seq) FROM marks m WHERE m.entity_id = sig.entity_id AND m.seq <= sig.seq) AS mark FROM sig")(lambda spark, d: joins.asof_join(sig := _user(spark, d), segment.vl_marks(sig, SHORT)))
query("join_interval", "WITH " + ", ".join((*_SEGS, t.fixed(20))) + " SELECT a.entity_id, a.seg_id AS a_seg, b.seg_id AS b_seg, least(a.end_seq, b.end_seq) - greatest(a.start_seq, b.start_seq) + 1 AS overlap FROM segs a JOIN fixed b ON a.entity_id = b.entity_id AND a.start_seq <= b.end_seq AND b.start_seq <= a.end_seq")(lambda spark, d: joins.interval_join(_segs(spark, d), segment.fixed_segments(_user(spark, d), 20)))
query("join_semi", "WITH " + ", ".join((_U, t.marks(SHORT))) + " SELECT entity_id, count(*) AS n FROM sig WHERE entity_id IN (SELECT entity_id FROM marks) GROUP BY 1")(lambda spark, d: (sig := _user(spark, d)).join(segment.vl_marks(sig, SHORT), "entity_id", "left_semi").groupBy("entity_id").agg(F.count("*").alias("n")))
query("join_anti", "WITH " + ", ".join((_U, t.marks(SHORT))) + " SELECT entity_id, count(*) AS n FROM sig WHERE entity_id NOT IN (SELECT entity_id FROM marks) GROUP BY 1")(lambda spark, d: (sig := _user(spark, d)).join(segment.vl_marks(sig, SHORT), "entity_id", "left_anti").groupBy("entity_id").agg(F.count("*").alias("n")))
query("join_full", "WITH " + ", ".join((*_SEGS, t.fixed(20))) + " SELECT coalesce(a.entity_id, b.entity_id) AS entity_id, coalesce(a.start_seq, b.start_seq) AS start_seq, a.seg_id AS a_seg, b.seg_id AS b_seg FROM segs a FULL JOIN fixed b ON a.entity_id = b.entity_id AND a.start_seq = b.start_seq")(
    lambda spark, d: _segs(spark, d).select("entity_id", "start_seq", F.col("seg_id").alias("a_seg")).join(segment.fixed_segments(_user(spark, d), 20).select("entity_id", "start_seq", F.col("seg_id").alias("b_seg")), ["entity_id", "start_seq"], "full_outer")
)
query("join_theta", f"WITH {t.balance_scores()} SELECT x.class_id AS a, y.class_id AS b FROM bscores x JOIN bscores y ON x.class_id < y.class_id AND abs(x.score_base - y.score_base) < 5")(
    lambda spark, d: (p := score.balance_scores(spark, d)).select(F.col("class_id").alias("a"), F.col("score_base").alias("x")).join(F.broadcast(p.select(F.col("class_id").alias("b"), F.col("score_base").alias("y"))), (F.col("a") < F.col("b")) & (F.abs(F.col("x") - F.col("y")) < 5)).select("a", "b")
)
query("join_cross", f"WITH {_U} SELECT entity_id, trim, count(*) AS n FROM sig, (VALUES (1), (5), (13)) AS c(trim) WHERE seq > trim GROUP BY 1, 2")(lambda spark, d: _user(spark, d).crossJoin(F.broadcast(spark.createDataFrame([(1,), (5,), (13,)], "trim int"))).where("seq > trim").groupBy("entity_id", "trim").agg(F.count("*").alias("n")))
_ANCHORS = ((1, 20.0, 100.0), (2, 50.0, 2000.0), (3, 80.0, 500.0))


def _nearest(spark, d):
    from tidemark.operators import features

    seg = segment.attach_segments(_user(spark, d).select("entity_id", "seq", "value"), _segs(spark, d))
    return joins.nearest_join(features.moment_features(seg).select("entity_id", "seg_id", F.round("m1", 4).alias("m1"), F.round("m2", 2).alias("m2")), spark.createDataFrame(_ANCHORS, "anchor int, m1 double, m2 double"), ["m1", "m2"], 2).withColumn("dist", F.round("dist", 2))


query("join_nearest", "WITH " + ", ".join((*_SEGS, t.seg(), t.moments(), "a AS (SELECT * FROM (VALUES " + ", ".join(f"({i}, CAST({x} AS DOUBLE), CAST({y} AS DOUBLE))" for i, x, y in _ANCHORS) + ") AS v(anchor, x, y))", "z AS (SELECT entity_id, seg_id, anchor, sqrt(pow(round(m1, 4) - x, 2) + pow(round(m2, 2) - y, 2)) AS dist FROM moments, a)")) + " SELECT entity_id, seg_id, CAST(k AS INTEGER) AS k, anchor, round(dist, 2) AS dist FROM (SELECT *, row_number() OVER (PARTITION BY entity_id, seg_id ORDER BY dist, anchor) AS k FROM z) WHERE k <= 2")(_nearest)
query("join_left_outer", "WITH " + ", ".join(_SEGS) + " SELECT a.entity_id, a.seg_id, b.n AS next_n FROM segs a LEFT JOIN segs b ON a.entity_id = b.entity_id AND a.seg_id + 1 = b.seg_id")(
    lambda spark, d: (z := _segs(spark, d)).select("entity_id", "seg_id").join(z.select("entity_id", (F.col("seg_id") - 1).alias("seg_id"), F.col("n").alias("next_n")), ["entity_id", "seg_id"], "left")
)
query("join_self_lag", "WITH " + ", ".join(_SEGS) + " SELECT entity_id, seg_id, lead(n) OVER (PARTITION BY entity_id ORDER BY seg_id) AS next_n FROM segs")(lambda spark, d: _segs(spark, d).select("entity_id", "seg_id", F.lead("n").over(Window.partitionBy("entity_id").orderBy("seg_id")).alias("next_n")))

# ---- aggregates ----

query("agg_five_number", f"WITH {_U} SELECT entity_id, min(value) AS lo, round(quantile_cont(value, 0.25), 6) AS q1, round(quantile_cont(value, 0.5), 6) AS q2, round(quantile_cont(value, 0.75), 6) AS q3, max(value) AS hi FROM sig GROUP BY 1")(
    lambda spark, d: _user(spark, d).groupBy("entity_id").agg(F.min("value").alias("lo"), F.percentile("value", F.array(F.lit(0.25), F.lit(0.5), F.lit(0.75))).alias("q"), F.max("value").alias("hi")).select("entity_id", "lo", *[F.round(F.col("q")[i], 6).alias(f"q{i + 1}") for i in range(3)], "hi")
)
query("agg_moments", f"WITH {_U} SELECT entity_id, round(avg(value), 6) AS p1, round(avg(pow(value, 2)), 4) AS p2, round(avg(pow(value, 3)), 1) AS p3 FROM sig GROUP BY 1")(lambda spark, d: _user(spark, d).groupBy("entity_id").agg(*[F.round(F.avg(F.pow("value", F.lit(float(k)))), r).alias(f"p{k}") for k, r in ((1, 6), (2, 4), (3, 1))]))
query("agg_corr_slope", f"WITH {_U} SELECT entity_id, round(corr(value, seq), 6) AS corr, round(regr_slope(value, seq), 6) AS slope, round(regr_intercept(value, seq), 6) AS intercept FROM sig GROUP BY 1")(lambda spark, d: _user(spark, d).groupBy("entity_id").agg(F.round(F.corr("value", "seq"), 6).alias("corr"), F.round(F.regr_slope("value", "seq"), 6).alias("slope"), F.round(F.regr_intercept("value", "seq"), 6).alias("intercept")))
query("agg_distinct", "SELECT event_type, count(DISTINCT user_id) AS users, count(DISTINCT CAST(ts AS DATE)) AS days FROM events GROUP BY 1")(lambda spark, d: s.load_table(spark, d, "events", ["event_type", "user_id", "ts"]).groupBy("event_type").agg(F.count_distinct("user_id").alias("users"), F.count_distinct(F.to_date("ts")).alias("days")))
query("agg_approx_distinct")(lambda spark, d: s.load_table(spark, d, "events", ["event_type", "user_id"]).groupBy("event_type").agg(F.approx_count_distinct("user_id", 0.02).alias("users"), F.hll_sketch_estimate(F.hll_sketch_agg("user_id")).alias("sketched")))
query("agg_conditional", f"WITH {_U} SELECT entity_id, count(*) FILTER (WHERE value > 100) AS high, round(sum(CASE WHEN value > 100 THEN value ELSE 0 END), 4) AS mass FROM sig GROUP BY 1")(lambda spark, d: _user(spark, d).groupBy("entity_id").agg(F.count_if(F.col("value") > 100).alias("high"), F.round(F.sum(F.when(F.col("value") > 100, F.col("value")).otherwise(0.0)), 4).alias("mass")))
query("agg_argmax", f"WITH {_U} SELECT entity_id, max(struct_pack(v := value, s := -seq)).s * -1 AS at_max, min(struct_pack(v := value, s := seq)).s AS at_min FROM sig GROUP BY 1")(lambda spark, d: _user(spark, d).groupBy("entity_id").agg(F.max_by("seq", F.struct("value", -F.col("seq"))).alias("at_max"), F.min_by("seq", F.struct("value", "seq")).alias("at_min")))
_NS = "SELECT s_nationkey, s_suppkey, l_quantity, l_returnflag FROM lineitem JOIN supplier ON l_suppkey = s_suppkey"


def _ns(spark, d):
    return s.load_table(spark, d, "lineitem", ["l_suppkey", "l_quantity", "l_returnflag"]).join(joins.small(s.load_table(spark, d, "supplier", ["s_suppkey", "s_nationkey"])), F.col("l_suppkey") == F.col("s_suppkey"))


query("agg_rollup", f"SELECT s_nationkey, s_suppkey, count(*) AS n, round(sum(l_quantity), 2) AS quantity FROM ({_NS}) GROUP BY ROLLUP (s_nationkey, s_suppkey)")(lambda spark, d: _ns(spark, d).rollup("s_nationkey", "s_suppkey").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity")))
query("agg_cube", "SELECT event_type, user_id % 46 AS grp, count(*) AS n FROM events GROUP BY CUBE (event_type, user_id % 46)")(lambda spark, d: s.load_table(spark, d, "events", ["event_type", "user_id"]).withColumn("grp", F.col("user_id") % 46).cube("event_type", "grp").agg(F.count("*").alias("n")))


def _sets(spark, d):
    _ns(spark, d).createOrReplaceTempView("nation_lines")
    return spark.sql("SELECT s_nationkey, l_returnflag, count(*) AS n, CAST(grouping_id() AS BIGINT) AS level FROM nation_lines GROUP BY GROUPING SETS ((s_nationkey), (l_returnflag), ())")


query("agg_grouping_sets", f"SELECT s_nationkey, l_returnflag, count(*) AS n, CAST(grouping(s_nationkey, l_returnflag) AS BIGINT) AS level FROM ({_NS}) GROUP BY GROUPING SETS ((s_nationkey), (l_returnflag), ())")(_sets)
query("agg_pivot", "SELECT user_id, " + ", ".join(f"count(*) FILTER (WHERE event_type = '{e}') AS {e}" for e in ("click", "purchase", "view")) + " FROM events GROUP BY 1")(
    lambda spark, d: s.load_table(spark, d, "events", ["user_id", "event_type"]).groupBy("user_id").pivot("event_type", ["click", "purchase", "view"]).count().na.fill(0)
)
query("agg_histogram", f"WITH {_U} SELECT CAST(floor(value / 25) AS BIGINT) AS slot, count(*) AS n FROM sig GROUP BY 1")(lambda spark, d: _user(spark, d).groupBy(F.floor(F.col("value") / 25).alias("slot")).agg(F.count("*").alias("n")))
query("agg_histogram_numeric")(lambda spark, d: _user(spark, d).agg(F.histogram_numeric("value", F.lit(10)).alias("h")).select(F.inline("h")))
query("agg_quantile_sketch")(lambda spark, d: s.supplier_signal(spark, d).groupBy("group_id").agg(F.percentile_approx("value", [0.25, 0.5, 0.75], 10_000).alias("approx"), F.kll_sketch_get_quantile_double(F.kll_sketch_agg_double("value"), F.array(F.lit(0.25), F.lit(0.5), F.lit(0.75))).alias("kll")))
query("agg_collect", "WITH " + ", ".join(_SEGS) + " SELECT entity_id, list(n ORDER BY seg_id) AS lengths FROM segs GROUP BY 1")(lambda spark, d: _segs(spark, d).groupBy("entity_id").agg(F.array_sort(F.collect_list(F.struct("seg_id", "n"))).alias("l")).select("entity_id", F.transform("l", lambda x: x["n"]).alias("lengths")))
query("agg_mode_median", f"WITH {_U}, c AS (SELECT entity_id, round(value, 0) AS v, count(*) AS n FROM sig GROUP BY 1, 2), m AS (SELECT entity_id, v, row_number() OVER (PARTITION BY entity_id ORDER BY n DESC, v) AS k FROM c) SELECT s.entity_id, m.v + 0.0 AS mode, s.median FROM (SELECT entity_id, round(median(value), 6) AS median FROM sig GROUP BY 1) s JOIN m ON m.entity_id = s.entity_id AND k = 1")(
    lambda spark, d: _user(spark, d).groupBy("entity_id").agg((F.mode(F.round("value", 0), True) + 0.0).alias("mode"), F.round(F.median("value"), 6).alias("median"))
)
query("agg_bool", f"WITH {_U} SELECT entity_id, bool_and(value > 0) AS every, bool_or(value > 150) AS some FROM sig GROUP BY 1")(lambda spark, d: _user(spark, d).groupBy("entity_id").agg(F.bool_and(F.col("value") > 0).alias("every"), F.bool_or(F.col("value") > 150).alias("some")))
query("agg_two_phase", "SELECT l_returnflag, l_linestatus, count(DISTINCT l_suppkey) AS suppliers, round(avg(l_discount), 6) AS discount FROM lineitem GROUP BY 1, 2")(lambda spark, d: s.load_table(spark, d, "lineitem", ["l_returnflag", "l_linestatus", "l_suppkey", "l_discount"]).groupBy("l_returnflag", "l_linestatus").agg(F.count_distinct("l_suppkey").alias("suppliers"), F.round(F.avg("l_discount"), 6).alias("discount")))

# ---- windows, sorts, sets ----



def _by():
    return Window.partitionBy("entity_id").orderBy("seq")



def _win(name, sql, *columns):
    query(name, f"WITH {_U} SELECT entity_id, seq, {sql} FROM sig")(lambda spark, d: _user(spark, d).select("entity_id", "seq", *[c() for c in columns]))


_O = "OVER (PARTITION BY entity_id ORDER BY seq ROWS BETWEEN {} PRECEDING AND {})"
_win("win_sliding", f"round(avg(value) {_O.format(11, 'CURRENT ROW')}, 6) AS mean, max(value) {_O.format(11, 'CURRENT ROW')} AS top", lambda: F.round(F.avg("value").over(_by().rowsBetween(-11, 0)), 6).alias("mean"), lambda: F.max("value").over(_by().rowsBetween(-11, 0)).alias("top"))
_win("win_lagged", f"max(value) {_O.format(17, '6 PRECEDING')} AS top", lambda: F.max("value").over(_by().rowsBetween(-17, -6)).alias("top"))
_win("win_running", f"round(sum(value) {_O.format('UNBOUNDED', 'CURRENT ROW')}, 4) AS total", lambda: F.round(F.sum("value").over(_by().rowsBetween(Window.unboundedPreceding, 0)), 4).alias("total"))
_P = "OVER (PARTITION BY entity_id ORDER BY seq)"
_win("win_offset", f"lag(value, 2) {_P} AS two_before, lead(value) {_P} AS after, first_value(value) {_P} AS first, nth_value(value, 3) {_P} AS third", lambda: F.lag("value", 2).over(_by()).alias("two_before"), lambda: F.lead("value").over(_by()).alias("after"), lambda: F.first("value").over(_by()).alias("first"), lambda: F.nth_value("value", 3).over(_by()).alias("third"))
query("win_rank", "SELECT s_suppkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd, CAST(ntile(4) OVER w AS INTEGER) AS nt FROM (SELECT *, round(s_acctbal, -3) AS b FROM supplier) WINDOW w AS (PARTITION BY s_nationkey ORDER BY b, s_suppkey)")(
    lambda spark, d: s.load_table(spark, d, "supplier", ["s_suppkey", "s_nationkey", "s_acctbal"]).select("s_suppkey", *[f.over(Window.partitionBy("s_nationkey").orderBy(F.round("s_acctbal", -3), "s_suppkey")).alias(n) for f, n in ((F.row_number(), "rn"), (F.rank(), "rk"), (F.dense_rank(), "dr"), (F.percent_rank(), "pr"), (F.cume_dist(), "cd"), (F.ntile(4), "nt"))]).withColumns({c: F.round(c, 6) for c in ("pr", "cd")})
)
query("win_range_time", "SELECT event_id, count(*) OVER w AS n, round(sum(value) OVER w, 4) AS total FROM events WINDOW w AS (PARTITION BY user_id ORDER BY epoch_us(ts) // 1000000 RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW)")(
    lambda spark, d: s.load_table(spark, d, "events", ["event_id", "user_id", "ts", "value"]).withColumn("sec", F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 1_000_000)).select("event_id", F.count("*").over(w := Window.partitionBy("user_id").orderBy("sec").rangeBetween(-86400, 0)).alias("n"), F.round(F.sum("value").over(w), 4).alias("total"))
)
query("win_islands", f"WITH {_U}, m AS (SELECT *, NOT value BETWEEN 10 AND 120 AS off FROM sig), g AS (SELECT *, seq - row_number() OVER (PARTITION BY entity_id, off ORDER BY seq) AS island FROM m) SELECT entity_id, off, min(seq) AS first, max(seq) AS last, count(*) AS n FROM g GROUP BY entity_id, off, island")(
    lambda spark, d: segment.gating_mask(_user(spark, d), 10, 120).withColumn("island", F.col("seq") - F.row_number().over(Window.partitionBy("entity_id", "off").orderBy("seq"))).groupBy("entity_id", "off", "island").agg(F.min("seq").alias("first"), F.max("seq").alias("last"), F.count("*").alias("n")).drop("island")
)
query("sort_global", "WITH " + ", ".join(_SEGS) + " SELECT entity_id, seg_id, n FROM segs ORDER BY n DESC, entity_id, seg_id")(lambda spark, d: _segs(spark, d).select("entity_id", "seg_id", "n").orderBy(F.desc("n"), "entity_id", "seg_id"))
query("limit_offset", "WITH " + ", ".join(_SEGS) + " SELECT entity_id, seg_id, n FROM segs ORDER BY n DESC, entity_id, seg_id LIMIT 10 OFFSET 5")(lambda spark, d: _segs(spark, d).select("entity_id", "seg_id", "n").orderBy(F.desc("n"), "entity_id", "seg_id").offset(5).limit(10))
query("topk", "WITH " + ", ".join(_SEGS) + " SELECT entity_id, seg_id, n FROM segs ORDER BY n DESC, entity_id, seg_id LIMIT 10")(lambda spark, d: _segs(spark, d).select("entity_id", "seg_id", "n").orderBy(F.desc("n"), "entity_id", "seg_id").limit(10))
query("topk_per_entity", "WITH " + ", ".join(_SEGS) + " SELECT entity_id, seg_id, n FROM (SELECT *, row_number() OVER (PARTITION BY entity_id ORDER BY n DESC, seg_id) AS k FROM segs) WHERE k <= 2")(lambda spark, d: _segs(spark, d).withColumn("k", F.row_number().over(Window.partitionBy("entity_id").orderBy(F.desc("n"), "seg_id"))).where("k <= 2").select("entity_id", "seg_id", "n"))


def _mark_sets(spark, d):
    sig = _user(spark, d)
    loose = segment.perceived_changes(sig, SHORT).select("entity_id", "seq")
    return loose, segment.vl_marks(sig, SHORT)


_TWO = ", ".join((_U, t.marks(SHORT), f"loose AS (SELECT entity_id, seq FROM judged WHERE {t.tests(SHORT)['perceived']})"))
for _name, _sql, _f in (
    ("set_union", "UNION", lambda a, b: a.unionByName(b).distinct()),
    ("set_union_all", "UNION ALL", lambda a, b: a.unionByName(b)),
    ("set_intersect", "INTERSECT", lambda a, b: a.intersect(b)),
    ("set_intersect_all", "INTERSECT ALL", lambda a, b: a.intersectAll(b)),
    ("set_except", "EXCEPT", lambda a, b: a.subtract(b)),
    ("set_except_all", "EXCEPT ALL", lambda a, b: a.exceptAll(b)),
):
    query(_name, f"WITH {_TWO} SELECT entity_id, seq FROM loose {_sql} SELECT entity_id, seq FROM marks")(lambda spark, d, f=_f: f(*_mark_sets(spark, d)))
query("distinct_codes", "SELECT DISTINCT l_returnflag, l_linestatus FROM lineitem")(lambda spark, d: s.load_table(spark, d, "lineitem", ["l_returnflag", "l_linestatus"]).distinct())
query("drop_duplicates", "SELECT event_type, user_id, count(*) > 0 AS any_ FROM events GROUP BY 1, 2")(lambda spark, d: s.load_table(spark, d, "events", ["event_type", "user_id"]).dropDuplicates(["event_type", "user_id"]).withColumn("any_", F.lit(True)))

# ---- scalar functions ----

query("fn_math", f"WITH {_U} SELECT entity_id, seq, abs(value - 50) AS a, CAST(sign(value - 50) AS DOUBLE) AS s, round(sqrt(value), 6) AS r, round(pow(value, 2), 4) AS p, CAST(floor(value) AS BIGINT) AS f, CAST(ceil(value) AS BIGINT) AS c, greatest(value, 50.0) AS g, least(value, 50.0) AS l, round(sin(seq * pi() / 4), 6) + 0.0 AS w, round(ln(1 + value), 6) AS n, CAST((seq - 40) % 7 + CASE WHEN (seq - 40) % 7 < 0 THEN 7 ELSE 0 END AS BIGINT) AS m FROM sig")(
    lambda spark, d: _user(spark, d).select("entity_id", "seq", F.abs(F.col("value") - 50).alias("a"), F.sign(F.col("value") - 50).alias("s"), F.round(F.sqrt("value"), 6).alias("r"), F.round(F.pow("value", F.lit(2.0)), 4).alias("p"), F.floor("value").alias("f"), F.ceil("value").alias("c"), F.greatest("value", F.lit(50.0)).alias("g"), F.least("value", F.lit(50.0)).alias("l"), (F.round(F.sin(F.col("seq") * F.pi() / 4), 6) + 0.0).alias("w"), F.round(F.log1p("value"), 6).alias("n"), F.pmod(F.col("seq") - 40, F.lit(7)).alias("m"))
)
query("fn_string", "SELECT doc_id, CAST(len(string_split(text, ' ')) AS INTEGER) AS words, CAST(length(text) AS INTEGER) AS chars, substring(text, 1, 5) AS head, upper(source) AS up, trim('  ' || lang || ' ') AS tr, regexp_replace(source, '[0-9]+', '#') AS rep, regexp_extract(source, '[0-9]+') AS num, concat_ws('-', lang, source) AS both_, lpad(lang, 4, '_') AS pad, CAST(instr(text, ' ') AS INTEGER) AS gap FROM documents")(
    lambda spark, d: s.load_table(spark, d, "documents", ["doc_id", "text", "lang", "source"]).select("doc_id", F.size(F.split("text", " ")).alias("words"), F.char_length("text").alias("chars"), F.substring("text", 1, 5).alias("head"), F.upper("source").alias("up"), F.trim(F.concat(F.lit("  "), "lang", F.lit(" "))).alias("tr"), F.regexp_replace("source", "[0-9]+", "#").alias("rep"), F.regexp_extract("source", "[0-9]+", 0).alias("num"), F.concat_ws("-", "lang", "source").alias("both_"), F.lpad("lang", 4, "_").alias("pad"), F.instr("text", " ").alias("gap"))
)
query("fn_datetime", "SELECT event_id, date_trunc('hour', ts) AS h, CAST(ts AS DATE) AS day, epoch_us(ts) AS us, CAST(date_diff('day', TIMESTAMP '2020-01-01', date_trunc('day', ts)) AS INTEGER) AS days, CAST(CAST(ts AS DATE) + 7 AS DATE) AS later, CAST(hour(ts) AS INTEGER) AS hr, CAST(dayofweek(ts) + 1 AS INTEGER) AS dow, ts + INTERVAL 90 MINUTE AS soon FROM events")(
    lambda spark, d: s.load_table(spark, d, "events", ["event_id", "ts"]).select("event_id", F.date_trunc("hour", "ts").cast("timestamp_ntz").alias("h"), F.to_date("ts").alias("day"), F.unix_micros(F.col("ts").cast("timestamp")).alias("us"), F.datediff(F.to_date("ts"), F.lit("2020-01-01").cast("date")).alias("days"), F.date_add(F.to_date("ts"), 7).alias("later"), F.hour("ts").alias("hr"), F.dayofweek("ts").alias("dow"), (F.col("ts") + F.make_dt_interval(F.lit(0), F.lit(1), F.lit(30))).cast("timestamp_ntz").alias("soon"))
)
query("fn_array", "SELECT vec_id, round(list_sum(list_transform(embedding[1:8], lambda x: CAST(x AS DOUBLE) * x)), 6) AS norm, CAST(len(list_filter(embedding, lambda x: x > 0)) AS INTEGER) AS positive, round(CAST(list_min(embedding) AS DOUBLE), 6) AS lo, round(CAST(list_max(embedding) AS DOUBLE), 6) AS hi, CAST(list_position(embedding, list_max(embedding)) AS BIGINT) AS at_hi FROM embeddings")(
    lambda spark, d: s.load_table(spark, d, "embeddings", ["vec_id", "embedding"]).select("vec_id", F.round(F.aggregate(F.slice("embedding", 1, 8), F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double")), 6).alias("norm"), F.size(F.filter("embedding", lambda x: x > 0)).alias("positive"), F.round(F.array_min("embedding").cast("double"), 6).alias("lo"), F.round(F.array_max("embedding").cast("double"), 6).alias("hi"), F.array_position("embedding", F.array_max("embedding")).alias("at_hi"))
)
query("fn_map", f"WITH {t.balance_scores()} SELECT class_id, round(score_base / 100, 6) AS base, score_base >= 50 AS high FROM bscores")(
    lambda spark, d: score.balance_scores(spark, d).select("class_id", F.map_from_arrays(F.array(F.lit("base"), F.lit("range")), F.array("score_base", "score_range")).alias("m")).select("class_id", F.transform_values("m", lambda _, v: F.round(v / 100, 6)).alias("m"), F.map_filter("m", lambda k, v: (k == "base") & (v >= 50)).alias("f")).select("class_id", F.element_at("m", F.lit("base")).alias("base"), (F.size(F.map_entries("f")) > 0).alias("high"))
)
query("fn_json", "SELECT event_id, CAST(props->>'k' AS BIGINT) AS k, CAST(CAST(props->>'k' AS BIGINT) + 1 AS VARCHAR) AS next FROM events")(
    lambda spark, d: s.load_table(spark, d, "events", ["event_id", "props"]).select("event_id", F.from_json("props", "k bigint").alias("p"), F.get_json_object("props", "$.k").alias("g")).select("event_id", F.col("p.k").alias("k"), F.get_json_object(F.to_json(F.struct((F.col("p.k") + 1).alias("n"))), "$.n").alias("next"))
)
query("fn_bit", "SELECT c_custkey, CAST((c_custkey >> 1) & 1 AS INTEGER) AS b, CAST(bit_count(c_custkey) AS INTEGER) AS ones, lpad(CAST(bin(c_custkey) AS VARCHAR), 64, '0') AS code FROM customer")(
    lambda spark, d: s.load_table(spark, d, "customer", ["c_custkey"]).select("c_custkey", F.shiftright("c_custkey", 1).bitwiseAND(F.lit(1)).cast("int").alias("b"), F.bit_count("c_custkey").cast("int").alias("ones"), F.lpad(F.conv(F.col("c_custkey").cast("string"), 10, 2), 64, "0").alias("code"))
)
query("fn_cast", "SELECT l_orderkey, l_linenumber, l_partkey, CAST(l_extendedprice AS VARCHAR) IS NOT NULL AS shown, CAST(CAST(l_extendedprice AS DECIMAL(18, 2)) AS DOUBLE) AS dec, TRY_CAST(l_returnflag AS INTEGER) AS bad FROM lineitem")(
    lambda spark, d: s.load_table(spark, d, "lineitem", ["l_orderkey", "l_linenumber", "l_partkey", "l_extendedprice", "l_returnflag"]).select("l_orderkey", "l_linenumber", "l_partkey", F.col("l_extendedprice").cast("string").isNotNull().alias("shown"), F.col("l_extendedprice").cast("decimal(18,2)").cast("double").alias("dec"), F.col("l_returnflag").try_cast("int").alias("bad"))
)
query("vector_distance", "SELECT a.vec_id, round(sqrt(list_sum(list_transform(range(1, 65), lambda i: pow(CAST(a.embedding[i] AS DOUBLE) - b.embedding[i], 2)))), 4) AS dist FROM embeddings a, (SELECT embedding FROM embeddings WHERE vec_id = 0) b")(
    lambda spark, d: (e := s.load_table(spark, d, "embeddings", ["vec_id", "embedding"]).withColumn("x", F.col("embedding").cast("array<double>"))).crossJoin(F.broadcast(e.where("vec_id = 0").select(F.col("x").alias("y")))).select("vec_id", F.round(hist_distance(F.col("x"), F.col("y"), 0), 4).alias("dist"))
)

# ---- batch forms of the streaming windows ----


def _events(spark, d) -> DataFrame:
    return s.load_table(spark, d, "events", ["event_id", "ts", "user_id", "event_type", "value"]).withColumn("ts", F.col("ts").cast("timestamp"))


def _stream(name):
    from tidemark.streaming import streams

    return getattr(streams, name)


query("time_windows", "SELECT date_trunc('day', ts) AS start, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1, 2")(lambda spark, d: _stream("stream_windows")(_events(spark, d), "1 day").select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", "n", F.round("total", 4).alias("total")))
query("time_windows_sliding", "SELECT start, event_type, count(*) AS n, round(sum(value), 4) AS total FROM (SELECT *, unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY]) AS start FROM events) GROUP BY 1, 2")(lambda spark, d: _stream("stream_windows")(_events(spark, d), "2 days", "1 day").select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", "n", F.round("total", 4).alias("total")))
query("time_sessions", "WITH g AS (SELECT user_id, ts, sum(CASE WHEN ts - before < INTERVAL 6 HOUR THEN 0 ELSE 1 END) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM (SELECT *, lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS before FROM events)) SELECT user_id, min(ts) AS start, max(ts) + INTERVAL 6 HOUR AS \"end\", count(*) AS n FROM g GROUP BY user_id, k")(lambda spark, d: _stream("stream_sessions")(_events(spark, d), "6 hours").select("user_id", F.col("start").cast("timestamp_ntz").alias("start"), F.col("end").cast("timestamp_ntz").alias("end"), "n"))
query("dedupe", "SELECT user_id, event_type, min(event_id) AS event_id FROM events GROUP BY 1, 2")(lambda spark, d: _events(spark, d).groupBy("user_id", "event_type").agg(F.min("event_id").alias("event_id")))
query("pair_within", "SELECT a.user_id AS user_a, a.event_id AS id_a, b.event_id AS id_b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 2 HOUR")(lambda spark, d: _stream("pair")(_events(spark, d), _events(spark, d), "2 hours"))
