"""The experiment workloads, each registered with its SQL where SQL can say it."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tidemark.functions import histograms
from tidemark.operators import arrow, baseline, cluster, discretize, features, measures, profile, score, segment
from tidemark.operators.keep import kept
from tidemark.params import LONG, SHORT, ProfileParams
from tidemark.plans import sqltext as t
from tidemark.plans import stages
from tidemark.plans.registry import query
from tidemark.sources import signals as s
from tidemark.streaming import replay, streams

#: Moment codes of four anchors found once on the supplier signal, pinned so that SQL can follow the later stages.
PINNED = ((4, 4, 2, 2, 2), (2, 2, 1, 2, 2), (1, 5, 4, 3, 4), (2, 3, 3, 1, 3))
Q = 4
BAND = (10.0, 120.0)
TRIMS = (1, 5, 13)
TOLERANCE = 12


def _with(*parts: str, select: str) -> str:
    return "WITH " + ",\n".join(parts) + "\n" + select


KINDS = {"user": (s.user_signal, SHORT), "type": (s.type_signal, LONG), "supplier": (s.supplier_signal, LONG), "dense": (s.supplier_signal, SHORT), "walk": (s.supplier_walk, LONG), "vector": (s.vector_signal, SHORT), "planted": (s.planted, SHORT), "words": (s.word_signal, SHORT)}
_SQL = {k: t.sig("supplier" if k == "dense" else k) for k in KINDS}

# ---- censuses and segmentation ----

for _k in ("user", "type", "supplier"):
    query(f"signal_census_{_k}", _with(_SQL[_k], "per AS (SELECT entity_id, min(group_id) AS g, count(*) AS n FROM sig GROUP BY 1)", select="SELECT count(DISTINCT g) AS groups, count(*) AS entities, CAST(sum(n) AS BIGINT) AS samples, min(n) AS shortest, max(n) AS longest FROM per"))(
        lambda spark, d, k=_k: measures.signal_census(KINDS[k][0](spark, d))
    )
query("signal_census_axes", _with(t.sig("axes"), "per AS (SELECT entity_id, min(group_id) AS g, count(*) AS n FROM sig GROUP BY 1)", select="SELECT count(DISTINCT g) AS groups, count(*) AS entities, CAST(sum(n) AS BIGINT) AS samples, min(n) AS shortest, max(n) AS longest FROM per"))(
    lambda spark, d: measures.signal_census(s.axis_signals(spark, d))
)
query("recording_time", "WITH per AS (SELECT count(*) AS n, epoch_us(max(ts)) - epoch_us(min(ts)) AS us FROM events WHERE user_id IS NOT NULL AND ts IS NOT NULL GROUP BY user_id) SELECT count(*) AS recordings, CAST(sum(n) AS BIGINT) AS samples, round(min(us) / 1e6, 3) AS shortest_s, round(max(us) / 1e6, 3) AS longest_s, round(sum(us) / 1e6, 3) AS total_s, round(sum(n) * 6e7 / sum(us), 6) AS per_minute FROM per")(
    lambda spark, d: measures.recording_time(s.load_table(spark, d, "events", ["user_id", "ts"]))
)
for _n, _l in (("short", 100), ("mid", 500), ("long", 1000)):
    query(f"fixed_segments_{_n}", _with(_SQL["supplier"], t.fixed(_l), select="SELECT * FROM fixed"))(lambda spark, d, n=_l: segment.fixed_segments(s.supplier_signal(spark, d), n))
for _k, _name in (("user", "vl_marks"), ("supplier", "vl_marks_supplier"), ("dense", "vl_marks_dense"), ("walk", "vl_marks_walk"), ("type", "vl_marks_type"), ("vector", "vl_marks_vector"), ("planted", "vl_marks_planted")):
    query(_name, _with(_SQL[_k], t.marks(KINDS[_k][1]), select="SELECT entity_id, seq FROM marks"))(lambda spark, d, k=_k: segment.vl_marks(KINDS[k][0](spark, d), KINDS[k][1]))
_MARKS_USER = _with(_SQL["user"], t.marks(SHORT), select="SELECT entity_id, seq FROM marks")
query("vl_marks_frames", _MARKS_USER)(lambda spark, d: segment.vl_marks(s.user_signal(spark, d), SHORT, quartiles="dense"))
query("vl_marks_chunked", _MARKS_USER)(lambda spark, d: segment.vl_marks_chunked(s.user_signal(spark, d), SHORT, 30))
query("vl_marks_chunked_walk", _with(_SQL["walk"], t.marks(LONG), select="SELECT entity_id, seq FROM marks"))(lambda spark, d: segment.vl_marks_chunked(s.supplier_walk(spark, d), LONG, 200))
for _v in ("grow", "reset"):
    query(f"vl_marks_{_v}")(lambda spark, d, v=_v: segment.vl_marks(s.user_signal(spark, d), replace(SHORT, on_change=v)))
query("vl_marks_words")(lambda spark, d: segment.vl_marks(s.word_signal(spark, d), SHORT))
query("vl_segments", _with(_SQL["user"], t.marks(SHORT), t.segments(), select="SELECT * FROM segs"))(lambda spark, d: segment.marks_to_segments(sig := s.user_signal(spark, d), segment.vl_marks(sig, SHORT)))
query("hybrid_segments", _with(_SQL["user"], t.marks(SHORT), t.hybrid(SHORT), select="SELECT * FROM hybrid"))(lambda spark, d: segment.segment(s.user_signal(spark, d), SHORT))
query("window_five_numbers", _with(_SQL["user"], select="SELECT entity_id, seq, lo, round(q1, 6) AS q1, round(median, 6) AS median, round(q3, 6) AS q3, hi FROM (SELECT entity_id, seq, min(value) OVER w AS lo, quantile_cont(value, 0.25) OVER w AS q1, quantile_cont(value, 0.5) OVER w AS median, quantile_cont(value, 0.75) OVER w AS q3, max(value) OVER w AS hi FROM sig WINDOW w AS (PARTITION BY entity_id ORDER BY seq ROWS BETWEEN 11 PRECEDING AND CURRENT ROW)) WHERE seq >= 12"))(
    lambda spark, d: segment.five_numbers(s.user_signal(spark, d), SHORT)
)
query("block_envelope", _with(_SQL["supplier"], select="SELECT entity_id, seq, lo, hi FROM (SELECT entity_id, seq, min(value) OVER w AS lo, max(value) OVER w AS hi FROM sig WINDOW w AS (PARTITION BY entity_id ORDER BY seq ROWS BETWEEN 99 PRECEDING AND CURRENT ROW)) WHERE seq >= 100"))(
    lambda spark, d: segment.block_envelope(s.supplier_signal(spark, d), 100)
)
query("window_stats_arrow", _with(_SQL["user"], t.stats(SHORT), select="SELECT entity_id, seq, round(h, 6) AS h, round(h1, 6) AS h1, round(h2, 6) AS h2, round(h3, 6) AS h3, g FROM stats WHERE seq >= 12"))(
    lambda spark, d: arrow.window_stats_arrow(s.user_signal(spark, d), SHORT).select("entity_id", "seq", *[F.round(c, 6).alias(c) for c in ("h", "h1", "h2", "h3")], "g")
)
_T = t.tests(SHORT)
query("perceived_changes", _with(_SQL["user"], t.stats(SHORT, False), select=f"SELECT entity_id, seq, value FROM judged WHERE {_T['perceived']}"))(lambda spark, d: segment.perceived_changes(s.user_signal(spark, d), SHORT))
query("perceived_changes_supplier", _with(_SQL["supplier"], t.stats(LONG, False), select=f"SELECT entity_id, seq, value FROM judged WHERE {t.tests(LONG)['perceived']}"))(lambda spark, d: segment.perceived_changes(s.supplier_signal(spark, d), LONG))


def _alone(test, quartiles=False):
    return lambda spark, d: segment.window_stats(s.user_signal(spark, d), SHORT, quartiles).where(F.col("seq") >= SHORT.reach).where(test()).select("entity_id", "seq")


query("checkpoint_intra", _with(_SQL["user"], t.stats(SHORT, False), select=f"SELECT entity_id, seq FROM judged WHERE {_T['intra']}"))(_alone(segment.checkpoint_intra))
query("checkpoint_inter", _with(_SQL["user"], t.stats(SHORT, False), select=f"SELECT entity_id, seq FROM judged WHERE {_T['inter']}"))(_alone(segment.checkpoint_inter))
query("checkpoint_quartile", _with(_SQL["user"], t.stats(SHORT), select=f"SELECT entity_id, seq FROM judged WHERE {_T['quartile_intra']} AND {_T['quartile_inter']}"))(_alone(lambda: segment.checkpoint_intra("g") & segment.checkpoint_inter("g"), True))


def _funnel_sql(kind):
    p, c, parts = KINDS[kind][1], "true", []
    for name, key in (("perceived", "perceived"), ("cp_intra", "intra"), ("cp_inter", "inter"), ("cp_quartile_intra", "quartile_intra"), ("marks", "quartile_inter")):
        c = f"{c} AND {t.tests(p)[key]}"
        parts.append(f"count(*) FILTER (WHERE {c}) AS {name}")
    return _with(_SQL[kind], t.stats(p), select=f"SELECT count(*) AS judged, {', '.join(parts)} FROM judged")


for _k in ("user", "type", "supplier", "dense", "walk", "vector", "planted"):
    query(f"mark_funnel_{_k}", _funnel_sql(_k))(lambda spark, d, k=_k: segment.funnel(KINDS[k][0](spark, d), KINDS[k][1]))


def _census_sql(kind):
    p = KINDS[kind][1]
    return _with(_SQL[kind], t.marks(p), t.hybrid(p), select="SELECT method, count(*) AS segments, count(DISTINCT entity_id) AS entities, round(avg(n), 6) AS mean_length, min(n) AS shortest, max(n) AS longest FROM hybrid GROUP BY 1")


for _k, _name in (("user", "segment_census"), ("supplier", "segment_census_supplier"), ("dense", "segment_census_dense")):
    query(_name, _census_sql(_k))(lambda spark, d, k=_k: measures.segment_census(segment.segment(KINDS[k][0](spark, d), KINDS[k][1])))

_CUTS = ", ".join(f"({x})" for x in TRIMS)
_TRIMMED = f"""cuts(trim) AS (VALUES {_CUTS}),
whole AS (SELECT * FROM marks)"""


def _again(source):
    """marks2: the marks of another signal, by the same frames."""
    copy = t.marks(SHORT).replace("stats AS", "stats2 AS").replace("judged AS", "judged2 AS").replace("FROM stats ", "FROM stats2 ").replace("FROM judged ", "FROM judged2 ")
    return copy.replace("marks AS", "marks2 AS").replace("FROM sig)", f"FROM {source})")


def _robust_sql():
    """Marks of the trimmed signals by the same frames over entity and trim."""
    trimmed = "trimmed AS (SELECT entity_id || '@' || trim AS entity_id, seq - trim AS seq, value FROM user_sig, cuts WHERE seq > trim)"
    return "WITH " + ",\n".join([
        f"cuts(trim) AS (VALUES {_CUTS})", f"user_sig AS ({t.SIGNALS['user']})", "sig AS (SELECT * FROM user_sig)", t.marks(SHORT), trimmed, _again("trimmed"),
        "due AS (SELECT entity_id, seq, trim FROM marks, cuts WHERE seq >= trim + 18)",
        "hits AS (SELECT split_part(entity_id, '@', 1) AS entity_id, CAST(split_part(entity_id, '@', 2) AS INTEGER) AS trim, seq + CAST(split_part(entity_id, '@', 2) AS INTEGER) AS seq FROM marks2)",
    ]) + "\nSELECT due.trim, count(*) AS due, count(hits.seq) AS found FROM due LEFT JOIN hits ON due.entity_id = hits.entity_id AND due.trim = hits.trim AND due.seq = hits.seq GROUP BY 1"


def _area_sql(span, base, again):
    """All left trims: each row once for each of the `span` trims before it."""
    cut = lambda source, more="": f"SELECT trim || '@' || entity_id AS entity_id, seq - trim AS seq{more} FROM (SELECT *, unnest(range(greatest(seq - {span}, 1), seq)) AS trim FROM {source} WHERE seq > 1)"
    return _with(
        _SQL["user"], base, f"trimmed AS ({cut('sig', ', value')})", again, f"due AS ({cut('marks')})", "tried AS (SELECT CAST(sum(n - 1) AS BIGINT) AS trims FROM (SELECT max(seq) AS n FROM sig GROUP BY entity_id))",
        "both_ AS (SELECT d.seq AS d, m.seq AS m FROM due d FULL JOIN marks2 m ON d.entity_id = m.entity_id AND d.seq = m.seq)",
        select="SELECT any_value(trims) AS trims, count(d) AS due, count(*) FILTER (WHERE d IS NOT NULL AND m IS NOT NULL) AS found, count(*) FILTER (WHERE d IS NULL) AS extra, CAST(coalesce(max(CASE WHEN d IS NULL OR m IS NULL THEN coalesce(d, m) END), 0) AS BIGINT) AS area FROM both_, tried",
    )


query("start_area_vl", _area_sql(2 * SHORT.reach, t.marks(SHORT), _again("trimmed")))(lambda spark, d: segment.start_area(s.user_signal(spark, d), SHORT))
_STARTS = "SELECT entity_id, seq FROM {} WHERE seq > 1 AND (seq - 1) % 12 = 0"
query("start_area_fixed", _area_sql(24, f"marks AS ({_STARTS.format('sig')})", f"marks2 AS ({_STARTS.format('trimmed')})"))(lambda spark, d: segment.start_area(s.user_signal(spark, d), SHORT, "fixed", 12))
query("start_robustness_vl", _robust_sql())(lambda spark, d: segment.start_robustness(s.user_signal(spark, d), TRIMS, SHORT))
query("start_robustness_fixed", _with(_SQL["user"], f"cuts(trim) AS (VALUES {_CUTS})", "base AS (SELECT DISTINCT entity_id, (seq - 1) // 12 * 12 + 1 AS seq FROM sig WHERE seq > 12)", "again AS (SELECT DISTINCT entity_id, trim, (seq - trim - 1) // 12 * 12 + 1 + trim AS seq FROM sig, cuts WHERE seq - trim > 12)", "due AS (SELECT entity_id, seq, trim FROM base, cuts WHERE seq >= trim + 12)", select="SELECT due.trim, count(*) AS due, count(again.seq) AS found FROM due LEFT JOIN again ON due.entity_id = again.entity_id AND due.trim = again.trim AND due.seq = again.seq GROUP BY 1"))(
    lambda spark, d: segment.start_robustness(s.user_signal(spark, d), TRIMS, SHORT, "fixed", 12)
)

# ---- sweeps ----

GRID = [replace(SHORT, w=w, alpha=w // 2, kappa=k) for w in (9, 12, 18) for k in (0.0, 0.1, 0.5)] + [replace(SHORT, alpha=a) for a in (3, 9)]
CUT_GRID = [replace(SHORT, checkpoints=c) for c in ((), ("intra",), ("intra", "inter"), ("inter", "quartile"), ("intra", "quartile"), ("quartile",), ("intra", "inter", "quartile"))]


def _sweep_sql(grid):
    parts = []
    for p in grid:
        variant = "+".join([*p.checkpoints, p.on_change])
        parts.append(f"SELECT {p.w} AS w, {p.alpha} AS alpha, CAST({p.kappa} AS DOUBLE) AS kappa, '{variant}' AS variant, (WITH {t.marks(p)} SELECT count(*) FROM marks) AS marks")
    return f"WITH {_SQL['user']}\n" + "\nUNION ALL\n".join(parts)


query("vl_sweep", _sweep_sql(GRID))(lambda spark, d: segment.vl_sweep(s.user_signal(spark, d), GRID))
query("checkpoint_ablation", _sweep_sql(CUT_GRID))(lambda spark, d: segment.vl_sweep(s.user_signal(spark, d), CUT_GRID))

# ---- gating, agreement, homogeneity ----

query("gating_mask", f"WITH {_SQL['user']} SELECT entity_id, seq, value, NOT (value BETWEEN {BAND[0]} AND {BAND[1]}) AS off FROM sig")(lambda spark, d: segment.gating_mask(s.user_signal(spark, d), *BAND))
query("gating_duty", f"WITH {_SQL['user']} SELECT entity_id, round(avg(CASE WHEN value BETWEEN {BAND[0]} AND {BAND[1]} THEN 1.0 ELSE 0.0 END), 6) AS duty FROM sig GROUP BY 1")(lambda spark, d: segment.gating_duty(s.user_signal(spark, d), *BAND))


def _homogeneity(spark, d):
    sig = s.supplier_signal(spark, d)
    adaptive = segment.marks_to_segments(sig, segment.vl_marks(sig, LONG))
    return measures.segment_homogeneity(sig, adaptive, LONG).unionByName(measures.segment_homogeneity(sig, segment.fixed_segments(sig, 200), LONG))


def _spread_sql(source):
    return f"""(SELECT z.method, count(*) AS segments, round(avg(coalesce(spread, 0)), 4) AS spread FROM {source} z LEFT JOIN
(SELECT entity_id, seg_id, stddev_pop(h) AS spread FROM (SELECT entity_id, seg_id, max(value) OVER w - min(value) OVER w AS h, count(*) OVER w AS k FROM
 (SELECT sig.entity_id, y.seg_id, sig.seq, sig.value FROM sig JOIN {source} y ON sig.entity_id = y.entity_id AND seq BETWEEN start_seq AND end_seq) WINDOW w AS (PARTITION BY entity_id, seg_id ORDER BY seq ROWS BETWEEN 32 PRECEDING AND CURRENT ROW)) WHERE k = 33 GROUP BY 1, 2) USING (entity_id, seg_id) GROUP BY 1)"""


query("segment_homogeneity", _with(_SQL["supplier"], t.marks(LONG), t.segments(), t.fixed(200), select=f"{_spread_sql('segs')} UNION ALL {_spread_sql('fixed')}"))(_homogeneity)


def _agreement(spark, d):
    sig = s.user_signal(spark, d)
    return measures.cut_agreement(segment.marks_to_segments(sig, segment.vl_marks(sig, SHORT)), segment.fixed_segments(sig, 20), 3)


query("cut_agreement", _with(_SQL["user"], t.marks(SHORT), t.segments(), t.fixed(20), select="SELECT count(*) AS cuts, count(*) FILTER (WHERE EXISTS (SELECT 1 FROM segs WHERE segs.entity_id = fixed.entity_id AND segs.start_seq > 1 AND abs(segs.start_seq - fixed.start_seq) <= 3)) AS near FROM fixed WHERE start_seq > 1"))(_agreement)

# ---- planted changes ----


def _truth(sig: DataFrame, at: int) -> DataFrame:
    return sig.where(F.col("seq") == at).select("entity_id", F.lit(at).cast("long").alias("at"))


def _planted(spark, d):
    sig = s.planted(spark, d)
    return measures.mark_accuracy(segment.vl_marks(sig, SHORT), _truth(sig, s.PLAN["change"]), TOLERANCE)


_PLANTED = (_SQL["planted"], t.marks(SHORT), f"truth AS (SELECT entity_id, {s.PLAN['change']} AS at_seq FROM sig WHERE seq = {s.PLAN['change']})", f"pairs AS (SELECT entity_id, at_seq, seq, seq - at_seq AS late FROM truth JOIN marks USING (entity_id) WHERE seq - at_seq BETWEEN 0 AND {TOLERANCE})")
query("planted_accuracy", _with(*_PLANTED, "n AS (SELECT (SELECT count(*) FROM truth) AS changes, (SELECT count(*) FROM marks) AS marks, (SELECT count(DISTINCT entity_id) FROM pairs) AS found, (SELECT count(*) FROM (SELECT DISTINCT entity_id, seq FROM pairs)) AS right_, (SELECT avg(l) FROM (SELECT min(late) AS l FROM pairs GROUP BY entity_id)) AS delay)", select="SELECT changes, marks, found, right_ AS \"right\", round(right_ / marks, 6) AS precision, round(found / changes, 6) AS recall, round(2 * (right_ / marks) * (found / changes) / (right_ / marks + found / changes), 6) AS f1, round(delay, 6) AS delay FROM n"))(_planted)


def _spikes(spark, d):
    sig = s.planted(spark, d)
    return measures.spike_rejection(segment.vl_marks(sig, SHORT), _truth(sig, s.PLAN["spike"]), 11)


query("spike_rejection", _with(_SQL["planted"], t.marks(SHORT), select=f"SELECT (SELECT count(*) FROM sig WHERE seq = {s.PLAN['spike']}) AS spikes, (SELECT count(DISTINCT entity_id) FROM marks WHERE seq BETWEEN {s.PLAN['spike']} AND {s.PLAN['spike'] + 11}) AS marked"))(_spikes)


def _split(spark, d):
    sig = s.planted(spark, d)
    at = s.PLAN["change"]
    truth = sig.groupBy("entity_id").agg(F.max("seq").alias("last")).where(F.col("last") > at).select("entity_id", F.lit(1).cast("long").alias("first"), F.lit(at - 1).cast("long").alias("last"))
    cuts = {"adaptive": segment.marks_to_segments(sig, segment.vl_marks(sig, SHORT)), "fixed": segment.fixed_segments(sig, 25)}
    out = [measures.split_patterns(truth, c).select(F.lit(n).alias("method"), "patterns", "split") for n, c in cuts.items()]
    return out[0].unionByName(out[1])


_WHOLE = "truth AS (SELECT entity_id FROM sig GROUP BY 1 HAVING max(seq) > 40)"
query("split_patterns", _with(_SQL["planted"], t.marks(SHORT), t.segments(), t.fixed(25), _WHOLE, select=" UNION ALL ".join(f"SELECT '{m}' AS method, count(*) AS patterns, count(*) FILTER (WHERE EXISTS (SELECT 1 FROM {z} z WHERE z.entity_id = truth.entity_id AND z.start_seq > 1 AND z.start_seq <= 39)) AS split FROM truth" for m, z in (("adaptive", "segs"), ("fixed", "fixed")))))(_split)

# ---- features and codes ----


def _segmented(kind):
    def run(spark, d):
        make, p = KINDS[kind]
        sig = make(spark, d)
        if segment.one_pass(p):
            return segment.segmented(sig, p, fallback=False).drop("method")
        return segment.attach_segments(sig.select("entity_id", "seq", "value"), segment.marks_to_segments(sig, segment.vl_marks(sig, p)))

    return run


_SEG = {k: (_SQL[k], t.marks(KINDS[k][1]), t.segments(), t.seg()) for k in ("user", "dense")}
for _k, _x in (("user", ""), ("dense", "_dense")):
    query(f"crest_trough{_x}", _with(*_SEG[_k], t.ratios(), select="SELECT entity_id, seg_id, crest_no, round(dist, 6) AS dist, round(ratio, 4) AS ratio FROM ratios"))(lambda spark, d, k=_k: features.crest_troughs(_segmented(k)(spark, d)).select("entity_id", "seg_id", "crest_no", F.round("dist", 6).alias("dist"), F.round("ratio", 4).alias("ratio")))
    # rounded again away from half steps, where the engines' last bits could differ
    query(f"shape_features{_x}", _with(*_SEG[_k], t.shapes(), select="SELECT entity_id, seg_id, " + ", ".join(f"round({c} + 3.3e-6, 4) AS {c}" for c in features.SHAPE) + " FROM shapes"))(
        lambda spark, d, k=_k: features.shape_features(_segmented(k)(spark, d)).select("entity_id", "seg_id", *[F.round(F.col(c) + 3.3e-6, 4).alias(c) for c in features.SHAPE])
    )
    query(f"moment_features{_x}", _with(*_SEG[_k], t.moments(), select="SELECT entity_id, seg_id, round(m1 + 3.3e-6, 4) AS m1, round(m2 + 3.3e-4, 2) AS m2, " + ", ".join(f"round({c} + 3.3e-5, 3) AS {c}" for c in ("m3", "m4", "m5")) + " FROM moments"))(
        lambda spark, d, k=_k: features.moment_features(_segmented(k)(spark, d)).select("entity_id", "seg_id", F.round(F.col("m1") + 3.3e-6, 4).alias("m1"), F.round(F.col("m2") + 3.3e-4, 2).alias("m2"), *[F.round(F.col(c) + 3.3e-5, 3).alias(c) for c in ("m3", "m4", "m5")])
    )
    query(f"shape_codes{_x}", _with(*_SEG[_k], t.shapes(), t.codes("shapes", features.SHAPE, "sc"), select="SELECT * FROM sc"))(lambda spark, d, k=_k: stages.coded(features.shape_features(_segmented(k)(spark, d)), features.SHAPE))
    query(f"moment_codes{_x}", _with(*_SEG[_k], t.moments(), t.codes("moments", features.MOMENTS, "mc"), select="SELECT * FROM mc"))(lambda spark, d, k=_k: stages.coded(features.moment_features(_segmented(k)(spark, d)), features.MOMENTS))

_CUT_ROWS = " UNION ALL ".join(f"SELECT '{c}' AS feature, round({c}_1 - 1.5 * ({c}_3 - {c}_1), 3) + 0.0 AS lo, round({c}_1, 3) + 0.0 AS q1, round({c}_2, 3) + 0.0 AS q2, round({c}_3, 3) + 0.0 AS q3, round({c}_3 + 1.5 * ({c}_3 - {c}_1), 3) + 0.0 AS hi FROM mc_cuts" for c in features.MOMENTS)
query("cutoffs", _with(*_SEG["user"], t.moments(), t.codes("moments", features.MOMENTS, "mc"), select=_CUT_ROWS))(
    lambda spark, d: discretize.fit_cutoffs(features.moment_features(_segmented("user")(spark, d)), features.MOMENTS).select("feature", *[(F.round(c, 3) + 0.0).alias(c) for c in ("lo", "q1", "q2", "q3", "hi")])
)
query("cutoffs_sketched")(lambda spark, d: discretize.fit_cutoffs(features.moment_features(_segmented("dense")(spark, d)), features.MOMENTS, exact=False))

# ---- anchors, assignment, fingerprints (pinned anchors where SQL follows) ----


def _shape_codes(spark, d, kind="dense"):
    return stages.coded(features.shape_features(_segmented(kind)(spark, d)), features.SHAPE)


def _moment_codes(spark, d, kind="dense"):
    return stages.coded(features.moment_features(_segmented(kind)(spark, d)), features.MOMENTS)


def _anchors(spark, d):
    codes = _shape_codes(spark, d).persist()
    centres = cluster.complete_linkage(codes, stages.SHAPE_CODES, Q)
    traced = cluster.back_trace(codes, stages.SHAPE_CODES, centres)
    return stages.settled(traced.join(_moment_codes(spark, d), ["entity_id", "seg_id"]), [codes])  # a row per anchor


query("anchors")(_anchors)
query("anchors_cover")(lambda spark, d: spark.createDataFrame([(i + 1, [float(v) for v in c]) for i, c in enumerate(cluster.complete_linkage(_shape_codes(spark, d), stages.SHAPE_CODES, Q, limit=400))], "anchor int, centre array<double>"))
for _m in ("single", "average"):
    query(f"anchors_{_m}")(lambda spark, d, m=_m: spark.createDataFrame([(i + 1, [float(v) for v in c]) for i, c in enumerate(cluster.complete_linkage(_shape_codes(spark, d), stages.SHAPE_CODES, Q, linkage=m))], "anchor int, centre array<double>"))
query("anchors_kmeans")(lambda spark, d: spark.createDataFrame([(i + 1, [float(v) for v in c]) for i, c in enumerate(cluster.kmeans(_shape_codes(spark, d), stages.SHAPE_CODES, Q))], "anchor int, centre array<double>"))
query("anchors_manhattan")(lambda spark, d: spark.createDataFrame([(i + 1, [float(v) for v in c]) for i, c in enumerate(cluster.complete_linkage(_shape_codes(spark, d), stages.SHAPE_CODES, Q, metric="manhattan"))], "anchor int, centre array<double>"))
_SWEEP = "q int, anchors int, least_gap double, codes int, degenerate boolean"


def _q_sweep(spark, d):
    codes, moments = _shape_codes(spark, d).persist(), _moment_codes(spark, d).persist()
    rows = cluster.sweep_q(codes, stages.SHAPE_CODES, moments, stages.MOMENT_CODES)
    return stages.settled(spark.createDataFrame([tuple(r.values()) for r in rows], _SWEEP), [codes, moments])


query("q_sweep")(_q_sweep)
#: Centroids in shape-code space, literal so that SQL can trace them back.
CENTRES = ((3.0, 2.5, 2.0, 3.0, 2.5, 3.0, 3.0, 1.0), (2.0, 2.0, 2.0, 2.0, 2.0, 2.0, 2.0, 4.0), (4.0, 5.0, 1.0, 5.0, 4.5, 3.0, 4.0, 2.0), (2.0, 1.0, 3.0, 2.0, 1.0, 3.0, 1.0, 3.0))
_TRACE = " UNION ALL ".join(f"SELECT {i + 1} AS anchor, entity_id, seg_id, round({' + '.join(f'(c{k + 1} - {v}) * (c{k + 1} - {v})' for k, v in enumerate(c))}, 9) AS d FROM sc" for i, c in enumerate(CENTRES))
_TRACED = (*_SEG["dense"], t.shapes(), t.codes("shapes", features.SHAPE, "sc"), f"near AS ({_TRACE})")
query("back_trace", _with(*_TRACED, select="SELECT anchor, entity_id, seg_id FROM (SELECT *, row_number() OVER (PARTITION BY anchor ORDER BY d, entity_id, seg_id) AS k FROM near) WHERE k = 1"))(lambda spark, d: cluster.back_trace(_shape_codes(spark, d), stages.SHAPE_CODES, CENTRES))
query("back_trace_multiplicity", _with(*_TRACED, select="SELECT anchor, count(*) AS segments FROM (SELECT *, rank() OVER (PARTITION BY anchor ORDER BY d) AS k FROM near) WHERE k = 1 GROUP BY 1"))(lambda spark, d: cluster.back_trace_multiplicity(_shape_codes(spark, d), stages.SHAPE_CODES, CENTRES))

_ASSIGNED = (*_SEG["dense"], t.moments(), t.codes("moments", features.MOMENTS, "mc"), t.nearest("mc", PINNED, 5))


def _assigned(spark, d):
    return profile.assign_anchors(_moment_codes(spark, d), PINNED, stages.MOMENT_CODES)


query("assign_anchors", _with(*_ASSIGNED, select="SELECT entity_id, seg_id, CAST(anchor AS INTEGER) AS anchor FROM assigned"))(_assigned)
query("fingerprint_trajectory", _with(*_ASSIGNED, select=f"SELECT entity_id, seg_id, {', '.join(f'round(avg(CASE WHEN anchor = {j} THEN 1.0 ELSE 0.0 END) OVER w, 6) AS f{j}' for j in range(1, Q + 1))}, count(*) OVER w AS n FROM assigned WINDOW w AS (PARTITION BY entity_id ORDER BY seg_id ROWS UNBOUNDED PRECEDING)"))(lambda spark, d: profile.fingerprint_trajectory(_assigned(spark, d), Q))
_FPS = (*_ASSIGNED, t.fingerprints(Q))
_F = ", ".join(f"round(f{j}, 6) AS f{j}" for j in range(1, Q + 1))


def _fps(spark, d, held=None):
    """held: keep the moments, which cut points and codes both read, and add what is persisted to this list."""
    if held is None:
        return profile.fingerprints(_assigned(spark, d), Q)
    moments = kept(features.moment_features(_segmented("dense")(spark, d)), held)
    return profile.fingerprints(profile.assign_anchors(stages.coded(moments, features.MOMENTS), PINNED, stages.MOMENT_CODES), Q)


def _rounded(df, digits=6, prefix=("f", "p")):
    return df.select(*[F.round(c, digits).alias(c) if c[0] in prefix and c[1:].isdigit() else F.col(c) for c in df.columns])


query("fingerprints", _with(*_FPS, select=f"SELECT entity_id, {_F}, n FROM fps"))(lambda spark, d: _rounded(_fps(spark, d)))
query("fingerprint_mass", _with(*_FPS, select="SELECT count(*) AS fingerprints, count(*) FILTER (WHERE abs(f1 + f2 + f3 + f4 - 1) > 1e-5) AS off FROM fps"))(lambda spark, d: measures.check_mass(_fps(spark, d), Q))

# ---- streamed ----


def _replayed(spark, d, run):
    stream, folder = replay.replayed(spark, s.load_table(spark, d, "events"))
    return replay.to_files(run(stream), folder)


def _streamed_fingerprints(spark, d):
    folder = replay.shared_folder(spark, "coded")
    sink = streams.ProfileSink(f"{folder}/profiles", [list(map(float, a)) for a in PINNED], stages.MOMENT_CODES)
    return _rounded(replay.to_sink(spark, _moment_codes(spark, d), sink, folder, "seg_id").fingerprints(spark))


query("streamed_marks", _MARKS_USER)(lambda spark, d: _replayed(spark, d, lambda stream: streams.vl_marks_stream(stream, SHORT)))
query("streamed_windows", "SELECT date_trunc('day', ts) AS start, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1, 2")(
    lambda spark, d: _replayed(spark, d, lambda stream: streams.stream_windows(stream, "1 day")).where(F.col("event_type") != replay.END).select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", "n", F.round("total", 4).alias("total"))
)
query("streamed_fingerprints", _with(*_FPS, select=f"SELECT entity_id, {_F}, n FROM fps"))(_streamed_fingerprints)

# ---- distances ----

_HISTS = f"{t.balances()}, pairs AS (SELECT a.class_id AS a, b.class_id AS b, a.p1 AS f1, a.p2 AS f2, a.p3 AS f3, a.p4 AS f4, b.p1, b.p2, b.p3, b.p4 FROM profilesb a JOIN profilesb b ON a.class_id < b.class_id)"


def _class_pairs(lam):
    """Distances between the histograms of customers' balances of every two classes: 15 rows, so a small self join."""

    def run(spark, d):
        h = score.balance_profiles(spark, d).select("class_id", F.array("p1", "p2", "p3", "p4").alias("v"))
        pairs = h.select(F.col("class_id").alias("a"), F.col("v").alias("x")).join(F.broadcast(h.select(F.col("class_id").alias("b"), F.col("v").alias("y"))), F.col("a") < F.col("b"))
        return pairs.select("a", "b", F.round(histograms.hist_distance(F.col("x"), F.col("y"), lam), 4).alias("dist"))

    return run


query("hist_distance_example", f"WITH {_HISTS} SELECT a, b, round({t.distance(4, 0.0)}, 4) AS dist FROM pairs")(_class_pairs(0))
query("hist_distance_penalty", f"WITH {_HISTS} SELECT a, b, round({t.distance(4, 1.0)}, 4) AS dist FROM pairs")(_class_pairs(1))


def _by_sql(spark, d):
    histograms.register(spark)
    _fps(spark, d).createOrReplaceTempView("fingerprints")
    return spark.sql("SELECT entity_id, round(hist_distance(array(f1, f2, f3, f4), array(0.25D, 0.25D, 0.25D, 0.25D), 1D), 6) AS dist FROM fingerprints")


query("hist_distance_sql", _with(*_FPS, select=f"SELECT entity_id, round({t.distance(4)}, 6) AS dist FROM fps, (SELECT 0.25 AS p1, 0.25 AS p2, 0.25 AS p3, 0.25 AS p4)"))(_by_sql)

# ---- class profiles ----

query("seed_profiles", f"WITH {t.seeds(Q)} SELECT * FROM profiles0")(lambda spark, d: profile.seed_profiles(spark, Q))
query("class_assign_once", _with(*_FPS, t.grouped(Q, 0), select="SELECT entity_id, class_id, round(d, 6) AS dist FROM members0"))(lambda spark, d: profile.assign_class(_fps(spark, d), profile.seed_rows(Q), Q).select("entity_id", "class_id", F.round("dist", 6).alias("dist")))
query("class_assign_euclidean", _with(*_FPS, t.grouped(Q, 0, 0.0), select="SELECT entity_id, class_id, round(d, 6) AS dist FROM members0"))(lambda spark, d: profile.assign_class(_fps(spark, d), profile.seed_rows(Q), Q, 0.0).select("entity_id", "class_id", F.round("dist", 6).alias("dist")))
_PR = ", ".join(f"round(p{j}, 6) AS p{j}" for j in range(1, Q + 1))


def _classes(spark, d, **options):
    steps, held = options.pop("steps", None), []
    try:
        return profile.class_profiles(_fps(spark, d, held), ProfileParams(**options), steps=steps)
    finally:
        for df in held:
            df.unpersist()


def _judged(df, rounds, converged):
    return df.withColumns({"rounds": F.lit(rounds), "converged": F.lit(converged)})


def _profiles(spark, d, **options):
    profiles, sizes, _, rounds, converged = _classes(spark, d, **options)
    out = _rounded(profile.profiles_frame(spark, profiles, sizes))
    return out if "steps" in options else _judged(out, rounds, converged)


query("class_profiles_3", _with(*_FPS, t.grouped(Q, 3), select=f"SELECT class_id, {_PR}, (SELECT count(*) FROM members2 m WHERE m.class_id = p.class_id) AS members FROM profiles3 p"))(lambda spark, d: _profiles(spark, d, steps=3))
query("class_profiles_3_euclidean", _with(*_FPS, t.grouped(Q, 3, 0.0), select=f"SELECT class_id, {_PR}, (SELECT count(*) FROM members2 m WHERE m.class_id = p.class_id) AS members FROM profiles3 p"))(lambda spark, d: _profiles(spark, d, steps=3, lam=0.0))
query("class_profiles")(lambda spark, d: _profiles(spark, d))
query("class_profiles_random")(lambda spark, d: _profiles(spark, d, seeding="random"))
query("class_profiles_plus_plus")(lambda spark, d: _profiles(spark, d, seeding="kmeans++"))
query("class_profiles_normalized")(lambda spark, d: _profiles(spark, d, normalize_seeds=True))


def _temporal(spark, d):
    assigned = _assigned(spark, d).persist()
    walked = profile.fingerprint_trajectory(assigned, Q).persist()
    profiles, sizes, _, rounds, converged = profile.class_profiles(profile.fingerprints(assigned, Q), ProfileParams(mode="temporal"), walked)
    return stages.settled(_judged(_rounded(profile.profiles_frame(spark, profiles, sizes)), rounds, converged), [assigned, walked])


query("class_profiles_temporal")(_temporal)

# ---- scores, ranks, meta-classes ----

_SCORED = (*_FPS, t.grouped(Q, 3), t.scored("profiles3"))


def _scores(spark, d, steps=None):
    """Scores of the profiles at their fixpoint, or, as SQL has them, after so many steps."""
    profiles, sizes, *_ = _classes(spark, d, steps=steps)
    return score.template_scores(profile.profiles_frame(spark, profiles, sizes)).select("class_id", "score_base", "score_range", "score_excur")


_S3 = "round(score_base, 2) AS score_base, round(score_range, 2) AS score_range, round(score_excur, 2) AS score_excur"
_TWO = lambda df: df.select(*[F.round(c, 2).alias(c) if c.startswith("score_") else F.col(c) for c in df.columns])
query("six_vector", f"WITH {t.seeds(Q)} SELECT class_id, p1 - p2 AS v1, p1 - p3 AS v2, p1 - p4 AS v3, p2 - p3 AS v4, p2 - p4 AS v5, p3 - p4 AS v6 FROM profiles0")(lambda spark, d: score.pairwise_differences(profile.seed_profiles(spark, Q)).select("class_id", *[f"v{i}" for i in range(1, 7)]))
query("seed_scores", f"WITH {t.seeds(Q)}, {t.scored('profiles0')} SELECT class_id, {_S3} FROM scores")(lambda spark, d: _TWO(score.template_scores(profile.seed_profiles(spark, Q))).select("class_id", "score_base", "score_range", "score_excur"))
query("template_scores", _with(*_SCORED, select=f"SELECT class_id, {_S3} FROM scores"))(lambda spark, d: _TWO(_scores(spark, d, 3)))
query("template_scores_converged")(lambda spark, d: _TWO(_scores(spark, d)))
_OWN = f"own AS (SELECT class_id, {', '.join(f'f{j} AS p{j}' for j in range(1, Q + 1))} FROM members2)"
query("member_scores", _with(*_FPS, t.grouped(Q, 3), _OWN, t.scored("own"), select=f"SELECT class_id, {', '.join(f'round(avg(score_{p}), 2) AS score_{p}' for p in score.PATTERNS)} FROM scores GROUP BY 1"))(
    lambda spark, d: _TWO(score.class_scores(None, _classes(spark, d, steps=2)[2], "members"))
)
query("member_scores_converged")(lambda spark, d: _TWO(score.class_scores(None, _classes(spark, d)[2], "members")))
_CELLS = " UNION ALL ".join(f"SELECT class_id, '{p}' AS pattern, score_{p} AS score FROM scores" for p in score.PATTERNS)
_RANK = f"SELECT class_id, pattern, round(score, 2) AS score, CAST(dense_rank() OVER (ORDER BY round(score, 0) DESC) AS INTEGER) AS rank FROM ({_CELLS})"
query("relative_rank", _with(*_SCORED, select=_RANK))(lambda spark, d: score.relative_rank(_scores(spark, d, 3)).withColumn("score", F.round("score", 2)))
query("relative_rank_converged")(lambda spark, d: score.relative_rank(_scores(spark, d)).withColumn("score", F.round("score", 2)))
_PUB = "scores AS (SELECT * FROM (VALUES " + ", ".join(f"({r[0]}, CAST({r[1]} AS DOUBLE), CAST({r[3]} AS DOUBLE), CAST({r[5]} AS DOUBLE))" for r in score.PUBLISHED) + ") AS x(class_id, score_base, score_range, score_excur))"
query("published_ranks", f"WITH {_PUB} {_RANK}")(lambda spark, d: score.relative_rank(score.published_scores(spark)))
_BAL = t.balance_scores()
#: The least cost of three clusters over all partitions of the 15 classes: sums of each of the 32,767 subsets, then three subsets that make up the whole.
_META = f"""{_BAL}, subs AS MATERIALIZED (SELECT m, sum(pow(score_base, 2) + pow(score_range, 2) + pow(score_excur, 2)) - (pow(sum(score_base), 2) + pow(sum(score_range), 2) + pow(sum(score_excur), 2)) / count(*) AS w
FROM (SELECT CAST(m AS INTEGER) AS m FROM range(1, 32768) AS r(m)) JOIN bscores ON ((m >> (class_id - 1)) & 1) = 1 GROUP BY 1),
best AS (SELECT a.m AS one, b.m AS two, a.w + b.w + c.w AS cost FROM subs a JOIN subs b ON (a.m & 1) = 1 AND (b.m & 1) = 0 AND (a.m & b.m) = 0 JOIN subs c ON c.m = 32767 - a.m - b.m WHERE (b.m & -b.m) < (c.m & -c.m) ORDER BY cost LIMIT 1)"""
query("meta_published", f"WITH {_META} SELECT class_id, CAST(CASE WHEN ((one >> (class_id - 1)) & 1) = 1 THEN 1 WHEN ((two >> (class_id - 1)) & 1) = 1 THEN 2 ELSE 3 END AS INTEGER) AS meta_id FROM bscores, best")(lambda spark, d: score.meta_classes(score.balance_scores(spark, d), 3))
query("meta_published_cost", f"WITH {_META} SELECT round(cost, 1) AS cost FROM best")(
    lambda spark, d: spark.createDataFrame([(round(score.partition([tuple(r)[1:] for r in score.balance_scores(spark, d).orderBy("class_id").collect()], 3)[1], 1),)], "cost double")
)
query("meta_classes")(lambda spark, d: score.meta_classes(_scores(spark, d), 3))
query("meta_classes_plus_plus")(lambda spark, d: score.meta_classes(_scores(spark, d), 3, "plus_plus"))
query("meta_k_sweep")(lambda spark, d: score.sweep_k(score.balance_scores(spark, d)))


def _summary(spark, d):
    profiles, sizes, members, *_ = _classes(spark, d)
    scores = score.template_scores(profile.profiles_frame(spark, profiles, sizes))
    return score.meta_summary(score.meta_classes(scores, 3), members, measures.amplitude(s.supplier_signal(spark, d)))


query("meta_summary")(_summary)
_TOP = "greatest(score_base, score_range, score_excur)"
_ACT = {p: score.ACTIONS[p] for p in score.PATTERNS}
query("intervention", f"WITH {_BAL} SELECT class_id, CASE {' '.join(f'WHEN score_{p} = {_TOP} THEN {chr(39)}{p}{chr(39)}' for p in score.PATTERNS)} END AS dominant, CASE {' '.join(f'WHEN score_{p} = {_TOP} THEN {chr(39)}{a}{chr(39)}' for p, a in _ACT.items())} END AS action, concat_ws(', ', {', '.join(f'CASE WHEN score_{p} >= 70 THEN {chr(39)}{a}{chr(39)} END' for p, a in _ACT.items())}) AS also FROM bscores")(
    lambda spark, d: score.suggest_intervention(score.balance_scores(spark, d))
)
query("similar_classes", f"WITH {_PUB} SELECT x.class_id AS a, y.class_id AS b FROM scores x JOIN scores y ON x.class_id < y.class_id AND abs(x.score_base - y.score_base) < 10 AND abs(x.score_range - y.score_range) < 10 AND abs(x.score_excur - y.score_excur) < 10")(lambda spark, d: score.similar_classes(score.published_scores(spark)))
query("pattern_likeness", f"WITH {_BAL} SELECT class_id, pattern, CASE WHEN score >= 75 THEN 'high' ELSE 'low' END AS level FROM ({_CELLS.replace('FROM scores', 'FROM bscores')}) WHERE score >= 75 OR score <= 40")(lambda spark, d: score.pattern_likeness(score.balance_scores(spark, d)))
query("entity_scores", _with(*_SCORED, select=f"SELECT entity_id, class_id, {_S3} FROM members3 JOIN scores USING (class_id)"))(
    lambda spark, d: _TWO(score.entity_scores((c := _classes(spark, d, steps=3))[2], score.template_scores(profile.profiles_frame(spark, c[0], c[1]))))
)
query("entity_scores_converged")(lambda spark, d: _TWO(score.entity_scores((c := _classes(spark, d))[2], score.template_scores(profile.profiles_frame(spark, c[0], c[1])))))


def _described(spark, d):
    seg = _segmented("dense")(spark, d)
    spread = seg.groupBy("entity_id", "seg_id").agg((F.max("value") - F.min("value")).alias("amplitude"))
    out = score.describe_anchors(_assigned(spark, d), features.moment_features(seg), features.shape_features(seg), spread)
    return out.select("anchor", "segments", F.round("mean_level", 2).alias("mean_level"), F.round("amplitude", 2).alias("amplitude"), F.round("mean_trend", 3).alias("mean_trend"), F.round("mean_ct_max", 2).alias("mean_ct_max"), F.round("mean_peak_rate", 4).alias("mean_peak_rate"))


query("describe_anchors", _with(*_ASSIGNED, t.shapes(), "spread AS (SELECT entity_id, seg_id, max(value) - min(value) AS amplitude FROM seg GROUP BY 1, 2)", select="SELECT CAST(anchor AS INTEGER) AS anchor, count(*) AS segments, round(avg(m1), 2) AS mean_level, round(avg(amplitude), 2) AS amplitude, round(avg(abs(trend)), 3) AS mean_trend, round(avg(ct_max), 2) AS mean_ct_max, round(avg(peak_rate), 4) AS mean_peak_rate FROM assigned JOIN moments USING (entity_id, seg_id) JOIN shapes USING (entity_id, seg_id) JOIN spread USING (entity_id, seg_id) GROUP BY 1"))(_described)

# ---- whole runs, baselines, other axes ----


def _full(spark, d):
    run = stages.profiled(s.supplier_signal(spark, d), SHORT)
    return stages.settled(score.relative_rank(run.scores), run.held)


query("profile_scores")(_full)
for _name, _variants in (("ablation_distance", ["full", "euclidean", "multiplicative", "mass"]), ("ablation_seeding", ["full", "random_seeds", "plus_plus_seeds"]), ("ablation_features", ["full", "same_features", "no_bins", "quartile_bins"]), ("reference_framework", ["full", "initial_20", "initial_60"])):
    query(_name)(lambda spark, d, v=_variants: baseline.ablation(s.supplier_signal(spark, d), v))


def _axes(spark, d):
    out, held = None, []
    for axis, run in baseline.profile_axes(s.axis_signals(spark, d)).items():
        held += run.held
        one = run.fingerprints.agg(F.count("*").alias("entities"), F.round(F.avg("n"), 4).alias("segments_each")).select(F.lit(axis).alias("axis"), F.lit(len(run.anchors)).alias("anchors"), F.lit(sum(n > 0 for n in run.sizes)).alias("classes"), "entities", "segments_each")
        out = one if out is None else out.unionByName(one)
    return stages.settled(out, held)


query("axes_profiles")(_axes)
query("stability")(lambda spark, d: baseline.stability(s.supplier_signal(spark, d)))


def _axes_q(spark, d):
    held, rows = [], []
    sig = kept(s.axis_signals(spark, d), held)
    for axis in s.AXES:
        own = sig.where(F.col("group_id") == axis)
        shapes, moments = stages.described(own, kept(segment.marks_to_segments(own, segment.vl_marks(own, SHORT)), held), held)
        codes = [kept(stages.coded(kept(df, held), columns), held) for df, columns in ((shapes, features.SHAPE), (moments, features.MOMENTS))]
        rows += [(axis, *r.values()) for r in cluster.sweep_q(codes[0], stages.SHAPE_CODES, codes[1], stages.MOMENT_CODES)]
    return stages.settled(spark.createDataFrame(rows, "axis string, " + _SWEEP), held)


query("axes_q")(_axes_q)
query("axes_moments", _with(t.sig("axes"), t.marks(SHORT), t.segments(), t.seg(), t.moments(), select="SELECT split_part(entity_id, '|', 2) AS axis, count(*) AS segments, round(avg(m1), 3) AS m1 FROM moments GROUP BY 1"))(
    lambda spark, d: features.moment_features(segment.attach_segments((sig := s.axis_signals(spark, d)).select("entity_id", "seq", "value"), segment.marks_to_segments(sig, segment.vl_marks(sig, SHORT)))).groupBy(F.split("entity_id", "\\|")[1].alias("axis")).agg(F.count("*").alias("segments"), F.round(F.avg("m1"), 3).alias("m1"))
)
query("class_purity")(lambda spark, d: _purity(spark, d))


def _purity(spark: SparkSession, d: str) -> DataFrame:
    """Agreement of classes with the label of the vectors they are profiles of."""
    sig = s.vector_signal(spark, d)
    run = stages.profiled(sig, SHORT)
    labels = sig.groupBy("entity_id").agg(F.first("group_id").alias("label"))
    return stages.settled(measures.agreement(run.membership.select("entity_id", F.col("class_id").cast("string").alias("label")), labels), run.held)
