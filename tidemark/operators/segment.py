"""Segmentation: where the amplitude pattern changes and stays changed, or at fixed lengths.

With a window that always slides, whether a sample is marked depends on the w + alpha samples
up to it and on nothing before, so all of it is one set of window frames over one exchange and one sort.
Quartiles cost most and are needed least: by default they are taken only for
samples that passed the height checks (quartiles="sparse", a join on entity and block of seq), else in frames for every
sample (quartiles="dense"); the marks are the same. For windows of up to ONE_PASS samples, segmented() takes them, and the numbers of
segments, in the same exchange.
"""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tidemark.params import LONG, SHORT, SegmentParams

DIGITS = 6
#: Reach up to which a sample carries the values that decide about it, so that its segment is known without a join.
ONE_PASS = 64


def _frames(p: SegmentParams, keys: tuple[str, ...] = ("entity_id",)):
    by = Window.partitionBy(*keys).orderBy("seq")
    return by, {
        "w": by.rowsBetween(-p.w + 1, 0),
        "before": by.rowsBetween(-p.w, -1),
        "recent": by.rowsBetween(p.thirds[2][0] - 1, -1),
        **{f"s{i + 1}": by.rowsBetween(*t) for i, t in enumerate(p.thirds)},
    }


def _iqr(frame) -> Column:
    q = F.percentile("value", F.array(F.lit(0.25), F.lit(0.75))).over(frame)
    return F.round(q[1] - q[0], DIGITS)


def _height(frame) -> Column:
    return F.max("value").over(frame) - F.min("value").over(frame)


def window_stats(sig: DataFrame, p: SegmentParams = LONG, quartiles: bool = False, keys: tuple[str, ...] = ("entity_id",)) -> DataFrame:
    """Signal with the envelope before each sample (lo, hi, h_recent), heights h, h1..h3 of its window and thirds and h_lag
    of the window alpha samples back; with quartiles, g, g1..g3 and g_lag alike."""
    by, f = _frames(p, keys)
    out = sig.select("*", F.min("value").over(f["before"]).alias("lo"), F.max("value").over(f["before"]).alias("hi"), _height(f["recent"]).alias("h_recent"), _height(f["w"]).alias("h"), *[_height(f[f"s{i}"]).alias(f"h{i}") for i in (1, 2, 3)])
    out = out.withColumn("h_lag", F.lag("h", p.alpha).over(by))
    if quartiles:
        out = out.select("*", _iqr(f["w"]).alias("g"), *[_iqr(f[f"s{i}"]).alias(f"g{i}") for i in (1, 2, 3)])
        out = out.withColumn("g_lag", F.lag("g", p.alpha).over(by))
    return out


def five_numbers(sig: DataFrame, p: SegmentParams = LONG) -> DataFrame:
    """Minimum, quartiles and maximum of each full window."""
    by, f = _frames(p)
    q = F.percentile("value", F.array(F.lit(0.25), F.lit(0.5), F.lit(0.75))).over(f["w"])
    out = sig.select("entity_id", "seq", F.min("value").over(f["w"]).alias("lo"), q.alias("q"), F.max("value").over(f["w"]).alias("hi"))
    return out.where(F.col("seq") >= p.w).select("entity_id", "seq", "lo", *[F.round(F.col("q")[i], DIGITS).alias(n) for i, n in enumerate(("q1", "median", "q3"))], "hi")


def perceived(p: SegmentParams = LONG) -> Column:
    """The sample leaves the envelope of the window before it by more than the band."""
    band = F.lit(p.kappa) * F.col("h_recent")
    return (F.col("value") > F.col("hi") + band) | (F.col("value") < F.col("lo") - band)


def checkpoint_intra(kind: str = "h") -> Column:
    """The newest third moved away from the oldest, and at least as far as the middle one did."""
    newest, middle = F.abs(F.col(f"{kind}3") - F.col(f"{kind}1")), F.abs(F.col(f"{kind}2") - F.col(f"{kind}1"))
    return (newest > 0) & (newest >= middle)


def checkpoint_inter(kind: str = "h") -> Column:
    """Relative to their own sizes, the newest third changed more than the window against the lagged one."""
    newest = F.abs(F.col(f"{kind}3") - F.col(f"{kind}1"))
    return newest * F.col(f"{kind}_lag") > F.abs(F.col(f"{kind}_lag") - F.col(kind)) * F.col(kind)


def _judged(stats: DataFrame, p: SegmentParams) -> DataFrame:
    return stats.where(F.col("seq") >= p.reach)


def perceived_changes(sig: DataFrame, p: SegmentParams = LONG) -> DataFrame:
    """(entity_id, seq, value) of the samples that leave the envelope."""
    return _judged(window_stats(sig, p), p).where(perceived(p)).select("entity_id", "seq", "value")


def with_quartiles(cand: DataFrame, sig: DataFrame, p: SegmentParams = LONG) -> DataFrame:
    """cand (entity_id, seq, ...) with g, g1..g3 and g_lag from the samples within reach.

    Samples and candidates meet by entity and block of seq; a candidate reaches back over one or two blocks.
    """
    r = p.reach
    block = lambda c: F.floor(c / F.lit(r)).cast("long")
    at = cand.select("entity_id", F.col("seq").alias("c"), F.explode(F.array_distinct(F.array(block(F.col("seq")), block(F.greatest(F.col("seq") - r + 1, F.lit(1)))))).alias("block"))
    own = sig.select("entity_id", block(F.col("seq")).alias("block"), "seq", "value")
    near = at.join(own, ["entity_id", "block"]).where((F.col("seq") <= F.col("c")) & (F.col("seq") > F.col("c") - r))
    back = F.col("seq") - F.col("c")
    frames = {"g": (-p.w + 1, 0), **{f"g{i + 1}": t for i, t in enumerate(p.thirds)}, "g_lag": (-p.w + 1 - p.alpha, -p.alpha)}
    q = [F.percentile(F.when(back.between(*t), F.col("value")), F.array(F.lit(0.25), F.lit(0.75))).alias(n) for n, t in frames.items()]
    found = near.groupBy("entity_id", F.col("c").alias("seq")).agg(*q)
    found = found.select("entity_id", "seq", *[F.round(F.col(n)[1] - F.col(n)[0], DIGITS).alias(n) for n in frames])
    return cand.join(found, ["entity_id", "seq"])


def vl_marks(sig: DataFrame, p: SegmentParams = LONG, quartiles: str = "sparse") -> DataFrame:
    """(entity_id, seq) of each sample that starts a new segment."""
    if p.on_change != "slide":
        return walked_marks(sig, p)
    if quartiles not in ("sparse", "dense"):
        raise ValueError("quartiles is sparse or dense")
    use = set(p.checkpoints)
    dense = quartiles == "dense" and "quartile" in use
    stats = _judged(window_stats(sig, p, dense), p).where(perceived(p))
    if "intra" in use:
        stats = stats.where(checkpoint_intra())
    if "inter" in use:
        stats = stats.where(checkpoint_inter())
    if "quartile" in use:
        stats = stats if dense else with_quartiles(stats.select("entity_id", "seq"), sig, p)
        stats = stats.where(checkpoint_intra("g") & checkpoint_inter("g"))
    return _spaced(stats.select("entity_id", "seq"), p.min_gap)


def _spaced(marks: DataFrame, gap: int) -> DataFrame:
    """Of marks closer than gap to the one before, only the first of the run stays."""
    if gap <= 1:
        return marks
    by = Window.partitionBy("entity_id").orderBy("seq")
    return marks.withColumn("d", F.col("seq") - F.lag("seq").over(by)).where(F.col("d").isNull() | (F.col("d") >= gap)).drop("d")


def walked_marks(sig: DataFrame, p: SegmentParams) -> DataFrame:
    """Ablations whose window depends on earlier verdicts: "grow" drops the oldest sample only when nothing is perceived,
    "reset" starts a new window at each mark. One entity at a time, in order."""

    def walk(pdf):
        import numpy as np
        import pandas as pd

        x = pdf.sort_values("seq")["value"].to_numpy()
        seqs, marks = np.sort(pdf["seq"].to_numpy()), []
        spread = lambda a: a.max() - a.min()
        iqr = lambda a: round(float(np.subtract(*np.percentile(a, (75, 25)))), DIGITS)
        use, first, spans = set(p.checkpoints), 0, [None] * len(x)

        def passes(size, win, lagged):
            t = len(win) // 3
            parts = [size(win[:t]), size(win[t : 2 * t]), size(win[2 * t :])]
            d31, d21, lag, own = abs(parts[2] - parts[0]), abs(parts[1] - parts[0]), size(lagged), size(win)
            return d31 > 0 and d31 >= d21, d31 * lag > abs(lag - own) * own

        for i in range(len(x)):
            spans[i] = (first, i + 1)
            if i - first >= p.w and i - p.alpha >= 0:
                prior, win = x[first:i], x[first : i + 1]
                lag_span = spans[i - p.alpha]
                lagged = x[lag_span[0] : lag_span[1]]
                t = len(prior) // 3
                band = p.kappa * spread(prior[2 * t :])
                out = x[i] > prior.max() + band or x[i] < prior.min() - band
                if not out:
                    first += 1
                elif len(lagged) >= 3:
                    intra, inter = passes(spread, win, lagged)
                    ok = ("intra" not in use or intra) and ("inter" not in use or inter)
                    if ok and "quartile" in use:
                        ok = all(passes(iqr, win, lagged))
                    if ok:
                        marks.append(seqs[i])
                    if p.on_change == "reset":
                        first = i if ok else first + 1
                spans[i] = (first, i + 1)
        return pd.DataFrame({"entity_id": pd.Series([pdf["entity_id"].iloc[0]] * len(marks), dtype=object), "seq": np.array(marks, dtype="int64")})

    return _spaced(sig.groupBy("entity_id").applyInPandas(walk, "entity_id string, seq long"), p.min_gap)


def vl_marks_chunked(sig: DataFrame, p: SegmentParams = LONG, chunk_rows: int = 100_000) -> DataFrame:
    """The marks of vl_marks for entities too long for a task: chunks of seq, each with the reach before it."""
    if p.on_change != "slide":
        raise ValueError("only the sliding window has a bounded reach")
    own = F.floor((F.col("seq") - 1) / chunk_rows).cast("long")
    late = F.floor((F.col("seq") + p.reach - 2) / chunk_rows).cast("long")
    # the rows before a chunk are copied into it; a chunk shorter than the reach copies into several
    dealt = sig.select("entity_id", "seq", "value", F.explode(F.sequence(own, late)).alias("chunk"))
    stats = window_stats(dealt, p, True, ("entity_id", "chunk"))
    stats = _judged(stats, p).where(F.floor((F.col("seq") - 1) / chunk_rows) == F.col("chunk"))
    ok = perceived(p) & checkpoint_intra() & checkpoint_inter() & checkpoint_intra("g") & checkpoint_inter("g")
    return _spaced(stats.where(ok).select("entity_id", "seq"), p.min_gap)


def funnel(sig: DataFrame, p: SegmentParams = LONG) -> DataFrame:
    """Work counters over all samples: judged, perceived, and survivors of each checkpoint in turn."""
    stats = _judged(window_stats(sig, p, True), p)
    tests = [perceived(p), checkpoint_intra(), checkpoint_inter(), checkpoint_intra("g"), checkpoint_inter("g")]
    names, so_far, cols = ("perceived", "cp_intra", "cp_inter", "cp_quartile_intra", "marks"), F.lit(True), []
    for name, t in zip(names, tests, strict=True):
        so_far = so_far & t
        cols.append(F.count_if(so_far).alias(name))
    return stats.agg(F.count("*").alias("judged"), *cols)


def marks_to_segments(sig: DataFrame, marks: DataFrame, method: str = "adaptive") -> DataFrame:
    """(entity_id, seg_id, start_seq, end_seq, n, method): from each mark to before the next; the first from 1."""
    ends = sig.groupBy("entity_id").agg(F.max("seq").alias("last"))
    starts = marks.select("entity_id", F.col("seq").alias("start_seq")).unionByName(ends.select("entity_id", F.lit(1).cast("long").alias("start_seq"))).distinct()
    by = Window.partitionBy("entity_id").orderBy("start_seq")
    cut = starts.select("*", (F.row_number().over(by) - 1).alias("seg_id"), F.lead("start_seq").over(by).alias("next")).join(ends, "entity_id")
    end = F.coalesce(F.col("next") - 1, F.col("last"))
    return cut.select("entity_id", "seg_id", "start_seq", end.alias("end_seq"), (end - F.col("start_seq") + 1).alias("n"), F.lit(method).alias("method"))


def fixed_segments(sig: DataFrame, length: int = 500, offset: int = 0) -> DataFrame:
    """Segments of equal length, the first shortened by the offset; no window needed."""
    seg = F.floor((F.col("seq") - 1 + offset) / length).cast("int")
    out = sig.groupBy("entity_id", seg.alias("seg_id")).agg(F.min("seq").alias("start_seq"), F.max("seq").alias("end_seq"), F.count("*").alias("n"))
    return out.withColumn("method", F.lit("fixed"))


def _between(values: Column, n: int, share: float) -> Column:
    """Interpolated quantile of n sorted values, as percentile() has it."""
    at = (n - 1) * share
    low, high = values[int(at)], values[-int(-at // 1)]
    return low if at == int(at) else F.when(low == high, low).otherwise(F.lit(-(-at // 1) - at) * low + F.lit(at - int(at)) * high)


def segmented(sig: DataFrame, p: SegmentParams = SHORT, fallback: bool = True) -> DataFrame:
    """(entity_id, seq, value, seg_id, method): samples with the segments that segment() gives, or, without fallback, marks_to_segments().

    The last p.reach values of a sample are an array, of which the quartiles are taken where the cheap tests passed; so all is window
    frames over one exchange by entity, and features by segment need no other.
    """
    if not one_pass(p):
        raise ValueError(f"a sliding window of reach {ONE_PASS} at most, and min_gap 1")
    use, (by, _) = set(p.checkpoints), _frames(p)
    stats = window_stats(sig.select("entity_id", "seq", "value"), p)
    start = (F.col("seq") >= p.reach) & perceived(p)
    if "intra" in use:
        start = start & checkpoint_intra()
    if "inter" in use:
        start = start & checkpoint_inter()
    if "quartile" in use:
        frames = {"g": (-p.w + 1, 0), **{f"g{i + 1}": t for i, t in enumerate(p.thirds)}, "g_lag": (-p.w + 1 - p.alpha, -p.alpha)}
        stats = stats.withColumn("_last", F.collect_list("value").over(by.rowsBetween(-p.reach + 1, 0)))
        cuts = F.array(*[F.sort_array(F.slice("_last", lo + p.reach, hi - lo + 1)) for lo, hi in frames.values()])
        stats = stats.select("entity_id", "seq", "value", F.when(start, cuts).alias("_s"))
        iqr = lambda i, n: F.round(_between(F.col("_s")[i], n, 0.75) - _between(F.col("_s")[i], n, 0.25), DIGITS)
        stats = stats.select("entity_id", "seq", "value", F.when(F.col("_s").isNotNull(), F.struct(*[iqr(i, hi - lo + 1).alias(n) for i, (n, (lo, hi)) in enumerate(frames.items())])).alias("_g"))
        stats = stats.select("entity_id", "seq", "value", *[F.col(f"_g.{n}").alias(n) for n in frames])
        start = F.col("g").isNotNull() & checkpoint_intra("g") & checkpoint_inter("g")
    stats = stats.select("entity_id", "seq", "value", F.coalesce(start, F.lit(False)).alias("_m"))
    starts = F.count_if("_m").over(by.rowsBetween(Window.unboundedPreceding, 0))
    if not fallback:
        return stats.select("entity_id", "seq", "value", starts.cast("int").alias("seg_id"), F.lit("adaptive").alias("method"))
    fixed = F.floor((F.col("seq") - 1) / p.fixed_length)
    stats = stats.select("entity_id", "seq", "value", starts.alias("_n"), F.max("_m").over(Window.partitionBy("entity_id")).alias("_any"))
    return stats.select("entity_id", "seq", "value", F.when(F.col("_any"), F.col("_n")).otherwise(fixed).cast("int").alias("seg_id"), F.when(F.col("_any"), "adaptive").otherwise("fixed").alias("method"))


def one_pass(p: SegmentParams) -> bool:
    """Whether segmented() can take these parameters."""
    return p.on_change == "slide" and p.min_gap == 1 and p.reach <= ONE_PASS


def segments_of(samples: DataFrame) -> DataFrame:
    """The segments of segmented() samples, as segment() lists them."""
    out = samples.groupBy("entity_id", "seg_id").agg(F.min("seq").alias("start_seq"), F.max("seq").alias("end_seq"), F.count("*").alias("n"), F.max("method").alias("method"))
    return out.select("entity_id", "seg_id", "start_seq", "end_seq", "n", "method")


def segment(sig: DataFrame, p: SegmentParams = LONG, marks: DataFrame | None = None, samples: bool = False) -> DataFrame:
    """Adaptive segments, and fixed ones for entities without a mark. samples: not the segments but segmented() samples."""
    if samples:
        return segmented(sig, p)
    marks = vl_marks(sig, p) if marks is None else marks
    marked = marks.select("entity_id").distinct()
    adaptive = marks_to_segments(sig.join(marked, "entity_id", "left_semi"), marks)
    return adaptive.unionByName(fixed_segments(sig.join(marked, "entity_id", "left_anti"), p.fixed_length))


def attach_segments(sig: DataFrame, segments: DataFrame) -> DataFrame:
    """Samples with their seg_id: the last segment start at or before each."""
    starts = segments.select("entity_id", F.col("start_seq").alias("seq"), F.col("seg_id").alias("_s"))
    by = Window.partitionBy("entity_id").orderBy("seq").rowsBetween(Window.unboundedPreceding, 0)
    return sig.join(starts, ["entity_id", "seq"], "left").withColumn("seg_id", F.last("_s", ignorenulls=True).over(by)).drop("_s")


def start_robustness(sig: DataFrame, trims: Iterable[int], p: SegmentParams = LONG, segmenter: str = "adaptive", length: int = 500) -> DataFrame:
    """Per trim: marks of the whole signal beyond the excluded area, and how many of them the trimmed signal has at the same samples.

    The area is w + alpha samples for the adaptive segmenter; for fixed lengths it is one length.
    """
    trims = sorted(set(trims))
    spark = sig.sparkSession
    cuts = F.broadcast(spark.createDataFrame([(t,) for t in trims], "trim int"))
    copies = sig.crossJoin(cuts).where(F.col("seq") > F.col("trim"))
    name = F.concat_ws("@", F.col("trim").cast("string"), "entity_id")
    trimmed = copies.select(name.alias("entity_id"), (F.col("seq") - F.col("trim")).alias("seq"), "value")
    if segmenter == "adaptive":
        base, new, area = vl_marks(sig, p), vl_marks(trimmed, p), p.reach
    else:
        starts = lambda s: fixed_segments(s, length).where("start_seq > 1").select("entity_id", F.col("start_seq").alias("seq"))
        base, new, area = starts(sig), starts(trimmed), length
    split = F.split("entity_id", "@", 2)  # a trim has no @, so ids may
    new = new.select(split[1].alias("entity_id"), split[0].cast("int").alias("trim"), "seq").withColumn("seq", F.col("seq") + F.col("trim"))
    due = base.crossJoin(cuts).where(F.col("seq") >= F.col("trim") + area)
    both = due.join(new.withColumn("hit", F.lit(1)), ["entity_id", "trim", "seq"], "left")
    return both.groupBy("trim").agg(F.count("*").alias("due"), F.count("hit").alias("found"))


def start_area(sig: DataFrame, p: SegmentParams = LONG, segmenter: str = "adaptive", length: int = 500) -> DataFrame:
    """One row over all left trims of all entities: trims tried, marks due, found and extra, and area.

    due and extra are the marks of the whole and only of the trimmed signal in the `span` samples after the trim; area is the
    number of samples after a trim beyond which the two have the same marks (span where they never agree). span is twice what decides a mark (twice the length of fixed segments).
    A trimmed signal is only needed up to span samples, so a sample is copied span times however long its entity is.
    """
    span = 2 * (p.reach if segmenter == "adaptive" else length)
    trim = F.explode(F.sequence(F.greatest(F.col("seq") - span, F.lit(1)), F.col("seq") - 1)).alias("trim")
    at = sig.where("seq > 1").select("entity_id", "seq", "value", trim)
    name = F.concat_ws("@", F.col("trim").cast("string"), "entity_id")
    trimmed = at.select(name.alias("entity_id"), (F.col("seq") - F.col("trim")).alias("seq"), "value")
    if segmenter == "adaptive":
        base, new = vl_marks(sig, p), vl_marks(trimmed, p)
    else:
        starts = lambda s: s.where((F.col("seq") > 1) & ((F.col("seq") - 1) % length == 0)).select("entity_id", "seq")
        base, new = starts(sig), starts(trimmed)
    due = base.where("seq > 1").select("entity_id", "seq", trim).select(name.alias("entity_id"), (F.col("seq") - F.col("trim")).alias("seq"), F.lit(1).alias("due"))
    both = due.join(new.withColumn("hit", F.lit(1)), ["entity_id", "seq"], "full_outer")
    apart = F.when(F.col("due").isNull() | F.col("hit").isNull(), F.col("seq"))
    counts = both.agg(F.count("due").alias("due"), F.count_if(F.col("due").isNotNull() & F.col("hit").isNotNull()).alias("found"), F.count_if(F.col("due").isNull()).alias("extra"), F.coalesce(F.max(apart), F.lit(0)).cast("long").alias("area"))
    tried = sig.groupBy("entity_id").agg(F.max("seq").alias("n")).agg(F.coalesce(F.sum(F.col("n") - 1), F.lit(0)).cast("long").alias("trims"))
    return tried.crossJoin(counts)


def vl_sweep(sig: DataFrame, grid: Iterable[SegmentParams]) -> DataFrame:
    """Number of marks for each setting: w, alpha, kappa, marks."""
    out = None
    for p in grid:
        one = vl_marks(sig, p).agg(F.count("*").alias("marks")).select(F.lit(p.w).alias("w"), F.lit(p.alpha).alias("alpha"), F.lit(p.kappa).cast("double").alias("kappa"), F.concat_ws("+", *[F.lit(c) for c in p.checkpoints], F.lit(p.on_change)).alias("variant"), "marks")
        out = one if out is None else out.unionByName(one)
    return out


def gating_mask(sig: DataFrame, lo: float, hi: float) -> DataFrame:
    """Samples with off: the amplitude lies outside the band, so the beam would be off."""
    return sig.select("entity_id", "seq", "value", (~F.col("value").between(lo, hi)).alias("off"))


def gating_duty(sig: DataFrame, lo: float, hi: float) -> DataFrame:
    """Per entity the share of samples inside the band."""
    return gating_mask(sig, lo, hi).groupBy("entity_id").agg(F.round(F.avg(F.when(F.col("off"), 0.0).otherwise(1.0)), DIGITS).alias("duty"))


def block_envelope(sig: DataFrame, w: int) -> DataFrame:
    """Sliding minimum and maximum of each full window in time independent of w: (entity_id, seq, lo, hi).

    Within blocks of w samples, running extremes forwards and backwards; a window is the
    end of one block and the start of the next.
    """
    blocks = sig.select("entity_id", "seq", "value", F.floor((F.col("seq") - 1) / w).alias("block"))
    ahead = Window.partitionBy("entity_id", "block").orderBy("seq").rowsBetween(Window.unboundedPreceding, 0)
    behind = Window.partitionBy("entity_id", "block").orderBy(F.desc("seq")).rowsBetween(Window.unboundedPreceding, 0)
    x = blocks.select("entity_id", "seq", *[f("value").over(d).alias(n + k) for n, f in (("lo", F.min), ("hi", F.max)) for k, d in (("f", ahead), ("b", behind))])
    by = Window.partitionBy("entity_id").orderBy("seq")
    x = x.select("entity_id", "seq", F.least("lof", F.lag("lob", w - 1).over(by)).alias("lo"), F.greatest("hif", F.lag("hib", w - 1).over(by)).alias("hi"))
    return x.where(F.col("seq") >= w)
