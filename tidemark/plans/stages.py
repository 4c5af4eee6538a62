"""The stages put together: from a signal to codes, anchors, fingerprints, classes and scores."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tidemark.operators import cluster, discretize, features, profile, score
from tidemark.operators.keep import kept
from tidemark.operators.segment import attach_segments, one_pass, segment, segments_of
from tidemark.params import SHORT, ProfileParams, SegmentParams

SHAPE_CODES = tuple(f"c{i}" for i in range(1, 9))
MOMENT_CODES = tuple(f"c{i}" for i in range(1, 6))


@dataclass
class Known:
    """What runs over one signal and one segmentation share: segments and features, codes by bins, anchors and fingerprints by what they depend on."""

    described: tuple[DataFrame, DataFrame, DataFrame] | None = None
    codes: dict = field(default_factory=dict)
    anchors: dict = field(default_factory=dict)


@dataclass
class Profiled:
    """What a run gives; frames are lazy, the small tables plain lists."""

    segments: DataFrame
    shapes: DataFrame
    moments: DataFrame
    shape_codes: DataFrame
    moment_codes: DataFrame
    centres: list
    anchor_segments: DataFrame
    anchors: list
    assigned: DataFrame
    fingerprints: DataFrame
    profiles: list
    sizes: list
    membership: DataFrame
    rounds: int
    converged: bool
    scores: DataFrame | None
    held: tuple[DataFrame, ...] = ()
    known: Known = field(default_factory=Known)

    def release(self) -> None:
        """Give back what the run holds in memory and on disk; its frames can still be read, at the cost of computing them again."""
        for df in self.held:
            df.unpersist()


def settled(small: DataFrame, held: Iterable[DataFrame]) -> DataFrame:
    """A result of a few rows by value; what it was computed from is given back."""
    try:
        return small.sparkSession.createDataFrame(small.collect(), small.schema)
    finally:
        for df in held:
            df.unpersist()


def described(sig: DataFrame, segments: DataFrame, held: list[DataFrame] | None = None) -> tuple[DataFrame, DataFrame]:
    """Shape and moment features of segments. held: keep the samples with their segments, and add what is persisted to this list."""
    seg = attach_segments(sig.select("entity_id", "seq", "value"), segments)
    if held is not None:
        seg = kept(seg, held)
    return features.shape_features(seg), features.moment_features(seg)


def coded(df: DataFrame, columns: tuple[str, ...], bins: str = "tukey6") -> DataFrame:
    return discretize.discretize(df, discretize.fit_cutoffs(df, columns), columns, bins)


def uncoded(df: DataFrame, columns: tuple[str, ...]) -> DataFrame:
    """Features under the names of codes: scaled to unit interquartile range, not discretised."""
    cuts = {r["feature"]: r for r in discretize.fit_cutoffs(df, columns).collect()}  # a row per feature
    scale = {c: (r["q3"] - r["q1"]) or 1.0 for c, r in cuts.items()}
    return df.select("entity_id", "seg_id", *[F.round((F.col(c) - cuts[c]["q2"]) / scale[c], 3).alias(f"c{i + 1}") for i, c in enumerate(columns)])


def profiled(sig: DataFrame, sp: SegmentParams = SHORT, pp: ProfileParams = ProfileParams(), segments: DataFrame | None = None, initial: float | None = None, override: list[int] | None = None, known: Known | None = None) -> Profiled:
    """All three stages over a signal.

    initial: share of the segments, by hash, that anchors are sought in; the others are iterated over (None: all of them for both).
    known: what earlier runs over the same signal, segments and sp found; steps with the same parameters are taken from it.
    Segments and features are kept, as every step reads them; release() gives back what is persisted.
    """
    known, held = Known() if known is None else known, []
    if known.described is None and segments is None and one_pass(sp):
        # samples are many and read three times, in columns in memory; as written rows they would be several times the table
        samples = segment(sig, sp, None, True).persist()
        known.described = tuple(kept(df, held) for df in (segments_of(samples), features.shape_features(samples), features.moment_features(samples)))
        if held:  # persisted, so not made yet
            held.append(samples)
        else:
            samples.unpersist()
    if known.described is None:
        sig = kept(sig, held)
        segments = kept(segment(sig, sp) if segments is None else segments, held)
        known.described = (segments, *(kept(df, held) for df in described(sig, segments, held)))
    segments, shapes, moments = known.described
    bins = pp.bins if pp.discretize else None
    if bins not in known.codes:
        code = coded if pp.discretize else (lambda df, columns, _=None: uncoded(df, columns))
        known.codes[bins] = (kept(code(shapes, features.SHAPE, pp.bins), held), kept(code(moments, features.MOMENTS, pp.bins), held))
    sc, mc = known.codes[bins]
    about = (bins, pp.feature_sets, initial, pp.q, pp.ties, tuple(override or ()))
    if about not in known.anchors:
        first, first_columns = (sc, SHAPE_CODES) if pp.feature_sets == "two" else (mc, MOMENT_CODES)
        drawn = F.pmod(F.xxhash64("entity_id", "seg_id"), F.lit(100)) < round((initial or 0.0) * 100)
        sample = first if initial is None else first.where(drawn)
        centres = cluster.complete_linkage(sample, first_columns, pp.q)
        traced = cluster.back_trace(sample, first_columns, centres, pp.ties)
        one = traced.groupBy("anchor").agg(F.min(F.struct("entity_id", "seg_id")).alias("s")).select("anchor", "s.*")
        stats = one.join(mc, ["entity_id", "seg_id"]).join(shapes.select("entity_id", "seg_id", "trend", "ct_max"), ["entity_id", "seg_id"]).join(moments.select("entity_id", "seg_id", F.col("m1").alias("level"), "m2"), ["entity_id", "seg_id"])
        rows = [r.asDict() | {"amplitude": r["m2"]} for r in stats.orderBy("anchor").collect()]  # q rows
        if pp.q == 4 and len(rows) == 4:
            by = {r["anchor"]: r for r in rows}
            rows = [by[a] for a in profile.order_anchors(rows, override)]
        anchors = [[float(r[c]) for c in MOMENT_CODES] for r in rows]
        assigned = profile.assign_anchors(mc if initial is None else mc.where(~drawn), anchors, MOMENT_CODES)
        known.anchors[about] = centres, traced, anchors, assigned, kept(profile.fingerprints(assigned, len(anchors)), held)
    centres, traced, anchors, assigned, fps = known.anchors[about]
    pp = replace(pp, q=len(anchors))
    trajectory = profile.fingerprint_trajectory(assigned, pp.q) if pp.mode == "temporal" else None
    profiles, sizes, members, rounds, converged = profile.class_profiles(fps, pp, trajectory)
    frame = profile.profiles_frame(sig.sparkSession, profiles, sizes)
    scores = score.template_scores(frame) if pp.q == 4 else None
    return Profiled(segments, shapes, moments, sc, mc, centres, traced, anchors, assigned, fps, profiles, sizes, members, rounds, converged, scores, tuple(held), known)
