"""The baselines and ablations that the method is held against."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tidemark.operators.keep import kept
from tidemark.operators.measures import agreement
from tidemark.operators.segment import fixed_segments, segment
from tidemark.params import SHORT, ProfileParams, SegmentParams
from tidemark.plans import stages

FIXED_LENGTHS = (100, 500, 1000)


def reference_framework(sig: DataFrame, sp: SegmentParams = SHORT, q: int = 4, init_frac: float = 0.2, segments: DataFrame | None = None) -> stages.Profiled:
    """The earlier multi-set clustering: anchors from an initial sample by hash, one attribute set for both phases, plain Euclidean
    grouping of the remaining segments from random seeds. init_frac above one half is the case that is argued against: it leaves the smaller part to iterate over."""
    return stages.profiled(sig, sp, ProfileParams(q=q, feature_sets="same", lam=0.0, seeding="random"), segments, initial=init_frac)


def variants(q: int = 4) -> dict[str, tuple[ProfileParams, float | None]]:
    """Ablations by name: parameters, and the share that anchors are sought in."""
    base = ProfileParams(q=q)
    return {
        "full": (base, None),
        "initial_20": (replace(base, feature_sets="same", lam=0.0, seeding="random"), 0.2),
        "initial_60": (replace(base, feature_sets="same", lam=0.0, seeding="random"), 0.6),
        "same_features": (replace(base, feature_sets="same"), None),
        "euclidean": (replace(base, lam=0.0), None),
        "multiplicative": (replace(base, form="multiplicative"), None),
        "mass": (replace(base, form="mass"), None),
        "random_seeds": (replace(base, seeding="random"), None),
        "plus_plus_seeds": (replace(base, seeding="kmeans++"), None),
        "no_bins": (replace(base, discretize=False), None),
        "quartile_bins": (replace(base, bins="quartile4"), None),
        "temporal": (replace(base, mode="temporal"), None),
    }


def ablation(sig: DataFrame, names: list[str], sp: SegmentParams = SHORT, segments: DataFrame | None = None) -> DataFrame:
    """Per variant: anchors, classes in use, rounds, whether it converged, and agreement of its classes with the full method's."""
    table = variants()
    full = stages.profiled(sig, sp, *table["full"][:1], segments)
    label = lambda m: m.select("entity_id", F.col("class_id").cast("string").alias("label"))
    out, held = None, list(full.held)
    for name in names:
        pp, initial = table[name]
        run = full if name == "full" else stages.profiled(sig, sp, pp, segments, initial, known=full.known)
        held += run.held
        same = agreement(label(full.membership), label(run.membership))
        row = same.select(F.lit(name).alias("variant"), F.lit(len(run.anchors)).alias("anchors"), F.lit(sum(n > 0 for n in run.sizes)).alias("classes"), F.lit(run.rounds).alias("rounds"), F.lit(run.converged).alias("converged"), "rand", "v_measure")
        out = row if out is None else out.unionByName(row)
    return stages.settled(out, held)


def stability(sig: DataFrame, sp: SegmentParams = SHORT, q: int = 4) -> DataFrame:
    """Per variant: entities, and agreement of its classes with the full method's on them.

    half_0 and half_1 go through all stages (cut points, anchors, profiles) with one half of the entities, by hash, alone;
    other_cuts has quartile bins on all of them. What an entity's samples alone decide (segments, their features) is taken from the full run.
    """
    full = stages.profiled(sig, sp, ProfileParams(q=q))
    label = lambda m: m.select("entity_id", F.col("class_id").cast("string").alias("label"))
    half = F.pmod(F.xxhash64("entity_id"), F.lit(2))
    own = lambda k: stages.Known(tuple(df.where(half == k) for df in full.known.described))
    runs = {f"half_{k}": (own(k), ProfileParams(q=q)) for k in (0, 1)} | {"other_cuts": (full.known, ProfileParams(q=q, bins="quartile4"))}
    out, held = None, list(full.held)
    for name, (known, pp) in runs.items():
        run = stages.profiled(sig, sp, pp, known=known)
        held += run.held
        row = agreement(label(full.membership), label(run.membership)).select(F.lit(name).alias("variant"), "entities", F.lit(len(run.anchors)).alias("anchors"), F.lit(sum(n > 0 for n in run.sizes)).alias("classes"), "rand", "v_measure")
        out = row if out is None else out.unionByName(row)
    return stages.settled(out, held)


def fixed_baselines(sig: DataFrame, lengths: tuple[int, ...] = FIXED_LENGTHS) -> dict[int, DataFrame]:
    return {n: fixed_segments(sig, n) for n in lengths}


def profile_axes(sig3: DataFrame, sp: SegmentParams = SHORT, pp: ProfileParams = ProfileParams()) -> dict[str, stages.Profiled]:
    """The same pipeline on each axis (group_id) of a three-axis signal by itself. Segments and features of all axes are made at once, with the axis' number before the entity's name."""
    held: list[DataFrame] = []
    sig3 = kept(sig3, held)
    axes = sorted(r[0] for r in sig3.select("group_id").distinct().collect())  # a handful of axes
    number = F.array_position(F.array(*map(F.lit, axes)), F.col("group_id")).cast("string")
    named = sig3.withColumn("entity_id", F.concat_ws("@", number, "entity_id"))  # a number has no @, so names may
    segments = kept(segment(named, sp), held)
    every = segments, *(kept(df, held) for df in stages.described(named, segments, held))
    parts = F.split("entity_id", "@", 2)
    own = lambda df, k: df.where(parts[0] == str(k)).withColumn("entity_id", parts[1])
    runs = {a: stages.profiled(sig3.where(F.col("group_id") == a), sp, pp, known=stages.Known(tuple(own(df, k) for df in every))) for k, a in enumerate(axes, 1)}
    return {a: replace(run, held=(*run.held, *held)) for a, run in runs.items()}
