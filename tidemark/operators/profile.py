"""Fingerprints of entities over anchors, and class profiles of fingerprints."""

from __future__ import annotations

import random
from collections.abc import Sequence

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tidemark.functions.histograms import distance_to, distances_to
from tidemark.operators.features import KEY, manhattan_distance, squared_distance
from tidemark.operators.keep import kept
from tidemark.params import ProfileParams

DIGITS = 6
#: Numbers of a table of fingerprints (16 MB) up to which rounds and draws run on the driver; beyond, each is a Spark job with the same result.
LOCAL = 1 << 21


def assign_anchors(coded: DataFrame, anchors: Sequence[Sequence[float]], columns: Sequence[str], metric: str = "euclidean") -> DataFrame:
    """(entity_id, seg_id, anchor): the nearest anchor, ties to the lower number. Anchors are literals, so nothing is joined."""
    dist = squared_distance if metric == "euclidean" else manhattan_distance
    x = F.array(*[F.col(c).cast("double") for c in columns])
    near = F.array_min(F.array(*[F.struct(dist(x, F.array(*[F.lit(float(v)) for v in a])).alias("d"), F.lit(i + 1).alias("a")) for i, a in enumerate(anchors)]))
    return coded.select(*KEY, near["a"].alias("anchor"))


def fingerprint_trajectory(assigned: DataFrame, q: int) -> DataFrame:
    """(entity_id, seg_id, f1..fq, n): shares of the anchors after each segment, in time order.

    Adding one hit at a time to shares that began as the first segment's gives hits / n, so a running mean says it all.
    """
    by = Window.partitionBy("entity_id").orderBy("seg_id").rowsBetween(Window.unboundedPreceding, 0)
    return assigned.select(*KEY, *[F.round(F.avg((F.col("anchor") == j).cast("double")).over(by), DIGITS).alias(f"f{j}") for j in range(1, q + 1)], F.count("*").over(by).alias("n"))


def fingerprints(assigned: DataFrame, q: int, min_segments: int = 1) -> DataFrame:
    """(entity_id, f1..fq, n): final shares, without regard to order."""
    out = assigned.groupBy("entity_id").agg(*[F.avg((F.col("anchor") == j).cast("double")).alias(f"f{j}") for j in range(1, q + 1)], F.count("*").alias("n"))
    return out.where(F.col("n") >= min_segments)


def seed_rows(q: int, seeding: str = "binary", normalize: bool = False, seed: int = 7, fps: DataFrame | None = None) -> list[list[float]]:
    """2^q - 1 starting profiles: every 0/1 pattern but the empty one (the first anchor is the highest bit), random points
    of the simplex, or fingerprints drawn as k-means++ does from all of them."""
    n = 2**q - 1
    if seeding == "binary":
        rows = [[float(k >> (q - j) & 1) for j in range(1, q + 1)] for k in range(1, n + 1)]
    elif seeding == "random":
        rng, rows = random.Random(seed), []
        for _ in range(n):
            x = [rng.expovariate(1.0) for _ in range(q)]
            rows.append([v / sum(x) for v in x])
    elif seeding == "kmeans++":
        rows = _drawn(fps, n, q, seed)
    else:
        raise ValueError("seeding is binary, random or kmeans++")
    return [[v / sum(r) for v in r] for r in rows] if normalize else rows


def _drawn(fps: DataFrame, n: int, q: int, seed: int) -> list[list[float]]:
    """Up to n fingerprints, each drawn from all with chances in proportion to the squared distance from the nearest before.

    Every fingerprint has an exponential waiting time of its chance as rate, from a hash; the shortest wins. One row a draw comes to the driver,
    or, of a small table, all fingerprints with their n waits at once."""
    rows: list[list[float]] = []
    uniform = lambda k: (F.pmod(F.xxhash64("entity_id", F.lit(seed), F.lit(k)), F.lit(1 << 52)) + F.lit(0.5)) / F.lit(float(1 << 52))
    names, waits = [f"f{j}" for j in range(1, q + 1)], [f"_t{k}" for k in range(n)]
    if (table := _small(fps.select("entity_id", *names, *[(-F.log(uniform(k))).alias(t) for k, t in enumerate(waits)]))) is not None:
        table = table.sort_by("entity_id")
        points, w = np.column_stack([table[c].to_numpy() for c in names]), np.ones(table.num_rows)
        for k, t in enumerate(waits):
            if not (w > 0).any():
                break
            won = points[np.divide(table[t].to_numpy(), w, out=np.full(len(w), np.inf), where=w > 0).argmin()]
            rows.append(won.tolist())
            far = sum((points[:, j] - won[j]) ** 2 for j in range(q))
            w = np.minimum(w, far) if k else far
        return rows
    while len(rows) < n:
        u = uniform(len(rows))
        far = F.array_min(F.array(*[squared_distance(_fp(q), F.array(*[F.lit(float(v)) for v in r])) for r in rows])) if rows else F.lit(1.0)
        timed = fps.select("entity_id", _fp(q).alias("f"), far.alias("w"), u.alias("u")).where("w > 0")
        won = timed.agg(F.min(F.struct((-F.log("u") / F.col("w")).alias("t"), "entity_id", "f")).alias("m")).first()["m"]
        if won is None:
            break
        rows.append([float(v) for v in won["f"]])
    return rows


def seed_profiles(spark: SparkSession, q: int) -> DataFrame:
    """(class_id, p1..pq): the binary seeds, by shifts of the class number."""
    bit = lambda j: F.shiftright("class_id", q - j).bitwiseAND(F.lit(1)).cast("double")
    return spark.range(1, 2**q).select(F.col("id").cast("int").alias("class_id")).select("class_id", *[bit(j).alias(f"p{j}") for j in range(1, q + 1)])


def _fp(q: int) -> Column:
    return F.array(*[F.col(f"f{j}") for j in range(1, q + 1)])


def assign_class(fps: DataFrame, profiles: Sequence[Sequence[float]], q: int, lam: float = 1.0, form: str = "additive", patterns: Sequence[Sequence[float]] | None = None) -> DataFrame:
    """fps with class_id and dist: the nearest profile, ties to the lower number.

    patterns: seed patterns to count mismatched bins against, in place of the profiles themselves.
    """
    names = [f"f{j}" for j in range(1, q + 1)]

    def dist(k: int, r: Sequence[float]) -> str:
        if patterns is None:
            return distance_to(names, r, lam, form)
        return f"{distance_to(names, r, 0.0)} + {distance_to(names, patterns[k], lam, form)} - {distance_to(names, patterns[k], 0.0)}"

    # one parsed expression of plain arithmetic, as it is made anew each round
    near = F.expr("array_min(array(" + ", ".join(f"named_struct('d', round({dist(k, r)}, 9), 'c', {k + 1})" for k, r in enumerate(profiles)) + "))")
    return fps.withColumn("_near", near).select(*fps.columns, F.col("_near.c").alias("class_id"), F.col("_near.d").alias("dist"))


def _small(df: DataFrame):
    """df as an Arrow table if it has at most LOCAL numbers and no null, else None."""
    if df.limit((most := LOCAL // len(df.columns)) + 1).count() > most:
        return None
    table = df.toArrow()
    return None if any(c.null_count for c in table.columns) else table


class _Assigned:
    """assign_class() over different fingerprints and how often each occurs."""

    def __init__(self, points: np.ndarray, n: np.ndarray, profiles: Sequence[Sequence[float]], lam: float, form: str, patterns: Sequence[Sequence[float]] | None):
        least, self.points, self.n, self.of = np.full(len(points), np.inf), points, n, np.zeros(len(points), dtype=int)
        for k, r in enumerate(profiles):
            if patterns is None:
                d = distances_to(points, r, lam, form)
            else:
                d = distances_to(points, r, 0.0) + distances_to(points, patterns[k], lam, form) - distances_to(points, patterns[k], 0.0)
            d = np.round(d, 9)
            nearer = d < least
            least[nearer], self.of[nearer] = d[nearer], k

    def means(self, old: Sequence[Sequence[float]]) -> tuple[list[list[float]], list[int]]:
        sizes = np.bincount(self.of, weights=self.n, minlength=len(old))
        sums = np.column_stack([np.bincount(self.of, weights=self.n * x, minlength=len(old)) for x in self.points.T])
        return [(sums[k] / sizes[k]).tolist() if sizes[k] else list(o) for k, o in enumerate(old)], [int(v) for v in sizes]


def _means(members: DataFrame | _Assigned, old: Sequence[Sequence[float]], q: int) -> tuple[list[list[float]], list[int]]:
    """Mean fingerprint and size of each class; an empty class keeps its profile. At most 2^q - 1 rows come to the driver."""
    if isinstance(members, _Assigned):
        return members.means(old)
    rows = {r["class_id"]: r for r in members.groupBy("class_id").agg(*[F.avg(f"f{j}").alias(f"p{j}") for j in range(1, q + 1)], F.count("*").alias("n")).collect()}
    return [[rows[k + 1][f"p{j}"] for j in range(1, q + 1)] if k + 1 in rows else list(o) for k, o in enumerate(old)], [rows[k + 1]["n"] if k + 1 in rows else 0 for k in range(len(old))]


def _same(a: Sequence[Sequence[float]], b: Sequence[Sequence[float]]) -> bool:
    return all(abs(x - y) < 1e-12 for r, s in zip(a, b, strict=True) for x, y in zip(r, s, strict=True))


def class_profiles(fps: DataFrame, p: ProfileParams = ProfileParams(), trajectory: DataFrame | None = None, steps: int | None = None, mismatch: str = "profile", start: Sequence[Sequence[float]] | None = None):
    """(profiles, sizes, membership, rounds, converged).

    batch: assign every final fingerprint, average, repeat until the profiles stay (converged) or earlier ones recur (steps or
    max_iter: at most so many rounds).
    temporal: after each step of segments, regroup every entity's fingerprint so far (trajectory), carrying profiles over, to the
    longest entity; converged says whether one more regrouping would leave the profiles. steps: the first so many only.
    start: profiles to go on from, in place of seeds.
    The rounds of batch run on the driver while the fingerprints are a small table (LOCAL), as its different rows with their counts.
    """
    q = p.q
    held: list[DataFrame] = []
    fps = kept(fps, held)  # before the seeds, as k-means++ reads it once a draw
    try:
        profiles = seed_rows(q, p.seeding, p.normalize_seeds, fps=fps) if start is None else [list(r) for r in start]
        patterns = [list(r) for r in profiles] if mismatch == "seed" else None
        assign = lambda df: assign_class(df, profiles, q, p.lam, p.form, patterns)
        if p.mode == "temporal":
            last, sizes, now = trajectory.agg(F.max("n")).first()[0] or 0, [0] * len(profiles), None
            done = min(last, steps or last)
            for t in range(1, done + 1):
                now = trajectory.where(F.col("n") <= t).groupBy("entity_id").agg(F.max_by(F.struct(*[f"f{j}" for j in range(1, q + 1)]), "n").alias("f")).select("entity_id", "f.*")
                profiles, sizes = _means(assign(now), profiles, q)
            return profiles, sizes, assign(fps), done, done == last and (now is None or _same(_means(assign(now), profiles, q)[0], profiles))
        converged, sizes, done, most, seen = False, [0] * len(profiles), 0, steps or p.max_iter, set()
        if (table := _small(fps.select(*[f"f{j}" for j in range(1, q + 1)]))) is not None:
            points, n = np.unique(np.column_stack([c.to_numpy() for c in table.columns]), axis=0, return_counts=True)
        while most is None or done < most:
            done += 1
            new, sizes = _means(assign(fps) if table is None else _Assigned(points, n, profiles, p.lam, p.form, patterns), profiles, q)
            converged = _same(new, profiles)
            profiles = new
            state = tuple(round(v, 9) for r in profiles for v in r)
            if converged or most is None and state in seen:
                break
            seen.add(state)
        return profiles, sizes, assign(fps), done, converged
    finally:
        for df in held:
            df.unpersist()


def profiles_frame(spark: SparkSession, profiles: Sequence[Sequence[float]], sizes: Sequence[int]) -> DataFrame:
    q = len(profiles[0])
    schema = "class_id int, " + ", ".join(f"p{j} double" for j in range(1, q + 1)) + ", members long"
    return spark.createDataFrame([(k + 1, *map(float, r), int(n)) for k, (r, n) in enumerate(zip(profiles, sizes, strict=True))], schema)


def order_anchors(stats: Sequence[dict], override: Sequence[int] | None = None) -> list[int]:
    """Old numbers of the anchors in the order that the templates assume: high amplitude, irregular cycles, sudden moves of the
    mean with a wide range, gradual moves. stats: per anchor trend, ct_max and amplitude. override: the order itself."""
    if override is not None:
        return list(override)
    left = sorted(stats, key=lambda s: (-round(abs(s["trend"]), 6), -s["ct_max"], s["anchor"]))
    sudden, gradual = (left[0], left[1]) if left[0]["ct_max"] >= left[1]["ct_max"] else (left[1], left[0])
    calm = sorted(left[2:], key=lambda s: (-s["amplitude"], s["anchor"]))
    return [s["anchor"] for s in (*calm, sudden, gradual)]
