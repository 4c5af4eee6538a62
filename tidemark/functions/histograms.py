"""Distances between histograms whose bins must match, as plain column expressions."""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

EPS = 1e-9


def euclidean(a: Column, b: Column) -> Column:
    return F.sqrt(F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, x: s + x))


def mismatches(a: Column, b: Column, eps: float = EPS) -> Column:
    """Bins that only one of the histograms fills."""
    one = F.zip_with(a, b, lambda x, y: F.when((x > eps) != (y > eps), 1).otherwise(0))
    return F.aggregate(one, F.lit(0), lambda s, x: s + x)


def mismatched_mass(a: Column, b: Column, eps: float = EPS) -> Column:
    mass = F.zip_with(a, b, lambda x, y: F.when((x > eps) != (y > eps), F.abs(x - y)).otherwise(0.0))
    return F.aggregate(mass, F.lit(0.0), lambda s, x: s + x)


def hist_distance(a: Column, b: Column, lam: float = 1.0, form: str = "additive", eps: float = EPS) -> Column:
    """Euclidean distance with a penalty for bins that only one side fills.

    additive: plus lam x share of such bins; multiplicative: times 1 + lam x that share; mass: plus lam x the mass in such bins.
    lam = 0 is the plain Euclidean distance.
    """
    plain = euclidean(a, b)
    if lam == 0:
        return plain
    share = mismatches(a, b, eps) / F.size(a)
    if form == "additive":
        return plain + F.lit(float(lam)) * share
    if form == "multiplicative":
        return plain * (F.lit(1.0) + F.lit(float(lam)) * share)
    if form == "mass":
        return plain + F.lit(float(lam)) * mismatched_mass(a, b, eps)
    raise ValueError("form is additive, multiplicative or mass")


def distance_to(columns: Sequence[str], row: Sequence[float], lam: float = 1.0, form: str = "additive", eps: float = EPS) -> str:
    """hist_distance from a histogram in columns to a fixed one, as SQL without arrays; the sums go in the same order."""
    value = lambda v: f"{float(v)!r}D"
    bins = [(c, value(v), f"({c} > {value(eps)}) != ({str(float(v) > eps).lower()})") for c, v in zip(columns, row, strict=True)]
    plain = "sqrt(" + " + ".join(f"({c} - {v}) * ({c} - {v})" for c, v, _ in bins) + ")"
    if lam == 0:
        return f"({plain})"
    share = f"(({' + '.join(f'if({off}, 1, 0)' for *_, off in bins)}) / {len(bins)})"
    if form == "additive":
        return f"({plain} + {value(lam)} * {share})"
    if form == "multiplicative":
        return f"({plain} * (1D + {value(lam)} * {share}))"
    if form == "mass":
        return f"({plain} + {value(lam)} * ({' + '.join(f'if({off}, abs({c} - {v}), 0D)' for c, v, off in bins)}))"
    raise ValueError("form is additive, multiplicative or mass")


def distances_to(points: np.ndarray, row: Sequence[float], lam: float = 1.0, form: str = "additive", eps: float = EPS) -> np.ndarray:
    """distance_to of every row of points; the sums go in the same order."""
    diff = [points[:, j] - float(v) for j, v in enumerate(row)]
    plain = np.sqrt(sum(d * d for d in diff))
    if lam == 0:
        return plain
    off = [(points[:, j] > eps) != (float(v) > eps) for j, v in enumerate(row)]
    share = sum(o.astype(int) for o in off) / len(off)
    if form == "additive":
        return plain + float(lam) * share
    if form == "multiplicative":
        return plain * (1.0 + float(lam) * share)
    if form == "mass":
        return plain + float(lam) * sum(np.where(o, np.abs(d), 0.0) for o, d in zip(off, diff, strict=True))
    raise ValueError("form is additive, multiplicative or mass")


def register(spark: SparkSession) -> None:
    """hist_distance(a, b, lam) as a SQL function, without Python at run time."""
    spark.sql(
        f"""CREATE OR REPLACE TEMPORARY FUNCTION hist_distance(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>, lam DOUBLE) RETURNS DOUBLE RETURN
        sqrt(aggregate(zip_with(a, b, (x, y) -> (x - y) * (x - y)), 0D, (s, x) -> s + x))
        + lam * aggregate(zip_with(a, b, (x, y) -> if((x > {EPS}D) != (y > {EPS}D), 1, 0)), 0, (s, x) -> s + x) / size(a)"""
    )
