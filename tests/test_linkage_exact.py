"""Linkage takes every different code, with and without a table of distances."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from tidemark.operators import cluster


@pytest.mark.parametrize("metric", ["euclidean", "manhattan"])
@pytest.mark.parametrize("linkage", ["complete", "single", "average"])
def test_rows_give_the_table_s_merges(linkage, metric, monkeypatch):
    rng = np.random.default_rng(8)
    points, weights = rng.random((90, 3)), rng.integers(1, 9, 90).astype(float)
    held = cluster.dendrogram(points, weights, linkage, metric)
    again = cluster.dendrogram(points, weights, linkage, metric, limit=5)
    assert [m[1:] for m in again] == [m[1:] for m in held]
    assert np.allclose([m[0] for m in again], [m[0] for m in held])
    whole = cluster._Rows(points, weights, linkage, metric)
    parts = cluster._Rows(points, weights, linkage, metric)
    parts.block = 2
    for near in (whole, parts):
        for b in range(1, 9):
            near.merge(0, b)
    assert np.allclose(whole.row(0)[9:], parts.row(0)[9:])


def test_no_code_is_snapped_beyond_the_limit(spark):
    code = lambda k: F.pmod(F.xxhash64("id", F.lit(k)), F.lit(6)).cast("int")
    coded = spark.range(400).select(F.lit("e").alias("entity_id"), F.col("id").alias("seg_id"), *[code(k).alias(f"c{k}") for k in (1, 2, 3, 4)])
    columns = ["c1", "c2", "c3", "c4"]
    assert cluster.distinct_codes(coded, columns).count() > 40
    assert np.allclose(cluster.complete_linkage(coded, columns, 6, limit=40), cluster.complete_linkage(coded, columns, 6))


@pytest.mark.parametrize("metric", ["euclidean", "manhattan"])
def test_distances_go_through_coordinates_one_by_one(metric):
    rng = np.random.default_rng(2)
    points, own = rng.normal(size=(50, 8)), np.array([3, 0, 49])
    diff = points[own][:, None, :] - points[None, :, :]
    want = np.sqrt((diff**2).sum(axis=2)) if metric == "euclidean" else np.abs(diff).sum(axis=2)
    assert np.allclose(cluster._distances(np.ascontiguousarray(points.T), own, metric), want, rtol=1e-13, atol=0)
    if metric == "euclidean":
        assert np.allclose(cluster._distances(np.ascontiguousarray(points.T), own, metric, root=False), want**2, rtol=1e-13, atol=0)
