"""Complete linkage of many points by lists of near ones: the merges of the table, from few distances."""

import numpy as np
import pytest

from tidemark.operators import cluster


def _points(kind):
    rng = np.random.default_rng(4)
    if kind == "ties":
        return np.unique(rng.integers(0, 5, (500, 5)).astype(float), axis=0)
    made = rng.normal(size=(700, 8)) if kind == "even" else np.exp(4 * rng.normal(size=(700, 3)))
    return np.unique(np.round(made, 3), axis=0)


@pytest.mark.parametrize("metric", ["euclidean", "manhattan"])
@pytest.mark.parametrize("kind", ["ties", "even", "tailed"])
@pytest.mark.parametrize("sizes", [(32, 16, 1.5), (4, 2, 1.1)])
def test_lists_give_the_table_s_merges(monkeypatch, metric, kind, sizes):
    points = _points(kind)
    weights = np.ones(len(points))
    held = cluster.dendrogram(points, weights, "complete", metric)
    monkeypatch.setattr(cluster, "LISTED", 10)
    for name, v in zip(("NEAREST", "_LEAVES", "WIDER"), sizes, strict=True):
        monkeypatch.setattr(cluster, name, v)
    assert cluster.dendrogram(points, weights, "complete", metric, limit=10) == held


def test_the_farthest_points_of_large_clusters(monkeypatch):
    rng = np.random.default_rng(7)
    points = np.concatenate([rng.normal(size=(300, 4)), rng.normal(size=(200, 4)) + 1])
    near = cluster._Near(points, "euclidean")
    for a, b in ((0, 300), (300, 500)):
        for c in range(a + 1, b):
            near.merge(a, c)
    want = float(cluster._between(points[:300].T, points[300:].T, "euclidean").max())
    assert near.distance(0, 300, np.inf) == want
    near.known.clear()
    assert want / 2 < near.distance(0, 300, want / 2) <= want


def test_many_points_take_few_distances(monkeypatch):
    points = np.unique(np.round(np.random.default_rng(9).normal(size=(cluster.MAX_CODES + 1500, 2)), 3), axis=0)
    assert len(points) > cluster.MAX_CODES
    made = []
    for name, n in (("_distances", lambda columns, own, *_: len(own) * columns.shape[1]), ("_between", lambda a, b, *_: a.shape[1] * b.shape[1])):
        if hasattr(cluster, name):
            monkeypatch.setattr(cluster, name, lambda *a, f=getattr(cluster, name), n=n: made.append(n(*a)) or f(*a))
    assert len(cluster.dendrogram(points, np.ones(len(points)))) == len(points) - 1
    assert sum(made) < len(points) ** 2 / 2
