"""Clustering of coded segments: complete linkage over the different codes, and its variants.

Codes are few next to segments (at most 6^8), so segments are counted per code and only codes come to the driver, all of them.
Up to MAX_CODES their distances are held as a table. Beyond that complete linkage looks up each cluster's nearest one in lists of near
points (_Near), and the others compute the distances of one cluster at a time from the points, in time at least quadratic; the result is the same.
"""

from __future__ import annotations

import random
from collections.abc import Iterable, Sequence

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tidemark.operators.features import KEY, manhattan_distance, squared_distance

#: Half a gigabyte of distances as doubles, an eighth as whole numbers.
MAX_CODES = 8_000
#: Bytes of rows kept beyond that.
KEPT = 1 << 27
#: Points beyond which complete linkage goes by lists, and most points in a list.
LISTED, NEAREST = MAX_CODES, 32
_BLOCK = 64
#: Blocks of points that a list is made from at most.
_LEAVES = 16
#: A searched cluster's list reaches so many times as far as was needed.
WIDER = 1.5
_FAR = np.iinfo(np.uint16).max


def distinct_codes(coded: DataFrame, columns: Sequence[str]) -> DataFrame:
    return coded.groupBy(*columns).agg(F.count("*").alias("n"))


def _gathered(coded: DataFrame, columns: Sequence[str]) -> tuple[np.ndarray, np.ndarray]:
    """All codes and multiplicities in sorted order."""
    table = distinct_codes(coded, columns).select(*columns, "n").toArrow()  # a row as Python's objects takes ten times as much
    *codes, n = [c.to_numpy().astype(float) for c in table.columns]
    order = np.lexsort(codes[::-1])
    return np.column_stack(codes)[order], n[order]


def _distances(columns: np.ndarray, own: np.ndarray, metric: str, root: bool = True) -> np.ndarray:
    """Distances from own points to all; columns holds a row per coordinate, which are gone through one by one. root: not squares, for Euclidean ones."""
    total, diff = np.zeros((2, len(own), columns.shape[1]))
    for c in columns:
        np.subtract(c, c[own][:, None], out=diff)
        total += np.square(diff, out=diff) if metric == "euclidean" else np.abs(diff, out=diff)
    return np.sqrt(total, out=total) if root and metric == "euclidean" else total


class _Table:
    """Distances between clusters, held for all pairs: as small whole numbers (squares, for Euclidean ones) between whole-numbered codes, else as doubles."""

    def __init__(self, points: np.ndarray, weights: np.ndarray, linkage: str, metric: str):
        span = np.ptp(points, axis=0) if len(points) else np.zeros(points.shape[1])
        whole = linkage != "average" and bool((points == np.rint(points)).all()) and (span**2).sum() < _FAR
        self.size, self.linkage, self.far = weights.astype(float), linkage, _FAR if whole else np.inf
        self.value = np.append(np.sqrt(np.arange(_FAR)) if metric == "euclidean" else np.arange(_FAR, dtype=float), np.inf) if whole else None
        self.d = np.empty((len(points), len(points)), dtype=np.uint16 if whole else float)
        columns = np.ascontiguousarray(points.T)
        for i in range(0, len(points), _BLOCK):
            self.d[i : i + _BLOCK] = _distances(columns, np.arange(i, min(i + _BLOCK, len(points))), metric, not whole)
        np.fill_diagonal(self.d, self.far)

    def row(self, a: int) -> np.ndarray:
        return self.d[a] if self.value is None else self.value[self.d[a]]

    def merge(self, keep: int, gone: int) -> None:
        d, size = self.d, self.size
        if self.linkage == "complete":
            new = np.maximum(d[keep], d[gone])
        elif self.linkage == "single":
            new = np.minimum(d[keep], d[gone])
        else:
            new = (size[keep] * d[keep] + size[gone] * d[gone]) / (size[keep] + size[gone])
        size[keep] += size[gone]
        d[keep], d[:, keep] = new, new
        d[keep, keep] = self.far
        d[gone], d[:, gone] = self.far, self.far


class _Rows:
    """Distances from one cluster to all others, computed from the points when asked for.

    For complete and single linkage, rows are kept within KEPT bytes, those of the largest clusters longest; a merged cluster's row
    comes from its parts' rows, so no large cluster is gone through again."""

    def __init__(self, points: np.ndarray, weights: np.ndarray, linkage: str, metric: str):
        self.columns, self.weights, self.linkage, self.metric = np.ascontiguousarray(points.T), weights.astype(float), linkage, metric
        self.of, self.members, self.size = np.arange(len(points)), [np.array([i]) for i in range(len(points))], weights.astype(float)
        self.block = max(1, (1 << 19) // max(1, len(points)))
        self.most = 0 if linkage == "average" else max(4, KEPT // (8 * max(1, len(points))))
        self.kept, self.at, self.free = np.empty((min(self.most, len(points)), len(points))), {}, list(range(min(self.most, len(points))))

    def row(self, a: int) -> np.ndarray:
        if a in self.at:
            return self.kept[self.at[a]]
        out = self._computed(a)
        if self.most:
            self._keep(a, out)
        return out

    def _keep(self, a: int, row: np.ndarray) -> None:
        if not self.free:
            # half of them, the smallest clusters', go at once
            for c in sorted(self.at, key=lambda c: len(self.members[c]))[: max(1, len(self.at) // 2)]:
                self.free.append(self.at.pop(c))
        self.at[a] = self.free.pop()
        self.kept[self.at[a]] = row

    def _computed(self, a: int) -> np.ndarray:
        n, total = len(self.of), None
        for i in range(0, len(self.members[a]), self.block):
            own = self.members[a][i : i + self.block]
            d = _distances(self.columns, own, self.metric)
            if self.linkage == "complete":
                total = d.max(axis=0) if total is None else np.maximum(total, d.max(axis=0))
            elif self.linkage == "single":
                total = d.min(axis=0) if total is None else np.minimum(total, d.min(axis=0))
            else:
                total = self.weights[own] @ d + (0 if total is None else total)
        if self.linkage == "complete":
            out = np.zeros(n)
            np.maximum.at(out, self.of, total)
        elif self.linkage == "single":
            out = np.full(n, np.inf)
            np.minimum.at(out, self.of, total)
        else:
            out = np.bincount(self.of, weights=self.weights * total, minlength=n) / (self.size[a] * self.size)
        out[a] = np.inf
        return out

    def merge(self, keep: int, gone: int) -> None:
        if self.most:
            worse = np.maximum if self.linkage == "complete" else np.minimum
            new = worse(self.row(keep), self.row(gone)) if keep in self.at and gone in self.at else None
            for c in (keep, gone):
                if c in self.at:
                    self.free.append(self.at.pop(c))
            self.kept[:, keep] = worse(self.kept[:, keep], self.kept[:, gone])  # rows not in use are written over before they are read
            if new is not None:
                new[keep] = np.inf
                self._keep(keep, new)
        self.of[self.members[gone]] = keep
        self.members[keep] = np.concatenate((self.members[keep], self.members[gone]))
        self.members[gone] = self.members[gone][:0]
        self.size[keep] += self.size[gone]


def _add(total: np.ndarray, diff: np.ndarray, metric: str) -> None:
    """Adds a coordinate's part; with rounding, a smaller difference never gives a larger sum, so bounds are held to without slack."""
    total += np.square(diff, out=diff) if metric == "euclidean" else np.abs(diff, out=diff)


def _between(a: np.ndarray, b: np.ndarray, metric: str) -> np.ndarray:
    """Distances from all points of a to all of b, each with a row per coordinate; summed as in _distances."""
    if a.shape[1] * b.shape[1] <= 1 << 12:  # fewer calls
        parts = a[:, :, None] - b[:, None, :]
        parts = np.square(parts, out=parts) if metric == "euclidean" else np.abs(parts, out=parts)
        total = parts[0]
        for part in parts[1:]:
            total += part
    else:
        total = np.zeros((a.shape[1], b.shape[1]))
        for x, y in zip(a, b, strict=True):
            _add(total, np.subtract.outer(x, y), metric)
    return np.sqrt(total, out=total) if metric == "euclidean" else total


def _corner(x: np.ndarray, lo: np.ndarray, hi: np.ndarray, metric: str) -> np.ndarray:
    """Distances from points to the farthest corner of a box."""
    total = np.zeros(x.shape[1])
    for c, low, high in zip(x, lo, hi, strict=True):
        _add(total, np.maximum(np.abs(c - low), np.abs(high - c)), metric)
    return np.sqrt(total, out=total) if metric == "euclidean" else total


def _corners(lo: np.ndarray, hi: np.ndarray, low: np.ndarray, high: np.ndarray, metric: str) -> np.ndarray:
    """Largest distances that points of a box can have from points of boxes."""
    total = np.zeros(low.shape[1])
    for wide in np.maximum(hi[:, None] - low, high - lo[:, None]):
        _add(total, wide, metric)
    return np.sqrt(total, out=total) if metric == "euclidean" else total


def _gap(x: np.ndarray, lo: np.ndarray, hi: np.ndarray, metric: str) -> np.ndarray:
    """Distances from points to boxes."""
    total = np.zeros((x.shape[1], lo.shape[1]))
    for c, low, high in zip(x, lo, hi, strict=True):
        _add(total, np.maximum(np.maximum(np.subtract.outer(c, high), -np.subtract.outer(c, low)), 0.0), metric)
    return np.sqrt(total, out=total) if metric == "euclidean" else total


def _leaves(x: np.ndarray, most: int) -> list[np.ndarray]:
    """Points in blocks of at most so many, by halving along the widest coordinate."""
    out, todo = [], [np.arange(x.shape[1])]
    while todo:
        own = todo.pop()
        if len(own) <= most:
            out.append(own)
            continue
        c = x[np.ptp(x[:, own], axis=1).argmax(), own]
        by = np.argpartition(c, len(own) // 2)
        todo += [own[by[: len(own) // 2]], own[by[len(own) // 2 :]]]
    return out


def _boxes(x: np.ndarray, blocks: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    return tuple(np.array([f(x[:, own], axis=1) for own in blocks]).T for f in (np.min, np.max))


def _lists(x: np.ndarray, k: int, metric: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Per point its k nearest others of the blocks next to it, their distances in rising order, and a reach: all points nearer than that are in the list."""
    n = x.shape[1]
    blocks = _leaves(x, _BLOCK)
    lo, hi = _boxes(x, blocks)
    near, dist, reach = np.full((n, k), -1, dtype=np.int32), np.full((n, k), np.inf), np.empty(n)
    for i, own in enumerate(blocks):
        apart = np.zeros((1, len(blocks)))
        for c in range(len(x)):
            _add(apart, np.maximum(np.maximum(lo[c, i] - hi[c], lo[c] - hi[c, i]), 0.0)[None], metric)
        apart = np.sqrt(apart[0]) if metric == "euclidean" else apart[0]
        order = np.argsort(apart, kind="stable")
        taken, rest = np.concatenate([blocks[j] for j in order[:_LEAVES]]), order[_LEAVES:]
        d = _between(x[:, own], x[:, taken], metric)
        d[own[:, None] == taken] = np.inf
        far = np.full(len(own), apart[rest[_LEAVES]] if len(rest) > _LEAVES else np.inf)
        if len(rest):
            far = np.minimum(far, _gap(x[:, own], lo[:, rest[:_LEAVES]], hi[:, rest[:_LEAVES]], metric).min(axis=1))
        few = min(k, len(taken))
        best = np.argpartition(d, few - 1, axis=1)[:, :few]
        of = np.take_along_axis(d, best, axis=1)
        if few < len(taken):
            far = np.minimum(far, of.max(axis=1))
        by = np.argsort(of, axis=1)
        near[own, :few] = taken[np.take_along_axis(best, by, axis=1)]
        dist[own, :few], reach[own] = np.take_along_axis(of, by, axis=1), far
    return near, dist, reach


class _Near:
    """Nearest clusters for complete linkage of many points, without a row of distances for each.

    Merging only makes distances larger, so a cluster nearer than the reach of a list is made of clusters that are all in that list.
    Lists are of points at first; later, when many have been outgrown, of one point of each cluster. A cluster whose list doesn't reach
    is searched for among blocks of clusters and gets a list of its own. Distances are computed where bounds leave the order open."""

    def __init__(self, points: np.ndarray, metric: str):
        n = len(points)
        self.x, self.metric, self.left = np.ascontiguousarray(points.T), metric, n
        self.alive, self.size, self.of = np.ones(n, dtype=bool), np.ones(n, dtype=np.int32), np.arange(n, dtype=np.int32)
        self.members: dict[int, np.ndarray] = {}  # of clusters with more than one
        self.known: dict[int, dict[int, tuple[float, bool]]] = {}  # distances or lower bounds, and which it is
        self.lists: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray, float]] = {}  # of clusters that had to be searched for
        self.lo, self.hi = self.x.copy(), self.x.copy()
        self._list()
        self._box()

    def _list(self) -> None:
        """Lists of the clusters' first points, with the sizes of their clusters at this time."""
        own = np.flatnonzero(self.alive)
        near, self.dist, self.reach = _lists(self.x[:, own], max(4, min(NEAREST, KEPT // (12 * len(own)), len(own) - 1)), self.metric)
        self.near = own.astype(np.int32)[near]
        self.line = np.zeros(len(self.alive), dtype=np.int32)
        self.line[own] = np.arange(len(own))
        self.then, self.listed, self.missed = self.size.copy(), len(own), 0
        self.lists = {c: near for c, near in self.lists.items() if near[3] > self.reach[self.line[c]]}

    def _listed(self, a: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, float]:
        """Names, lower bounds of distances in rising order, sizes of clusters; and the reach."""
        if a in self.lists:
            return self.lists[a]
        i = self.line[a]
        return self.near[i], self.dist[i], self.then[self.near[i]], self.reach[i]

    def _box(self) -> None:
        """Blocks of the clusters by their first points, and boxes around these."""
        names = np.flatnonzero(self.alive)
        blocks = _leaves(self.x[:, names], _BLOCK)
        self.first, self.last = _boxes(self.x[:, names], blocks)
        self.blocks = np.full((len(blocks), _BLOCK), -1, dtype=np.int32)
        for i, own in enumerate(blocks):
            self.blocks[i, : len(own)] = names[own]
        self.boxed = len(names)

    def _of(self, a: int) -> np.ndarray:
        return self.x.take(self.members[a], axis=1) if a in self.members else self.x[:, a : a + 1]

    def distance(self, a: int, b: int, most: float) -> float:
        """The distance of two clusters, or a lower bound that is over most."""
        v, exact = self.known.get(a, {}).get(b, (0.0, False))
        if exact or v > most:
            return v
        p, r = self._of(a), self._of(b)
        if p.shape[1] * r.shape[1] <= 1 << 12:
            v = float(_between(p, r, self.metric).max())
        else:
            v, exact = self._farthest(p, r, a, b, v, most)
            if not exact:
                self._know(a, b, v, False)
                return v
        self._know(a, b, v, True)
        return v

    def _know(self, a: int, b: int, v: float, exact: bool) -> None:
        self.known.setdefault(a, {})[b] = self.known.setdefault(b, {})[a] = (v, exact)

    def _farthest(self, p: np.ndarray, r: np.ndarray, a: int, b: int, v: float, most: float) -> tuple[float, bool]:
        """The largest distance between points of two large clusters: points whose box can't beat what was found are left out."""
        at = r[:, :1]
        for side in (p, r, p, r):
            d = _between(side, at, self.metric)[:, 0]
            i = int(d.argmax())
            v, at = max(v, float(d[i])), side[:, i : i + 1]
            if v > most:
                return v, False
        up, other = _corner(p, self.lo[:, b], self.hi[:, b], self.metric), _corner(r, self.lo[:, a], self.hi[:, a], self.metric)
        order = np.flatnonzero(up > v)
        order = order[np.argsort(-up[order])]
        r, other = r[:, other > v], other[other > v]
        for i in range(0, len(order), _BLOCK):
            if up[order[i]] <= v or not len(other):
                break
            for j in range(0, len(other), 1 << 12):
                v = max(v, float(_between(p[:, order[i : i + _BLOCK]], r[:, j : j + (1 << 12)], self.metric).max()))
            if v > most:
                return v, False
            r, other = r[:, other > v], other[other > v]
        return v, True

    def nearest(self, a: int, before: int, best: float) -> tuple[float, int]:
        """The nearest cluster and its distance; before, at distance best, unless one is nearer. Ties to lower names."""
        b, seen = before, {}
        names, dist, sizes, reach = self._listed(a)
        for c, d, size in zip(self.of[names].tolist(), dist.tolist(), sizes.tolist(), strict=True):
            if d > best or d >= reach:
                break
            if c == a:
                continue
            seen[c] = seen.get(c, 0) + size
            if seen[c] == self.size[c]:
                v = d if self.size[a] == self.size[c] == 1 else self.distance(a, c, best)
                if v < best or v == best and b != before and c < b:
                    best, b = v, c
        if best < reach or b == before >= 0 and best <= reach:
            return best, b
        return self._searched(a, before, best, b)

    def _searched(self, a: int, before: int, best: float, b: int) -> tuple[float, int]:
        """nearest() by bounds; b, at distance best, is the nearest one found so far."""
        self.missed += 1
        if 2 * self.left < self.boxed:
            self._box()
        if self.missed > self.left // 4 and 2 * self.left < self.listed and self.left > 1 << 10:
            self._list()
        lo, hi, own = self.lo[:, a], self.hi[:, a], self._of(a)
        if own.shape[1] > 2:  # points at the ends of the cluster stand for it
            one = own[:, [int(_between(own, self.x[:, a : a + 1], self.metric).argmax())]]
            ends = np.hstack([one, own[:, [int(_between(own, one, self.metric).argmax())]]])
        else:
            ends = own
        apart = np.maximum(np.maximum(hi[:, None] - self.last, self.first - lo[:, None]).max(axis=0), _gap(ends, self.first, self.last, self.metric).max(axis=0))
        if best == np.inf:
            some = self.blocks[apart.argmin()]
            some = some[some >= 0]
            some = some[self.alive[some] & (some != a)]
            if len(some):
                best = float(_corners(lo, hi, self.lo[:, some], self.hi[:, some], self.metric).min())
        wide = WIDER * best
        maybe = self.blocks[apart <= wide].ravel()
        maybe = maybe[maybe >= 0]
        maybe = maybe[self.alive[maybe] & (maybe != a)]
        least = _between(ends, self.x.take(maybe, axis=1), self.metric).max(axis=0)
        left = least <= wide
        maybe, least = maybe[left], least[left]
        least = np.maximum(least, np.maximum(hi[:, None] - self.lo.take(maybe, axis=1), self.hi.take(maybe, axis=1) - lo[:, None]).max(axis=0))
        if len(maybe) > 8 and own.shape[1] > 2:
            ends = own[:, np.unique(np.concatenate([own.argmin(axis=1), own.argmax(axis=1)]))]
            least = np.maximum(least, _between(ends, self.x.take(maybe, axis=1), self.metric).max(axis=0))
        order = np.argsort(least, kind="stable")
        maybe, least = maybe[order], least[order]
        few = min(len(maybe), 4 * NEAREST)
        self.lists[a] = maybe[:few].copy(), least[:few].copy(), self.size[maybe[:few]], wide if few == len(maybe) else min(wide, float(least[few]))
        if b < 0:
            best = np.nextafter(best, np.inf)  # a bound that no cluster has been seen at
        for c, bound in zip(maybe.tolist(), least.tolist(), strict=True):
            if bound > best:
                break
            v = self.distance(a, c, best)
            if v < best or v == best and b != before and c < b:
                best, b = v, c
        return best, b

    def merge(self, keep: int, gone: int) -> None:
        self.members[keep] = np.concatenate([self.members.pop(c, np.array([c], dtype=np.int32)) for c in (keep, gone)])
        self.lo[:, keep], self.hi[:, keep] = np.minimum(self.lo[:, keep], self.lo[:, gone]), np.maximum(self.hi[:, keep], self.hi[:, gone])
        self.of[self.members[keep]] = keep
        self.size[keep] += self.size[gone]
        one, other = (self.lists.pop(c, None) for c in (keep, gone))
        reach, further = (self.reach[self.line[c]] if near is None else near[3] for c, near in ((keep, one), (gone, other)))
        if further > reach:
            one, self.line[keep] = other, self.line[gone]
        if one is not None:
            self.lists[keep] = one
        p, r = self.known.pop(keep, {}), self.known.pop(gone, {})
        for own, name in ((p, keep), (r, gone)):
            for c in own:
                if c not in (keep, gone):
                    del self.known[c][name]
        for c in p.keys() | r.keys():
            if c not in (keep, gone):
                (v, exact), (w, too) = p.get(c, (0.0, False)), r.get(c, (0.0, False))
                self._know(keep, c, max(v, w), exact and too)
        self.alive[gone] = False
        self.left -= 1


def _chained(points: np.ndarray, metric: str) -> list[tuple[float, int, int]]:
    """The merges of dendrogram() by complete linkage, in the same order."""
    near, start, merges = _Near(points, metric), 0, []
    chain: list[tuple[int, float]] = []  # clusters and their distance from the one before
    while near.left > 1:
        if not chain:
            while not near.alive[start]:
                start += 1
            chain.append((start, np.inf))
        while True:
            a, d = chain[-1]
            before = chain[-2][0] if len(chain) > 1 else -1
            height, b = near.nearest(a, before, d)
            if b == before:
                break
            chain.append((b, height))
        chain = chain[:-2]
        merges.append((height, min(a, b), max(a, b)))
        near.merge(min(a, b), max(a, b))
    return merges


def dendrogram(points: np.ndarray, weights: np.ndarray, linkage: str = "complete", metric: str = "euclidean", limit: int = MAX_CODES) -> list[tuple[float, int, int]]:
    """Merges (height, a, b) of clusters named by their first point, in the order they happen. Nearest-neighbour chain, ties to lower names.

    limit: up to so many points all distances are held."""
    n = len(points)
    if linkage == "complete" and n > max(limit, LISTED):
        return sorted(_chained(points, metric), key=lambda m: m[0])
    near = (_Table if n <= limit else _Rows)(points, weights, linkage, metric)
    alive, left, merges = np.ones(n, dtype=bool), n, []
    chain: list[int] = []
    while left > 1:
        if not chain:
            chain.append(int(alive.argmax()))
        while True:
            a = chain[-1]
            row = np.where(alive, near.row(a), np.inf)
            b = int(row.argmin())
            if len(chain) > 1 and row[chain[-2]] <= row[b]:
                b = chain[-2]
                break
            chain.append(b)
        chain = chain[:-2]
        keep, gone = min(a, b), max(a, b)
        merges.append((float(row[b]), keep, gone))
        near.merge(keep, gone)
        alive[gone] = False
        left -= 1
    return sorted(merges, key=lambda m: m[0])


def cut(n: int, merges: Iterable[tuple[float, int, int]], q: int) -> list[int]:
    """Cluster of each point when q clusters are left; numbered by their first point."""
    root = list(range(n))

    def find(i: int) -> int:
        while root[i] != i:
            root[i] = i = root[root[i]]
        return i

    for _, a, b in list(merges)[: max(0, n - q)]:
        a, b = find(a), find(b)
        root[max(a, b)] = min(a, b)
    names = {r: i for i, r in enumerate(sorted({find(i) for i in range(n)}))}
    return [names[find(i)] for i in range(n)]


def _centres(points: np.ndarray, weights: np.ndarray, of: Sequence[int]) -> list[list[float]]:
    of = np.array(of)
    return [list(np.average(points[of == k], axis=0, weights=weights[of == k])) for k in range(of.max() + 1 if len(of) else 0)]


def complete_linkage(coded: DataFrame, columns: Sequence[str], q: int = 4, linkage: str = "complete", metric: str = "euclidean", limit: int = MAX_CODES) -> list[list[float]]:
    """Centroids (means over segments) of q clusters. limit: up to so many codes all distances are held; the result is the same."""
    points, weights = _gathered(coded, columns)
    return _centres(points, weights, cut(len(points), dendrogram(points, weights, linkage, metric, limit), q))


def kmeans(coded: DataFrame, columns: Sequence[str], q: int = 4, seed: int = 7) -> list[list[float]]:
    """Centroids by weighted Lloyd steps from a seeded D-squared start."""
    points, weights = _gathered(coded, columns)
    of, _ = lloyd(points, weights, plus_plus(points, weights, q, seed))
    return _centres(points, weights, of)


def plus_plus(points: np.ndarray, weights: np.ndarray, k: int, seed: int) -> np.ndarray:
    """Starting centres, each drawn with chances in proportion to the squared distance from the nearest before."""
    rng, chosen = random.Random(seed), []
    chance = weights.astype(float)
    while len(chosen) < min(k, len(points)):
        chosen.append(rng.choices(range(len(points)), weights=chance)[0])
        d = ((points[:, None, :] - points[chosen][None, :, :]) ** 2).sum(axis=2).min(axis=1)
        chance = weights * d
        if chance.sum() == 0:
            break
    return points[chosen]


def lloyd(points: np.ndarray, weights: np.ndarray, centres: np.ndarray, rounds: int = 100) -> tuple[list[int], float]:
    """(cluster of each point, cost) from given centres; an empty cluster keeps its centre."""
    of = None
    for _ in range(rounds):
        d = ((points[:, None, :] - centres[None, :, :]) ** 2).sum(axis=2)
        new = d.argmin(axis=1)
        if of is not None and (new == of).all():
            break
        of = new
        centres = np.array([np.average(points[of == k], axis=0, weights=weights[of == k]) if (of == k).any() else c for k, c in enumerate(centres)])
    return of.tolist(), float((weights * ((points - centres[of]) ** 2).sum(axis=1)).sum())


def sweep_q(coded: DataFrame, columns: Sequence[str], moments: DataFrame, moment_columns: Sequence[str], qs: Iterable[int] = range(1, 11), tau: float = 1.0) -> list[dict]:
    """Per q: anchors found, least distance between centroids, different moment codes of their nearest segments, whether they degenerate."""
    points, weights = _gathered(coded, columns)
    merges, out = dendrogram(points, weights), []
    found = [(q, _centres(points, weights, cut(len(points), merges, q))) for q in qs]
    # the centroids of every q are traced back at once; a row each comes to the driver
    every = back_trace(coded, columns, [c for _, centres in found for c in centres]).join(moments, list(KEY)).select("anchor", *moment_columns)
    traced, before = {r[0]: tuple(r[1:]) for r in every.collect()}, 0
    for q, centres in found:
        m = [traced[a] for a in range(before + 1, before + len(centres) + 1) if a in traced]
        before += len(centres)
        gaps = [float(np.linalg.norm(np.subtract(a, b))) for i, a in enumerate(centres) for b in centres[:i]]
        different = len(set(m))
        out.append({"q": q, "anchors": len(centres), "least_gap": round(min(gaps), 6) if gaps else None, "codes": different, "degenerate": different < len(centres) or bool(gaps and min(gaps) < tau)})
    return out


def back_trace(coded: DataFrame, columns: Sequence[str], centres: Sequence[Sequence[float]], ties: str = "first", metric: str = "euclidean") -> DataFrame:
    """(anchor, entity_id, seg_id): the segment nearest to each centroid, the first by entity and segment; ties="all" keeps every nearest one.

    Aggregated per anchor before the shuffle; with ties="all" a second pass keeps the segments at the least distance.
    """
    x = F.array(*[F.col(c).cast("double") for c in columns])
    dist = squared_distance if metric == "euclidean" else manhattan_distance
    each = F.explode(F.array(*[F.struct(F.lit(i + 1).alias("anchor"), F.round(dist(x, F.array(*[F.lit(float(v)) for v in c])), 9).alias("d")) for i, c in enumerate(centres)])).alias("e")
    rows = coded.select(*KEY, each).select(*KEY, "e.anchor", "e.d")
    if ties == "first":
        best = rows.groupBy("anchor").agg(F.min(F.struct("d", *KEY)).alias("m"))
        return best.select("anchor", *[F.col(f"m.{k}").alias(k) for k in KEY])
    least = rows.groupBy("anchor").agg(F.min("d").alias("d"))
    return rows.join(F.broadcast(least), ["anchor", "d"]).select("anchor", *KEY)


def back_trace_multiplicity(coded: DataFrame, columns: Sequence[str], centres: Sequence[Sequence[float]]) -> DataFrame:
    """How many segments are nearest to each centroid."""
    return back_trace(coded, columns, centres, "all").groupBy("anchor").agg(F.count("*").alias("segments"))
