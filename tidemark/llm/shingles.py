"""Sets of word shingles as sorted 64-bit hashes, without a Python loop over words.

Words are runs of bytes other than ASCII white space, A-Z lower-cased. A word's hash comes from a
running polynomial over the bytes modulo 2**64, a shingle's from its words' mixed hashes. Texts are
worked on in blocks of BLOCK bytes that end between words, so memory is bounded by
the block and the 8 bytes per word that are the result.
"""

from __future__ import annotations

import numpy as np

SHINGLE = 5
BLOCK = 1 << 22
_BASE = 0x9E3779B97F4A7C15 | 1
_INVERSE = pow(_BASE, -1, 1 << 64)
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_SPACE = np.zeros(256, dtype=bool)
_SPACE[[32, *range(9, 14)]] = True
_powers: list[np.ndarray] = [np.ones(1, dtype=np.uint64), np.ones(1, dtype=np.uint64)]


def _grown(n: int) -> list[np.ndarray]:
    """Powers of the base and of its inverse, for n bytes at least."""
    if len(_powers[0]) < n:
        for i, b in enumerate((_BASE, _INVERSE)):
            steps = np.full(max(n, 1 << 16), b, dtype=np.uint64)
            steps[0] = 1
            _powers[i] = np.multiply.accumulate(steps)
    return _powers


def mix(x: np.ndarray) -> np.ndarray:
    """Bijective scrambling of 64-bit values."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _block_words(data: np.ndarray) -> np.ndarray:
    space = _SPACE[data]
    edges = np.flatnonzero(np.diff(np.concatenate(([True], space, [True]))))
    starts, ends = edges[::2], edges[1::2]
    if not len(starts):
        return np.empty(0, dtype=np.uint64)
    up, down = _grown(len(data) + 1)
    sums = np.zeros(len(data) + 1, dtype=np.uint64)
    np.cumsum((_LOWER[data].astype(np.uint64) + np.uint64(1)) * up[: len(data)], out=sums[1:])
    return mix((sums[ends] - sums[starts]) * down[starts] + (ends - starts).astype(np.uint64))


def word_hashes(text: str) -> np.ndarray:
    raw = text.encode("utf-8", "surrogatepass")
    data = np.frombuffer(raw, dtype=np.uint8)
    if len(data) <= BLOCK:
        return _block_words(data)
    parts, at = [], 0
    while at < len(data):
        end = min(len(data), at + BLOCK)
        while end < len(data) and not _SPACE[data[end]]:
            end += 1
        parts.append(_block_words(data[at:end]))
        at = end
    return np.concatenate(parts)


def shingle_set(text: str | None, size: int = SHINGLE) -> np.ndarray:
    """Sorted different shingle hashes; of fewer words, one for them all; of none, none."""
    words = word_hashes(text or "")
    n = len(words)
    if not n:
        return words
    width = min(size, n)
    out = np.full(n - width + 1, width, dtype=np.uint64)
    for i in range(width):
        out = mix(out * np.uint64(_BASE) + words[i : n - width + 1 + i])
    return np.unique(out)
