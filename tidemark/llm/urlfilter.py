"""URL filters: a sorted array of 64-bit digests, memory-mapped and binary-searched.

A filter is a set of entries: rules (allow or block, for a host with all its subdomains and the
paths that start with the rule's) and terms (words of a host's labels that block). Every entry is
keyed by the xxhash64 of its string; keys are sorted in one file per worker process,
which is memory-mapped; a batch of urls is expanded to all its possible keys (host suffix x path
prefix lengths that rules have, host words), these are searched at once, and each
digest hit is confirmed on the stored full string.

The packed filter is broadcast, so it may have at most FILTER_BYTES (checked); a larger list belongs in
several calls, each with a part of it.

Verdict: the longest fitting rule's; with equal lengths the longer host's, and block before allow. Without a
rule, block if a word of the host's labels is a listed term, else allow.

Defined cases: a null url or one without "://" has host and path "" and no rule, and is
allowed; repeated rows are judged each; an empty table gives an empty result; other
columns are ignored.
"""

from __future__ import annotations

import os
import re
import tempfile
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame

from tidemark.llm.base import table

FILTER_BYTES = 256 << 20
#: The rules of the contract, (verdict, host, path).
RULES = (
    ("allow", "org", "/"),
    ("block", "example.org", "/es/"),
    ("block", "example.org", "/en/1"),
    ("allow", "com", "/fr/"),
    ("block", "com", "/de/"),
)
#: Words of host labels that mark gambling, drug and adult sites.
TERMS = ("adult", "bets", "betting", "casino", "gambling", "jackpot", "lottery", "pills", "poker", "porn", "slots", "viagra", "xxx")
_PARTS = re.compile(r"://([^/?#]*)([^?#]*)")
_WORDS = re.compile(r"[^.\-_:]+")
_UPPER = {c: c + 32 for c in range(65, 91)}


def split_url(url: str | None) -> tuple[str, str]:
    m = _PARTS.search(url or "")
    return (m[1].translate(_UPPER), m[2]) if m else ("", "")


def pack(rules: Iterable[tuple[str, str, str]] = RULES, terms: Iterable[str] = TERMS) -> tuple[bytes, list[str], list[str], list[int]]:
    """(sorted digests, full strings and verdicts in that order, path lengths in use)."""
    entries: dict[str, str] = {}
    for verdict, host, path in rules:
        if verdict not in ("allow", "block"):
            raise ValueError("a rule's verdict is allow or block")
        entries[host + path] = "block" if "block" in (verdict, entries.get(host + path)) else "allow"
    lengths = sorted({len(path) for _, _, path in rules}, reverse=True)
    entries |= {f"term:{t}": "block" for t in terms}
    keyed = sorted((xxhash.xxh64_intdigest(k), k, v) for k, v in entries.items())
    packed = np.array([k for k, _, _ in keyed], dtype="<u8").tobytes(), [s for _, s, _ in keyed], [v for _, _, v in keyed], lengths
    if len(packed[0]) + sum(len(s) + 60 for s in packed[1]) > FILTER_BYTES:
        raise ValueError(f"the filter is larger than {FILTER_BYTES} bytes: apply it in parts")
    return packed


class DigestFilter:
    """The packed filter as a worker uses it; one file and map per process."""

    _mapped: dict[int, np.ndarray] = {}

    def __init__(self, packed):
        digests, self.strings, self.verdicts, self.lengths = packed
        own = hash(digests)
        if own not in self._mapped:
            with tempfile.NamedTemporaryFile(prefix="digests-", delete=False) as f:
                f.write(digests or b"\0" * 8)
            self._mapped[own] = np.memmap(f.name, dtype="<u8", mode="r")[: len(digests) // 8]
            os.unlink(f.name)  # the map keeps it until the process ends
        self.keys = self._mapped[own]

    def probe(self, texts: list[str]) -> list[str | None]:
        """The verdict of each text that is an entry, else None."""
        out: list[str | None] = [None] * len(texts)
        if not len(self.keys) or not texts:
            return out
        want = np.fromiter((xxhash.xxh64_intdigest(t) for t in texts), dtype=np.uint64, count=len(texts))
        at = np.searchsorted(self.keys, want)
        for i in np.flatnonzero((at < len(self.keys)) & (self.keys[np.minimum(at, len(self.keys) - 1)] == want)):
            j = int(at[i])
            while j < len(self.keys) and self.keys[j] == want[i]:  # colliding digests lie together
                if self.strings[j] == texts[i]:
                    out[i] = self.verdicts[j]
                j += 1
        return out

    def judge(self, urls: list[str | None]) -> list[tuple[str, str, str | None, str]]:
        """(host, path, rule, verdict) of each url."""
        parts = [split_url(u) for u in urls]
        keys: list[str] = []
        spans: list[tuple[int, int, int]] = []
        for host, path in parts:
            begun = len(keys)
            if host:
                suffixes = [host, *(host[i + 1 :] for i, c in enumerate(host) if c == ".")]
                keys += [s + path[:n] for s in suffixes for n in self.lengths if n <= len(path)]
            middle = len(keys)
            keys += [f"term:{w}" for w in _WORDS.findall(host)]
            spans.append((begun, middle, len(keys)))
        found = self.probe(keys)
        out = []
        for (host, path), (a, b, c) in zip(parts, spans, strict=True):
            rules = [(len(keys[i]), keys[i].index("/") if "/" in keys[i] else len(keys[i]), found[i] == "block", keys[i]) for i in range(a, b) if found[i]]
            if rules:
                _, _, block, rule = max(rules)
                out.append((host, path, rule, "block" if block else "allow"))
            else:
                out.append((host, path, None, "block" if any(found[b:c]) else "allow"))
        return out


def filter_urls(pages: DataFrame, packed=None) -> DataFrame:
    """Per row: page_id, host, path, rule, verdict."""
    shared = pages.sparkSession.sparkContext.broadcast(packed or pack())

    def judged(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = DigestFilter(shared.value)
        for b in batches:
            rows = own.judge(b.column("url").to_pylist())
            columns = list(zip(*rows, strict=True)) or [[]] * 4
            yield pa.RecordBatch.from_arrays([b.column("page_id").cast(pa.int64()), *(pa.array(c, pa.string()) for c in columns)], ["page_id", "host", "path", "rule", "verdict"])

    return pages.select("page_id", "url").mapInArrow(judged, "page_id long, host string, path string, rule string, verdict string")


def op6_url_filter(spark, sf_dir):
    return filter_urls(table(spark, sf_dir, "pages"))


_VALUES = ", ".join(f"('{v}', '{h}', '{p}')" for v, h, p in RULES)
_LISTED = "|".join(TERMS)
OP6_SQL = rf"""
WITH rules(verdict, rhost, rpath) AS (VALUES {_VALUES}),
u AS (SELECT page_id, coalesce(translate(regexp_extract(url, '://([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '') AS host,
             coalesce(regexp_extract(url, '://[^/?#]*([^?#]*)', 1), '') AS path, row_number() OVER () AS k FROM pages),
fits AS (SELECT k, rhost || rpath AS rule, verdict, row_number() OVER (PARTITION BY k ORDER BY length(rhost || rpath) DESC, length(rhost) DESC, verdict DESC) AS r
         FROM u JOIN rules ON (host = rhost OR ends_with(host, '.' || rhost)) AND starts_with(path, rpath))
SELECT page_id, host, path, rule, coalesce(verdict, CASE WHEN regexp_matches(host, '(^|[.\-_:])({_LISTED})($|[.\-_:])') THEN 'block' ELSE 'allow' END) AS verdict
FROM u LEFT JOIN fits ON u.k = fits.k AND r = 1
"""
