"""Token counts of whole texts in two tiers, both on the map side.

A byte-level BPE count is a sum over pre-tokens. Tier one: the lengths of FREQUENT frequent pre-tokens, counted over all
documents and broadcast; each task counts its own in bounded memory and passes on its TASK_WORDS most frequent ones, so
what is summed grows with tasks, not with texts. Tier two: a miss is encoded by the library in the worker that meets it and kept in
that worker's cache of CACHE entries. No text's pre-tokens are shuffled, and no count depends on what either tier
holds. Strings of added special tokens inside a text count as the library's default has it: one token each.

Defined cases: a null text is empty and has 0 tokens; repeated rows are counted each; pre-tokens beyond KEPT_CHARS are encoded
each time; an empty table gives an empty result; other columns are ignored. Tokenizers of another kind encode whole texts by the library.
"""

from __future__ import annotations

import json
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
import regex
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tidemark.llm.base import small, table, tidy

FREQUENT = 50_000
TASK_WORDS, TASK_COUNTED = 4_096, 200_000
CACHE = 400_000
KEPT_CHARS = 64
LONG = 1024
#: Frequent pre-tokens are ranked in so many groups by hash, each in a task of its own.
GROUPS = 64

_own: dict[str, "Counts"] = {}


class Lengths(dict):
    """Lengths of pre-tokens in a worker: the broadcast ones and, as they are met, those of misses."""

    def __init__(self, frequent: dict[str, int], encode):
        super().__init__(frequent)
        self.frequent, self.encode = frequent, encode

    def __missing__(self, word: str) -> int:
        n = len(self.encode(word, add_special_tokens=False))
        if len(word) <= KEPT_CHARS:
            if len(self) >= len(self.frequent) + CACHE:
                self.clear()
                self.update(self.frequent)
            self[word] = n
        return n


class Counts:
    """The library's tokenizer at path, and a worker's table of lengths."""

    def __init__(self, path: str, frequent: dict[str, int]):
        from tidemark import _tokenizer_assets
        from tokenizers import Tokenizer

        self.of = Tokenizer.from_file(path)
        self.of.no_truncation()
        self.of.no_padding()
        added = list(self.of.get_added_tokens_decoder().values())
        state = json.loads(self.of.to_str())
        pre = state.get("pre_tokenizer") or {}
        self.plain = state.get("normalizer") is None and pre.get("type") == "ByteLevel" and pre.get("use_regex", True) and not pre.get("add_prefix_space") and not any(t.lstrip or t.rstrip or t.single_word for t in added)
        self.special = regex.compile("|".join(regex.escape(t.content) for t in sorted(added, key=lambda t: -len(t.content)))) if added else None
        self.words = regex.compile(_tokenizer_assets.PATTERN)
        self.frequent, self.lengths = frequent, Lengths(frequent, self.of.encode)

    def pieces(self, text: str) -> tuple[list[str], int]:
        """Pre-tokens, and how many special strings divide them."""
        if self.special is None or not self.special.search(text):
            return self.words.findall(text), 0
        parts = self.special.split(text)
        return [w for p in parts for w in self.words.findall(p)], len(parts) - 1

    def count(self, text: str) -> int:
        if not self.plain:
            return len(self.of.encode(text, add_special_tokens=False))
        words, n = self.pieces(text)
        return n + sum(map(self.lengths.__getitem__, words))


def task_words(docs: DataFrame, path: str) -> DataFrame:
    """(word, n): of each task its most frequent pre-tokens, n being at most what it has seen of them."""

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, seen = Counts(path, {}), Counter()
        for b in small(batches):
            for t in b.column("text"):
                if t.is_valid:
                    seen.update(own.pieces(t.as_py())[0])
                    if len(seen) > TASK_COUNTED:
                        seen = Counter(dict(seen.most_common(TASK_COUNTED // 4)))
        top = [(w, n) for w, n in seen.most_common(TASK_WORDS) if len(w) <= KEPT_CHARS]
        yield pa.RecordBatch.from_arrays([pa.array([w for w, _ in top], pa.string()), pa.array([n for _, n in top], pa.int64())], ["word", "n"])

    return docs.select("text").mapInArrow(counted, "word string, n long")


def frequent_lengths(docs: DataFrame, path: str) -> dict[str, int]:
    """Lengths of about FREQUENT pre-tokens that are frequent in all documents."""
    own = Counts(path, {})
    if not own.plain:
        return {}
    order = Window.partitionBy("g").orderBy(F.desc("n"), "word")
    summed = task_words(docs, path).groupBy("word").agg(F.sum("n").alias("n")).withColumn("g", F.pmod(F.xxhash64("word"), F.lit(GROUPS)))
    with tidy(docs.sparkSession):
        top = summed.withColumn("r", F.row_number().over(order)).where(F.col("r") <= FREQUENT // GROUPS).select("word").collect()  # FREQUENT rows at most
    return {r["word"]: own.lengths[r["word"]] for r in top}


def token_counts(docs: DataFrame, path: str) -> DataFrame:
    """Per row: doc_id, n_bytes, n_tokens, over_limit. path: a tokenizer file that every machine has."""
    shared = docs.sparkSession.sparkContext.broadcast(frequent_lengths(docs, path))

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if path not in _own or _own[path].frequent is not shared.value:
            _own[path] = Counts(path, shared.value)
        own = _own[path]
        for b in small(batches):
            texts = [t or "" for t in b.column("text").to_pylist()]
            n = [own.count(t) for t in texts]
            sizes = [len(t.encode()) for t in texts]
            yield pa.RecordBatch.from_arrays([b.column("doc_id").cast(pa.int64()), pa.array(sizes, pa.int64()), pa.array(n, pa.int64()), pa.array([k > LONG for k in n], pa.bool_())], ["doc_id", "n_bytes", "n_tokens", "over_limit"])

    return docs.select("doc_id", "text").mapInArrow(counted, "doc_id long, n_bytes long, n_tokens long, over_limit boolean")


def op2_token_counts(spark, sf_dir):
    from tidemark import _tokenizer_assets

    return token_counts(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))
