"""Language identification: scripts narrow the candidates, Viterbi over words labels spans.

Fit: word counts per language over all labelled texts, or where there are more than FIT_ROWS over a
share of them by hash, FIT_ROWS on average, in any order of rows the same; the WORDS most frequent of each language give word
likelihoods, and their letters' n-grams of 2 and 3 the likelihoods of unseen words.
A language's scripts are those that hold at least one letter in 100 of its words.

Predict: words are runs of letters and marks, cut into consecutive pieces where the script changes and after PIECE
letters (letters and marks of no known script go with those before them); all pieces count, in fit as well. A word's script narrows the languages to those
that have it (a word of an unknown script scores alike for all). The best path over a text's words pays
SWITCH for each change of language; runs of one language are spans. The answer is the language with
most letters in its spans, ties to the first by name; the score is its share of the letters.

Defined cases: a null text or one without letters (marks, digits and signs alone are none) is `und` with score 0; with no labelled
text every text is `und`; rows with null labels or texts do not teach; repeated rows are predicted each;
an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import math
from collections import Counter, defaultdict
from collections.abc import Iterator
from functools import lru_cache
from itertools import chain

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tidemark.llm.base import matches, small, table

FIT_ROWS = 10_000
WORDS = 20_000
CACHE = 100_000
SWITCH = 12.0
PIECE = 40
_WORD = regex.compile(r"[\p{L}\p{M}]+")
_LETTER = regex.compile(r"\p{L}")
#: Words whose fresh scores are worked out at once, which bounds the n-gram rows in memory.
FRESH = 8_192
#: First and last code points of scripts' letter ranges.
SCRIPTS = {
    "latin": ((0x41, 0x24F), (0x1E00, 0x1EFF), (0x2C60, 0x2C7F), (0xA720, 0xA7FF), (0xFB00, 0xFB06), (0xFF21, 0xFF5A)),
    "greek": ((0x370, 0x3FF), (0x1F00, 0x1FFF)),
    "cyrillic": ((0x400, 0x52F), (0x1C80, 0x1C8F), (0x2DE0, 0x2DFF), (0xA640, 0xA69F)),
    "armenian": ((0x530, 0x58F),),
    "hebrew": ((0x590, 0x5FF), (0xFB1D, 0xFB4F)),
    "arabic": ((0x600, 0x6FF), (0x750, 0x77F), (0x8A0, 0x8FF), (0xFB50, 0xFDFF), (0xFE70, 0xFEFF)),
    "devanagari": ((0x900, 0x97F), (0xA8E0, 0xA8FF)),
    "bengali": ((0x980, 0x9FF),),
    "gurmukhi": ((0xA00, 0xA7F),),
    "gujarati": ((0xA80, 0xAFF),),
    "tamil": ((0xB80, 0xBFF),),
    "telugu": ((0xC00, 0xC7F),),
    "kannada": ((0xC80, 0xCFF),),
    "malayalam": ((0xD00, 0xD7F),),
    "thai": ((0xE00, 0xE7F),),
    "lao": ((0xE80, 0xEFF),),
    "georgian": ((0x10A0, 0x10FF), (0x1C90, 0x1CBF)),
    "hangul": ((0x1100, 0x11FF), (0x3130, 0x318F), (0xAC00, 0xD7FF)),
    "kana": ((0x3040, 0x30FF), (0x31F0, 0x31FF), (0xFF66, 0xFF9F)),
    "han": ((0x2E80, 0x2FDF), (0x3400, 0x4DBF), (0x4E00, 0x9FFF), (0xF900, 0xFAFF), (0x20000, 0x3134F)),
}


def _class(ranges: tuple[tuple[int, int], ...]) -> str:
    return "".join(f"{chr(a)}-{chr(b)}" for a, b in ranges)


_NONE = "[^" + "".join(map(_class, SCRIPTS.values())) + "]"
#: One piece of a run of letters, in the syntax that Python and Java share.
_PIECES = "|".join(f"[{_class(x)}](?:[{_class(x)}]|{_NONE}){{0,{PIECE - 1}}}" for x in SCRIPTS.values()) + f"|{_NONE}{{1,{PIECE}}}"
_PIECE = regex.compile(_PIECES)


@lru_cache(maxsize=1 << 15)
def pieces(word: str) -> tuple[str, ...]:
    """A run of letters, cut where its script changes and after PIECE letters."""
    if len(word) <= PIECE and word.isascii():
        return (word,)
    return tuple(_PIECE.findall(word))


@lru_cache(maxsize=1 << 14)
def _script(c: str) -> str | None:
    n = ord(c)
    return next((name for name, ranges in SCRIPTS.items() if any(a <= n <= b for a, b in ranges)), None)


def script_of(word: str) -> str:
    """The script of a word's first letter that has one."""
    if word[:1].isascii():
        return "latin"
    return next((s for s in map(_script, word) if s), "other")


@lru_cache(maxsize=1)
def _script_numbers() -> np.ndarray:
    """Of each code point 1 + the number of its script, or 0."""
    out = np.zeros(0x110000, dtype=np.uint8)
    for i, ranges in enumerate(SCRIPTS.values()):
        for a, b in ranges:
            out[a : b + 1][out[a : b + 1] == 0] = i + 1
    return out


def _grams(word: str) -> list[str]:
    s = f"^{word}$"
    return [s[i : i + 3] for i in range(len(s) - 2)] + [s[i : i + 2] for i in range(len(s) - 1)]


class _Numbers(dict):
    """Numbers of words in the order of their first call; those new since the last taken() are remembered."""

    def __init__(self):
        super().__init__()
        self.new: list[str] = []

    def __missing__(self, word: str) -> int:
        n = self[word] = len(self)
        self.new.append(word)
        return n

    def taken(self) -> list[str]:
        new, self.new = self.new, []
        return new


class Model:
    """Per-word scores of each language."""

    def __init__(self, counts: dict[str, dict[str, int]]):
        self.langs = sorted(counts)
        self.at = {name: i for i, name in enumerate(self.langs)}
        n = len(self.langs)
        self.words: dict[str, np.ndarray] = {}
        grams: list[Counter] = [Counter() for _ in range(n)]
        scripts: dict[str, list[int]] = defaultdict(lambda: [0] * n)
        totals = [max(1, sum(counts[x].values())) for x in self.langs]
        for i, lang in enumerate(self.langs):
            for w, k in counts[lang].items():
                scripts[script_of(w)][i] += k
                for g in _grams(w):
                    grams[i][g] += k
        sums = [[sum(v for g, v in c.items() if len(g) == k) + 1 for k in (2, 3)] for c in grams]
        chars = sorted({c for g in chain.from_iterable(grams) for c in g} | {"^", "$"})
        self.chars = {c: i + 1 for i, c in enumerate(chars)}  # 0 stands for all others
        self.grams = []  # for length 2 and 3: sorted codes, and their rows of log likelihoods, the last for all others
        for size in (2, 3):
            codes = sorted((self._code(g), g) for g in set(chain.from_iterable(grams)) if len(g) == size)
            rows = np.empty((len(codes) + 1, n))
            for i, c in enumerate(grams):
                total = sums[i][size - 2]
                rows[:, i] = math.log(0.5 / (total + 1))
                for at, (_, g) in enumerate(codes):
                    if g in c:
                        rows[at, i] = math.log(c[g] / total)
            self.grams.append((np.array([x for x, _ in codes], dtype=np.int64), rows))
        least = np.array([math.log(0.5 / t) for t in totals])
        rows, self.words = [], {}
        for i, lang in enumerate(self.langs):
            for w, k in counts[lang].items():
                at = self.words.setdefault(w, len(rows))
                if at == len(rows):
                    rows.append(least.copy())
                rows[at][i] = math.log(k / totals[i])
        self.word_rows = np.array(rows).reshape(len(rows), n)
        allowed = {s: np.array([k >= 0.01 * t for k, t in zip(v, totals, strict=True)]) for s, v in scripts.items()}
        self.allowed = {s: a for s, a in allowed.items() if a.any()}
        self.forget()

    def _code(self, gram: str) -> int:
        code, k = 0, len(self.chars) + 1
        for c in gram:
            code = code * k + self.chars[c]
        return code

    def forget(self) -> None:
        """Empty the cache of word scores."""
        self.cached = _Numbers()
        self.table, self.lengths = np.empty((0, len(self.langs))), np.empty(0, dtype=np.int64)

    def __getstate__(self) -> dict:
        return {k: v for k, v in self.__dict__.items() if k not in ("cached", "table", "lengths", "numbers")}

    def __setstate__(self, state: dict) -> None:
        self.__dict__ |= state
        self.forget()

    def fresh(self, words: list[str]) -> np.ndarray:
        """Scores of different lower-cased words: log likelihoods less their best, within each word's script."""
        if "numbers" not in self.__dict__:
            self.numbers = np.zeros(0x110000, dtype=np.uint16)
            self.numbers[[ord(c) for c in self.chars]] = list(self.chars.values())
        points = np.frombuffer("".join(f"^{w}$" for w in words).encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
        sizes = np.fromiter(map(len, words), dtype=np.int64, count=len(words)) + 2
        first = np.cumsum(sizes) - sizes
        last = first + sizes - 1
        a, k = self.numbers[points].astype(np.int64), len(self.chars) + 1
        codes = [a[:-1] * k + a[1:], (a[:-2] * k + a[1:-1]) * k + a[2:]]
        score = np.zeros((len(points), len(self.langs)))
        for (known, rows), code, over in zip(self.grams, codes, (1, 2), strict=True):
            at = np.searchsorted(known, code)
            at[known.take(at, mode="clip") != code if len(known) else slice(None)] = len(known)
            score[: len(code)] += rows[at]
            # n-grams that begin in one word and end in the next don't count
            for i in range(over):
                cross = last - i
                cross = cross[cross < len(code)]
                score[cross] -= rows[at[cross]]
        out = np.add.reduceat(score, first, axis=0) / 2
        known = [(i, self.words[w]) for i, w in enumerate(words) if w in self.words]
        if known:
            i, at = np.array(known).T
            out[i] = (out[i] + self.word_rows[at]) / 2
        script = _script_numbers()[points[first + 1]]
        names = list(SCRIPTS)
        for number in np.unique(script):
            own = np.flatnonzero(script == number)
            of = [names[number - 1]] * len(own) if number else [script_of(words[i]) for i in own]
            for name in set(of):
                rows = own if number else own[[x == name for x in of]]
                if name not in self.allowed:
                    out[rows] = 0.0
                elif not self.allowed[name].all():
                    out[np.ix_(rows, np.flatnonzero(~self.allowed[name]))] = -1e3
        return np.maximum(out - out.max(axis=1, keepdims=True), -30.0)

    def scores(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """A row of scores and a length for each word, through the cache."""
        parts = []
        for i in range(0, len(words), CACHE // 2):
            part = words[i : i + CACHE // 2]
            if len(self.cached) > CACHE:
                self.forget()
            first = len(self.cached)
            at = np.fromiter(map(self.cached.__getitem__, part), dtype=np.int64, count=len(part))
            new = self.cached.taken()
            if new:
                if first + len(new) > len(self.table):
                    more = max(4096, first, len(new))
                    self.table = np.concatenate((self.table[:first], np.empty((more, len(self.langs)))))
                    self.lengths = np.concatenate((self.lengths[:first], np.empty(more, dtype=np.int64)))
                for j in range(0, len(new), FRESH):
                    self.table[first + j : first + j + len(new[j : j + FRESH])] = self.fresh(new[j : j + FRESH])
                self.lengths[first : first + len(new)] = np.fromiter(map(len, new), dtype=np.int64, count=len(new))
            parts.append((self.table[at], self.lengths[at]))
        if len(parts) == 1:
            return parts[0]
        return np.concatenate([x for x, _ in parts]), np.concatenate([x for _, x in parts])

    def path(self, scores: np.ndarray) -> np.ndarray:
        """Language index of each word on the best path."""
        n, k = scores.shape
        best = int(scores.sum(axis=0).argmax())
        if k == 1:
            return np.zeros(n, dtype=np.int64)
        gain = scores - scores[:, best : best + 1]
        gain[:, best] = -np.inf
        gain = np.cumsum(gain.max(axis=1))
        low = np.minimum.accumulate(np.concatenate(([0.0], gain[:-1])))
        if (gain - low).max() <= SWITCH:
            return np.full(n, best)  # no span of other languages gains one switch
        rows = scores.tolist()
        v, own, tops, jumped = rows[0], range(k), [0], [0]
        for row in rows[1:]:
            top = max(v)
            floor, mask = top - SWITCH, 0
            tops.append(v.index(top))
            v = v[:]
            for i in own:
                if v[i] < floor:
                    mask |= 1 << i  # better come from the best language than stay in this one
                    v[i] = floor + row[i]
                else:
                    v[i] += row[i]
            jumped.append(mask)
        out = np.empty(n, dtype=np.int64)
        at = v.index(max(v))
        for t in range(n - 1, -1, -1):
            out[t] = at
            if jumped[t] >> at & 1:
                at = tops[t]
        return out

    def spans(self, text: str | None) -> list[tuple[int, int, str]]:
        """(first, last + 1, language) of each run of words, as places in the text."""
        found = [(m.start() + p.start(), p) for m in _WORD.finditer(text or "") for p in _PIECE.finditer(m[0])]
        if not found or not self.langs or not _LETTER.search(text):
            return []
        path = self.path(self.scores([p[0].lower() for _, p in found])[0])
        out: list[list] = []
        for (at, m), p in zip(found, path.tolist(), strict=True):
            if out and out[-1][2] == self.langs[p]:
                out[-1][1] = at + len(m[0])
            else:
                out.append([at, at + len(m[0]), self.langs[p]])
        return [tuple(x) for x in out]

    def predict(self, text: str | None) -> tuple[str, float]:
        words = _WORD.findall((text or "").lower())
        if not words or not self.langs:
            return "und", 0.0
        if not text.isascii() or len(max(words, key=len)) > PIECE:
            if not _LETTER.search(text):
                return "und", 0.0
            words = list(chain.from_iterable(map(pieces, words)))
        scores, lengths = self.scores(words)
        letters = np.bincount(self.path(scores), weights=lengths, minlength=len(self.langs))
        top = int(letters.argmax())
        return self.langs[top], float(letters[top] / letters.sum())


def held_out(df: DataFrame) -> DataFrame:
    """df with held_out: crc32 of the doc_id as text is 2 modulo 4."""
    return df.withColumn("held_out", F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 == 2, F.lit(False)))


def fit(labelled: DataFrame, rows: int = FIT_ROWS, words: int = WORDS) -> Model:
    """A model from (doc_id, text, lang) of all rows, or of a share by hash with `rows` rows on average."""
    some = labelled.where("text IS NOT NULL AND lang IS NOT NULL").withColumn("h", F.pmod(F.xxhash64("doc_id", "text"), F.lit(1 << 20)))
    total = some.count()
    if total > rows:
        some = some.where(F.col("h") < F.lit(round(rows / total * (1 << 20))))
    counted = some.select("lang", F.explode(matches(F.lower("text"), r"[\p{L}\p{M}]+")).alias("w")).select("lang", F.explode(matches(F.col("w"), _PIECES)).alias("w")).groupBy("lang", "w").count()
    top = _top(counted, words)
    counts: dict[str, dict[str, int]] = defaultdict(dict)
    for row in top.toLocalIterator():
        counts[row["lang"]][row["w"]] = row["count"]
    return Model(counts)


def _top(counted: DataFrame, words: int) -> DataFrame:
    """The most frequent words of each language; bounded by words x languages."""
    order = Window.partitionBy("lang").orderBy(F.desc("count"), "w")
    return counted.withColumn("r", F.row_number().over(order)).where(F.col("r") <= words).select("lang", "w", "count")


def identify(docs: DataFrame, model: Model) -> DataFrame:
    """Per row: all columns of docs (but clashing ones), lang_pred and score."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def judged(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = shared.value
        for b in small(batches):
            found = [own.predict(t) for t in b.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array([x for x, _ in found], pa.string()), pa.array([x for _, x in found], pa.float64())], [*b.schema.names, "lang_pred", "score"])
        own.forget()  # the worker goes on to other tasks, maybe of other operators

    keep = [n for n in docs.columns if n not in ("lang_pred", "score")]
    fields = [f for f in docs.schema.fields if f.name in keep]
    schema = T.StructType([*fields, T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType())])
    return docs.select(*keep).mapInArrow(judged, schema)


def identify_slim(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, held_out, lang_pred, score of each row; texts stay where they are read."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def judged(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = shared.value
        for b in small(batches):
            found = [own.predict(t) for t in b.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column("doc_id").cast(pa.int64()), b.column("held_out"), pa.array([x for x, _ in found], pa.string()), pa.array([x for _, x in found], pa.float64())], ["doc_id", "held_out", "lang_pred", "score"])
        own.forget()  # the worker goes on to other tasks, maybe of other operators

    return held_out(docs.select("doc_id", "text")).mapInArrow(judged, "doc_id long, held_out boolean, lang_pred string, score double")


def op9_language(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    return identify_slim(docs, fit(held_out(docs).where("NOT held_out")))
