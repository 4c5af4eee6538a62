"""SentencePiece encoding and decoding by a streaming Viterbi over a window of text.

The model file is parsed here (pieces, scores, kinds, model type, prefix rule). For each boundary between characters the
encoder keeps one backpointer: the last piece of the best segmentation that ends there. Only the last max_piece boundaries can still be
extended, so as soon as the paths back from all of them meet in one boundary, everything before it is committed as ids and
forgotten. There are two ways to see that they meet:

  by characters  no piece of the model has the two characters around a boundary side by side, so no path can step over
                 it. A table of the neighbours that pieces have finds these boundaries for a whole block of text at once;
  by paths       otherwise the paths are walked back (Stream), in steps of WINDOW x max_piece characters, so the window
                 stays in proportion to the longest piece however long a stretch without such a boundary is.

The ids of a committed span depend on its characters alone. Spans of up to KEPT_CHARS characters are remembered in each worker, two generations of
CACHE spans; every span that isn't remembered goes through Stream.

What "best" means depends on the model's type:
  unigram  the greatest sum of scores; ties go to the longer last piece;
  BPE      the segmentation that the merges give. A sequence of pieces is that segmentation
           just when each two neighbours are that of their own text, so among the pieces that can end at a boundary
           one alone is compatible with the path behind it, and no scores are summed.
So ids are those of the library for either type (held against it in the tests). Characters without a piece become byte pieces, if the
model has them, or the unknown id.

Defined cases: a null or empty text has no ids; repeated rows are encoded each; an empty table gives an
empty result; other columns are ignored or passed on as each function says. A word mark that stands in a text decodes to a space.
"""

from __future__ import annotations

import hashlib
import re
import struct
from array import array
from collections.abc import Iterable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from tidemark.llm.base import small, table

MARK = "▁"
CACHE, KEPT_CHARS = 200_000, 48
BEGINNINGS = (9, 6, 4)
WINDOW, BLOCK, CLASSES = 4, 1 << 18, 4096
NORMAL, UNKNOWN, CONTROL, USER, UNUSED, BYTE = 1, 2, 3, 4, 5, 6
UNIGRAM, BPE = 1, 2


def _fields(raw: bytes) -> Iterator[tuple[int, object]]:
    """(number, value) of each field of a protocol buffer message."""
    at = 0

    def varint() -> int:
        nonlocal at
        value = shift = 0
        while True:
            b = raw[at]
            at += 1
            value |= (b & 127) << shift
            shift += 7
            if b < 128:
                return value

    while at < len(raw):
        key = varint()
        if key & 7 == 0:
            yield key >> 3, varint()
        elif key & 7 == 2:
            n = varint()
            yield key >> 3, raw[at : at + n]
            at += n
        else:
            n = {1: 8, 5: 4}[key & 7]
            yield key >> 3, struct.unpack("<d" if n == 8 else "<f", raw[at : at + n])[0]
            at += n


class Spans(dict):
    """Ids of committed spans as bytes of 32-bit numbers: those met lately, and the encoder for all others."""

    def __init__(self, own: Pieces):
        super().__init__()
        self.own, self.older = own, {}

    def __missing__(self, span: str) -> bytes:
        found = self.older.get(span)
        if found is None:
            ids, other, numbers = self.own.ids, self.own.piece_ids, array("i")
            for p in self.own.segments(span):
                if (n := ids.get(p)) is not None:
                    numbers.append(n)
                else:
                    numbers.extend(other(p))
            found = numbers.tobytes()
        if len(span) <= KEPT_CHARS:
            if len(self) >= CACHE:
                self.older = dict(self)
                self.clear()
            self[span] = found
        return found


class Stream:
    """The window over a stream of characters: its text, and of each boundary in it the best segmentation's last piece and score.

    The window begins at a committed boundary, whose last piece is kept to judge the one after it."""

    def __init__(self, own: Pieces):
        self.own, self.text, self.last, self.best = own, "", [""], [0.0]
        self.grow = self.merges if own.type == BPE else self.sums

    def merges(self, first: int, beginning: bool) -> None:
        own, text, last = self.own, self.text, self.last
        known, joined, ends, n = own.own, own.joined, own.ends, len(text)
        if beginning and n > 3:
            for k in BEGINNINGS:
                if k <= n and (found := own.beginnings.get(text[:k])):
                    last += found
                    first = k + 1
                    break
        for i in range(first, n + 1):
            for k in ends.get(text[i - 2 : i], ()) if i > 1 else ():
                j = i - k
                if j >= 0:
                    p, before = known.get(text[j:i]), last[j]
                    if p is not None:
                        if not before:
                            break
                        ok = joined.get((before, p))
                        if own.compatible(before, p) if ok is None else ok:
                            break
            else:
                p = text[i - 1]
            last.append(p)
        if beginning:
            for k in BEGINNINGS:
                if first <= k <= n:
                    if len(own.beginnings) >= CACHE // 4:
                        own.beginnings.clear()
                    own.beginnings[text[:k]] = last[1 : k + 1]

    def sums(self, first: int, beginning: bool) -> None:
        own, text, last, best = self.own, self.text, self.last, self.best
        for i in range(first, len(text) + 1):
            top = piece = None
            for n in (*(own.ends.get(text[i - 2 : i], ()) if i > 1 else ()), 1):
                if n <= i:
                    p = text[i - n : i]
                    k = own.ids.get(p)
                    score = own.scores[k] if k is not None else own.least if n == 1 else None
                    if score is not None and (top is None or best[i - n] + score > top):
                        top, piece = best[i - n] + score, p
            last.append(piece)
            best.append(top)

    def feed(self, chunk: str) -> list[str]:
        """Take up a chunk; the pieces that it commits."""
        first = len(self.text) + 1
        self.text += chunk
        self.grow(first, first == 1 and not self.last[0])
        most, n = self.own.max_piece, len(self.text)
        if n < WINDOW * most:
            return []
        alive = set(range(n - most + 1, n + 1))
        while len(alive) > 1:
            far = max(alive)
            alive.remove(far)
            alive.add(far - len(self.last[far]))
        at = alive.pop()
        out = self.path(at)
        if at:
            self.own.met += 1
            self.text, self.last, self.best = self.text[at:], self.last[at:], [x - self.best[at] for x in self.best[at:]]
        return out

    def path(self, at: int) -> list[str]:
        out = []
        while at:
            out.append(self.last[at])
            at -= len(self.last[at])
        return out[::-1]

    def rest(self) -> list[str]:
        return self.path(len(self.text))


class Pieces:
    """A parsed model: vocabulary, segmentation rule, encoder and decoder."""

    def __init__(self, raw: bytes):
        self.names, self.scores, self.kinds = [], [], []
        self.type, self.prefix, self.squeeze = UNIGRAM, True, True
        for n, value in _fields(raw):
            if n == 1:
                f = dict(_fields(value))
                self.names.append(f[1].decode())
                self.scores.append(f.get(2, 0.0))
                self.kinds.append(f.get(3, NORMAL))
            elif n == 2:
                self.type = dict(_fields(value)).get(3, UNIGRAM)
            elif n == 3:
                f = dict(_fields(value))
                self.prefix, self.squeeze = bool(f.get(3, 1)), bool(f.get(4, 1))
                if f.get(2):
                    raise ValueError("models with a normalisation table are not supported")
        if self.type not in (UNIGRAM, BPE) or USER in self.kinds or UNUSED in self.kinds:
            raise ValueError("only unigram and BPE models without user-defined or unused pieces are supported")
        # inside, a space stands for the word mark, which keeps most strings at a byte a character
        self.ids = {p.replace(MARK, " "): i for i, (p, k) in enumerate(zip(self.names, self.kinds, strict=True)) if k == NORMAL}
        self.own = {p: p for p in self.ids}  # so that what is remembered shares its strings
        self.max_piece = max(map(len, self.ids), default=1)
        self.bytes = [next((i for i, p in enumerate(self.names) if p == f"<0x{b:02X}>" and self.kinds[i] == BYTE), None) for b in range(256)]
        self.unknown = next((i for i, k in enumerate(self.kinds) if k == UNKNOWN), 0)
        self.least = min((self.scores[i] for i in self.ids.values()), default=0.0) - 10.0
        lengths: dict[str, set[int]] = {}
        for p in self.ids:
            if len(p) > 1:
                lengths.setdefault(p[-2:], set()).add(len(p))
        self.ends = {e: tuple(sorted(n, reverse=True)) for e, n in lengths.items()}  # of pieces with these last two characters
        self.joined: dict[tuple[str, str], bool] = {}
        self.beginnings: dict[str, list[str]] = {}  # last pieces at the boundaries of spans' beginnings, which many spans share
        self.spans = Spans(self)
        self.met = 0  # windows committed because their paths met
        self._classes()

    def _classes(self) -> None:
        """A class for each character that stands beside another in a piece, and which classes do so.

        Beyond CLASSES the characters share the last one, which only leaves some boundaries to the paths."""
        sides = {ab for p in self.ids for ab in zip(p, p[1:])}
        found = sorted({c for ab in sides for c in ab})
        k = min(len(found), CLASSES) + 1
        self.kind = np.zeros(0x110000, dtype=np.uint16)
        for i, c in enumerate(found):
            self.kind[ord(c)] = min(i + 1, k - 1)
        self.beside, self.n_kinds = np.zeros(k * k, dtype=bool), k
        for a, b in sides:
            self.beside[int(self.kind[ord(a)]) * k + int(self.kind[ord(b)])] = True

    def merged(self, text: str) -> list[str]:
        """A short text after all merges: best score first, then the leftmost."""
        parts = list(text)
        while len(parts) > 1:
            best, at = None, -1
            for i in range(len(parts) - 1):
                n = self.ids.get(parts[i] + parts[i + 1])
                if n is not None and (best is None or self.scores[n] > best):
                    best, at = self.scores[n], i
            if best is None:
                break
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
        return parts

    def compatible(self, a: str, b: str) -> bool:
        """Whether a then b is what the merges make of their text."""
        ok = self.joined.get((a, b))
        if ok is None:
            if len(self.joined) >= 2 * CACHE:
                self.joined.clear()
            ok = self.joined[a, b] = self.merged(a + b) == [a, b]
        return ok

    def piece_ids(self, piece: str) -> list[int]:
        n = self.ids.get(piece)
        if n is not None:
            return [n]
        own = [self.bytes[b] for b in piece.replace(" ", MARK).encode("utf-8", "surrogatepass")]
        return [self.unknown] if None in own else own

    def segments(self, chunks: str | Iterable[str]) -> Iterator[str]:
        """Pieces of a stream of text, each as soon as no later character can change it."""
        stream, step = Stream(self), WINDOW * self.max_piece
        for chunk in (chunks,) if isinstance(chunks, str) else chunks:
            for i in range(0, len(chunk), step):
                yield from stream.feed(chunk[i : i + step])
        yield from stream.rest()

    def committed(self, text: str) -> Iterator[list[str]]:
        """The spans between boundaries that no piece can step over, a list for each block of a text."""
        start, n = 0, len(text)
        for a in range(0, n, BLOCK):
            part = text[a : a + BLOCK + 1]
            kinds = self.kind[np.frombuffer(part.encode("utf-32-le", "surrogatepass"), dtype=np.uint32)].astype(np.int64)
            ends = (np.flatnonzero(~self.beside[kinds[:-1] * self.n_kinds + kinds[1:]]) + (a + 1)).tolist()
            if a + BLOCK >= n:
                ends.append(n)
            if ends:
                yield [text[i:j] for i, j in zip([start, *ends], ends)]
                start = ends[-1]

    def normal(self, text: str) -> str:
        if self.squeeze:
            text = re.sub(" +", " ", text).strip(" ")
        return (" " if self.prefix and text else "") + text.replace(MARK, " ")

    def encode(self, text: str | None) -> array:
        out = array("i")
        for spans in self.committed(self.normal(text or "")):
            out.frombytes(b"".join(map(self.spans.__getitem__, spans)))
        return out

    def decode(self, ids: Iterable[int]) -> str:
        out, held = [], bytearray()
        for n in ids:
            kind = self.kinds[n]
            if kind == BYTE:
                held.append(int(self.names[n][3:5], 16))
                continue
            if held:
                out.append(held.decode("utf-8", "replace"))
                held.clear()
            if kind == NORMAL:
                out.append(self.names[n])
            elif kind == UNKNOWN:
                out.append(" ⁇ ")
        if held:
            out.append(held.decode("utf-8", "replace"))
        text = "".join(out).replace(MARK, " ")
        return text[1:] if self.prefix and text.startswith(" ") else text


def _numbers(ids: array) -> np.ndarray:
    return np.frombuffer(ids, dtype=np.int32) if ids else np.empty(0, dtype=np.int32)


@lru_cache(maxsize=4)
def load(path: str) -> Pieces:
    with open(path, "rb") as f:
        return Pieces(f.read())


def encode(docs: DataFrame, path: str, check: bool = False) -> DataFrame:
    """All columns of docs (but clashing ones), ids and n_ids. path: a model file that every machine has.

    check: decode the ids as well, and add decoded_sha256 and whether that is the text (round_trip)."""
    added = ("ids", "n_ids", "decoded_sha256", "round_trip") if check else ("ids", "n_ids")
    keep = [c for c in docs.columns if c not in added]

    def made(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = load(path)
        for b in small(batches):
            found, digests, same = [], [], []
            for t in b.column("text"):
                text = t.as_py() or ""
                ids = own.encode(text)
                found.append(_numbers(ids))
                if check:
                    back = own.decode(ids)
                    digests.append(hashlib.sha256(back.encode("utf-8", "surrogatepass")).hexdigest())
                    same.append(back == text.replace(MARK, " "))
            checks = [pa.array(digests, pa.string()), pa.array(same, pa.bool_())] if check else []
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(found, pa.list_(pa.int32())), pa.array([len(x) for x in found], pa.int64()), *checks], [*b.schema.names, *added])

    types = (T.ArrayType(T.IntegerType()), T.LongType(), T.StringType(), T.BooleanType())
    schema = T.StructType([*(f for f in docs.schema.fields if f.name in keep), *(T.StructField(n, t) for n, t in zip(added, types, strict=False))])
    return docs.select(*keep).mapInArrow(made, schema)


def decode(coded: DataFrame, path: str) -> DataFrame:
    """doc_id and the text of its ids (null ids: empty)."""

    def made(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = load(path)
        for b in small(batches):
            yield pa.RecordBatch.from_arrays([b.column("doc_id").cast(pa.int64()), pa.array([own.decode(x.as_py() or ()) for x in b.column("ids")], pa.string())], ["doc_id", "text"])

    return coded.select("doc_id", "ids").mapInArrow(made, "doc_id long, text string")


def round_trips(docs: DataFrame, path: str) -> DataFrame:
    """Per row: doc_id, n_chars, n_ids, ids, digests of ids and decoded text, and whether that is the text."""

    def made(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = load(path)
        for b in small(batches):
            columns: list[list] = [[] for _ in range(6)]
            for t in b.column("text"):
                text = t.as_py() or ""
                ids = own.encode(text)
                back = own.decode(ids)
                row = (len(text), len(ids), _numbers(ids), hashlib.sha256(ids.tobytes()).hexdigest(), hashlib.sha256(back.encode("utf-8", "surrogatepass")).hexdigest(), back == text.replace(MARK, " "))
                for c, x in zip(columns, row, strict=True):
                    c.append(x)
            types = (pa.int64(), pa.int64(), pa.list_(pa.int32()), pa.string(), pa.string(), pa.bool_())
            yield pa.RecordBatch.from_arrays([b.column("doc_id").cast(pa.int64()), *(pa.array(c, t) for c, t in zip(columns, types, strict=True))], ["doc_id", "n_chars", "n_ids", "ids", "ids_sha256", "decoded_sha256", "round_trip"])

    return docs.select("doc_id", "text").mapInArrow(made, "doc_id long, n_chars long, n_ids long, ids array<int>, ids_sha256 string, decoded_sha256 string, round_trip boolean")


def op4_sentencepiece(spark, sf_dir):
    from tidemark import _tokenizer_assets

    return round_trips(table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"))
