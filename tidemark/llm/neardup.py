"""Near-duplicate groups: a multi-index Hamming join of MinHash signatures, links confirmed on full sets.

1. Every text becomes its set of word shingles. Texts with equal sets form one class (a
   digest of the set, pre-aggregated), so copies are never paired.
2. A class has a signature of CHUNKS x ROWS symbols, each the low BITS bits of a MinHash minimum; the distance of two signatures is the
   number of symbols that differ. By the pigeonhole principle, two signatures at most RADIUS apart agree, up to an allowed
   number of errors, in one of the chunks: RADIUS + 1 - CHUNKS chunks are allowed one error, the others none. A
   chunk with e errors is entered once for each choice of e symbols left out. So all pairs within the radius
   meet in a bucket, and pairs beyond it often do: with the defaults a pair of Jaccard likeness 0.80 meets nowhere with a chance of
   1.4e-4, one of 0.85 of 5e-6 and one of 0.9 of less than 1e-7. Pairs that meet but lie more than FAR apart are dropped (0.80: 1e-6).
3. Buckets of one class go. Members that need no comparing with each other share a label: those whose largest bucket is the same other one, where
   they are compared. A bucket of one label goes; else the members outside its commonest label are paired with all its members, in blocks of BLOCK;
   nothing is capped. Signatures are compared first, and only classes connected by pairs that are near enough go on, as one group; groups with the same
   members are one.
4. Full sets are made for these classes alone. A task has the sets of a group and finds all its true links exactly,
   but reports, for each part of it that they connect, one link per member.
5. Connected components by alternating large-star and small-star steps, each written to the
   checkpoint folder; a node's least neighbour comes through salted minima, so the centre of a star is no hot key.
   Links and labels never come to the driver, only whether something changed.

Work within one bucket grows with the square of its different member sets, in tasks of at most 2 x BLOCK members; exact copies do not count, and
buckets that others contain cost nothing. Texts are shuffled once to make sets, and once more by deduplicate(); shuffle files go when a step ends.

Defined cases: a null text or one without words has an empty set, links with nothing and is kept;
of documents with null doc_id the component is the smallest id that is not null; repeated
rows share a class (and are all "kept" if theirs is the smallest id); an empty table gives an empty result; other columns
are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from functools import lru_cache
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tidemark.llm.base import cut, small, table, tidy
from tidemark.llm.shingles import SHINGLE, mix, shingle_set

CHUNKS, ROWS, BITS, RADIUS, FAR = 20, 5, 16, 20, 40
BLOCK = 128
SALTS = 16
PERCENT = 85


def _seeds(n: int) -> np.ndarray:
    return mix(np.arange(1, n + 1, dtype=np.uint64) * np.uint64(0xD6E8FEB86659FD93))


def signature(shingles: np.ndarray, symbols: int = CHUNKS * ROWS) -> np.ndarray:
    """Per symbol BITS bits of the least scrambled shingle; bounded memory for large sets."""
    seeds = _seeds(symbols)
    odd = (seeds | np.uint64(1))[:, None]
    best = np.full(symbols, np.iinfo(np.uint64).max, dtype=np.uint64)
    for i in range(0, len(shingles), 4096):
        part = (shingles[None, i : i + 4096] ^ seeds[:, None]) * odd
        part ^= part >> np.uint64(29)
        part *= np.uint64(0xBF58476D1CE4E5B9)
        np.minimum(best, part.min(axis=1), out=best)
    return (mix(best) & np.uint64((1 << BITS) - 1)).astype(np.uint16)


def chunk_errors(chunks: int = CHUNKS, radius: int = RADIUS) -> list[int]:
    """Errors allowed in each chunk so that sum(e + 1) > radius."""
    base, more = divmod(radius + 1, chunks)
    return [base - 1 + (i < more) for i in range(chunks)]


@lru_cache
def _key_plan(chunks: int, rows: int, radius: int) -> list[tuple[np.ndarray, np.ndarray]]:
    """(labels, places of the symbols that stay) of all keys, by how many stay."""
    by: dict[int, list[tuple[int, list[int]]]] = {}
    for c, e in enumerate(chunk_errors(chunks, radius)):
        if e >= 0:
            for n, kept in enumerate(combinations(range(rows), rows - e)):
                by.setdefault(rows - e, []).append((c * 1000 + n, [c * rows + i for i in kept]))
    return [(np.array([label for label, _ in x], dtype=np.uint64), np.array([at for _, at in x])) for x in by.values()]


def chunk_keys(sigs: np.ndarray, chunks: int = CHUNKS, radius: int = RADIUS) -> np.ndarray:
    """Of each signature (a row), one key for each chunk and choice of symbols left out; chunks with e < 0 have none."""
    out = []
    for labels, at in _key_plan(chunks, sigs.shape[1] // chunks, radius):
        k = np.broadcast_to(labels, (len(sigs), len(labels)))
        for i in range(at.shape[1]):
            k = mix(k * np.uint64(0x9E3779B97F4A7C15) + sigs[:, at[:, i]].astype(np.uint64))
        out.append(k)
    return np.concatenate(out, axis=1)


def _set_digest(s: np.ndarray) -> bytes:
    return hashlib.blake2b(s.tobytes(), digest_size=16).digest()


def signatures(docs: DataFrame, size: int = SHINGLE, symbols: int = CHUNKS * ROWS) -> DataFrame:
    """Per row: doc_id, n_shingles, cls (digest of the set, null if empty), sig (its symbols)."""

    def signed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in small(batches):
            n, cls, sigs = [], [], []
            for text in b.column("text"):
                s = shingle_set(text.as_py(), size)
                n.append(len(s))
                cls.append(_set_digest(s) if len(s) else None)
                sigs.append(signature(s, symbols).tobytes() if len(s) else None)
            yield pa.RecordBatch.from_arrays([b.column("doc_id").cast(pa.int64()), pa.array(n, pa.int64()), pa.array(cls, pa.binary()), pa.array(sigs, pa.binary())], ["doc_id", "n_shingles", "cls", "sig"])

    return docs.select("doc_id", "text").mapInArrow(signed, "doc_id long, n_shingles long, cls binary, sig binary")


def _symbols(sigs: list[bytes]) -> np.ndarray:
    return np.frombuffer(b"".join(sigs), dtype=np.uint16).reshape(len(sigs), -1)


def entries(classes: DataFrame, chunks: int = CHUNKS, radius: int = RADIUS) -> DataFrame:
    """(tag, key): each class in all its buckets."""

    def keyed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in small(batches):
            if b.num_rows:
                keys = chunk_keys(_symbols(b.column("sig").to_pylist()), chunks, radius).view(np.int64)
                flat = pa.ListArray.from_arrays(pa.array(np.arange(0, keys.size + 1, keys.shape[1], dtype=np.int32)), pa.array(keys.ravel()))
                yield pa.RecordBatch.from_arrays([b.column("tag"), flat], ["tag", "keys"])

    made = classes.select("tag", "sig").mapInArrow(keyed, "tag long, keys array<long>")
    return made.select("tag", F.explode(F.array_distinct("keys")).alias("key"))


def _sets(docs: DataFrame, size: int) -> DataFrame:
    def made(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in small(batches):
            made_of = [(c, shingle_set(t.as_py(), size)) for c, t in zip(b.column("cls").to_pylist(), b.column("text"), strict=True)]
            own = [(c, s.tobytes()) for c, s in made_of if _set_digest(s) == c]
            yield pa.RecordBatch.from_arrays([pa.array([c for c, _ in own], pa.binary()), pa.array([s for _, s in own], pa.binary())], ["cls", "shingles"])

    return docs.select("cls", "text").mapInArrow(made, "cls binary, shingles binary")


def groups(near: np.ndarray) -> np.ndarray:
    """For each node of a symmetric matrix of links the first node of its connected group."""
    m = len(near)
    root, seen = np.arange(m), np.zeros(m, dtype=bool)
    for i in range(m):
        if not seen[i]:
            group = front = near[i] & ~seen
            group[i] = True
            while front.any():
                front = near[front].any(axis=0) & ~group & ~seen
                group = group | front
            seen |= group
            root[group] = i
    return root


def close(symbols: np.ndarray, far: int = FAR) -> np.ndarray:
    """Which signatures (rows) are at most far apart."""
    apart = np.zeros((len(symbols),) * 2, dtype=np.uint16)
    for column in symbols.T:
        apart += column[:, None] != column[None, :]
    return apart <= far


def linked(sets: list[np.ndarray], percent: int = PERCENT) -> np.ndarray:
    """For each set the index of the first one of its connected group, by exact likeness."""
    m = len(sets)
    sizes = np.array([len(s) for s in sets], dtype=np.int64)
    if m == 2:
        both = np.intersect1d(*sets, assume_unique=True).size
        return np.array([0, 0 if 100 * both >= percent * (sizes.sum() - both) else 1])
    member = np.repeat(np.arange(m), sizes)
    values, inverse, count = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    shared = count[inverse] > 1
    member, inverse = member[shared], inverse[shared]
    order = np.argsort(inverse, kind="stable")
    member, inverse = member[order], inverse[order]
    _, inverse = np.unique(inverse, return_inverse=True)
    both = np.zeros((m, m), dtype=np.float32)
    step, total = max(256, (1 << 22) // m), int(inverse[-1]) + 1 if len(inverse) else 0
    edges = np.searchsorted(inverse, np.arange(0, total + step, step))
    for i in range(len(edges) - 1):
        a, b = edges[i], edges[i + 1]
        part = np.zeros((m, step), dtype=np.float32)
        part[member[a:b], inverse[a:b] - i * step] = 1
        both += part @ part.T
    both = both.astype(np.int64)
    return groups(100 * both >= percent * (sizes[:, None] + sizes[None, :] - both))


def _by_job(rows: DataFrame, value: str, each, schema: str) -> DataFrame:
    """each(names, values) of all rows (job, cls, value) of a job, a class once; it gives rows of the schema's two columns."""
    names = [x.split()[0] for x in schema.split(", ")]

    def batch(out: list[tuple]) -> pa.RecordBatch:
        types = [pa.int64() if x.endswith("long") else pa.binary() for x in schema.split(", ")]
        return pa.RecordBatch.from_arrays([pa.array([x[i] for x in out], t) for i, t in enumerate(types)], names)

    def made(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        job, own, out = None, {}, []
        for b in small(batches):
            for j, c, v in zip(b.column("job").to_pylist(), b.column("cls").to_pylist(), b.column(value).to_pylist(), strict=True):
                if j != job and own:
                    out += each(list(own), list(own.values())) if len(own) > 1 else ()
                    own = {}
                job = j
                own[c] = v
            if len(out) > 10_000:
                yield batch(out)
                out = []
        if len(own) > 1:
            out += each(list(own), list(own.values()))
        yield batch(out)

    return rows.select("job", "cls", value).repartition("job").sortWithinPartitions("job", "cls").mapInArrow(made, schema)


def jobs(own: DataFrame, block: int = BLOCK) -> DataFrame:
    """(tag, job): what is to be compared of buckets (key, tag, label) with members of different label: all pairs of different label are in some job."""
    kinds = own.groupBy("key", "label").agg(F.count("*").alias("k"))
    buckets = kinds.groupBy("key").agg(F.sum("k").alias("members"), F.count("*").alias("parts"), F.max(F.struct("k", "label")).alias("top")).where("parts > 1")
    blocks = lambda n: F.ceil(n / block).cast("int")
    rest = F.col("members") - F.col("top.k")
    buckets = buckets.select("key", F.col("top.label").alias("top"), (rest * 2 > F.col("members")).alias("mixed"), blocks(F.col("members")).alias("n"), blocks(rest).alias("n_rest"))
    own = own.join(buckets, "key").withColumn("at", F.pmod("tag", F.col("n")).cast("int"))
    outside = F.pmod(F.xxhash64("tag"), F.col("n_rest")).cast("int")
    each = lambda n: F.sequence(F.lit(0), n - 1)
    two = F.transform(each(F.col("n")), lambda j: F.xxhash64("key", F.least(j, F.col("at")), F.greatest(j, F.col("at"))))
    every = F.transform(each(F.col("n_rest")), lambda i: F.xxhash64("key", i, F.col("at")))
    more = F.when(F.col("label") != F.col("top"), F.transform(each(F.col("n")), lambda j: F.xxhash64("key", outside, j))).otherwise(F.array().cast("array<long>"))
    found = F.when(F.col("n") == 1, F.array("key")).when(F.col("mixed"), two).otherwise(F.array_distinct(F.concat(every, more)))
    return own.select("tag", F.explode(found).alias("job"))


def candidates(own: DataFrame, classes: DataFrame, far: int = FAR, block: int = BLOCK) -> DataFrame:
    """(job, cls): groups of classes that pairs of signatures at most far apart connect.

    own: (key, tag, label), buckets' members; classes: (cls, tag, sig)."""
    rows = jobs(own, block).join(classes.select("tag", "cls", "sig"), "tag")

    def near(names: list[bytes], sigs: list[bytes]) -> Iterator[tuple[int, bytes]]:
        root = groups(close(_symbols(sigs), far))
        for i in np.unique(root[root != np.arange(len(root))]):
            found = [names[k] for k in np.flatnonzero(root == i)]
            job = int.from_bytes(hashlib.blake2b(b"".join(found), digest_size=8).digest(), "little", signed=True)
            for c in found:
                yield job, c

    return _by_job(rows, "sig", near, "job long, cls binary").distinct()


def _true_links(docs: DataFrame, classes: DataFrame, wanted: DataFrame, size: int, percent: int) -> DataFrame:
    """Links (a, b) that connect what true links connect in the groups (job, cls)."""
    texts = docs.select(F.col("doc_id").alias("rep"), "text")
    reps = classes.select("cls", "rep").join(wanted.select("cls").distinct(), "cls", "left_semi")
    # of texts that share a doc_id, _sets() keeps those that have the class's digest
    sets = _sets(texts.join(reps, texts["rep"].eqNullSafe(reps["rep"])).select("cls", "text"), size)

    def true(names: list[bytes], sets: list[bytes]) -> Iterator[tuple[bytes, bytes]]:
        root = linked([np.frombuffer(s, dtype=np.uint64) for s in sets], percent)
        for i in np.flatnonzero(root != np.arange(len(names))):
            yield names[i], names[root[i]]

    return _by_job(wanted.join(sets, "cls"), "shingles", true, "a binary, b binary").distinct()


def links(docs: DataFrame, sig: DataFrame, size: int = SHINGLE, percent: int = PERCENT, block: int = BLOCK) -> DataFrame:
    """Links (a, b) between classes that connect just what true links connect. sig: as signatures() gives it."""
    classes = cut(sig.where(F.col("cls").isNotNull()).groupBy("cls").agg(F.first("sig").alias("sig"), F.min("doc_id").alias("rep")).withColumn("tag", F.xxhash64("cls")))
    own = entries(classes)
    own = cut(own.join(own.groupBy("key").agg(F.count("*").alias("members")).where("members > 1"), "key"))
    largest = own.groupBy("tag").agg(F.max(F.struct("members", "key")).alias("most"))
    label = F.when(F.col("most.key") != F.col("key"), F.col("most.key")).otherwise(F.col("tag")).alias("label")
    wanted = cut(candidates(own.join(largest, "tag").select("key", "tag", label), classes, FAR, block))
    return _true_links(docs, classes, wanted, size, percent)


def with_least(df: DataFrame, at: str, of: str, salt: str, name: str) -> DataFrame:
    """df with name: the least `of` among the rows with the same `at`. Rows are dealt out by `at` and SALTS values of the hash of `salt`,
    and only a minimum for each of these by `at` alone."""
    df = df.withColumn("_salt", F.pmod(F.xxhash64(salt), F.lit(SALTS)))
    part = df.groupBy(at, "_salt").agg(F.min(of).alias("_least"))
    least = part.groupBy(at).agg(F.min("_least").alias(name))
    return df.join(part.select(at, "_salt").join(least, at), [at, "_salt"]).drop("_salt")


def components(edges: DataFrame) -> DataFrame:
    """(node, root) for each node of edges (a, b): root is its component's least node."""
    edges = cut(edges.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).where("a != b").distinct())
    while True:
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        large = with_least(both, "a", "b", "b", "m").where("b > a").select(F.least("a", "m").alias("a"), "b").where("a != b").distinct()
        small = with_least(large, "b", "a", "a", "m")
        new = small.select(F.col("m").alias("a"), "b").unionByName(small.select(F.col("m").alias("a"), F.col("a").alias("b"))).where("a != b").distinct()
        new = cut(new)
        with tidy(edges.sparkSession):
            changed = new.exceptAll(edges).limit(1).count() or edges.exceptAll(new).limit(1).count()
        edges = new
        if not changed:
            return edges.select(F.col("b").alias("node"), F.col("a").alias("root"))


def near_duplicates(docs: DataFrame, size: int = SHINGLE, percent: int = PERCENT, block: int = BLOCK) -> DataFrame:
    """Per document row: doc_id, n_shingles, component_id, kept."""
    sig = cut(signatures(docs, size))
    roots = components(links(docs, sig, size, percent, block))
    classes = sig.where(F.col("cls").isNotNull()).groupBy("cls").agg(F.min("doc_id").alias("least"))
    named = classes.join(roots, classes["cls"] == roots["node"], "left").select("cls", "least", F.coalesce("root", "cls").alias("root"))
    named = with_least(named, "root", "least", "cls", "component_id").select(F.col("cls").alias("_cls"), "component_id")
    out = sig.drop("sig").join(named, sig["cls"] == named["_cls"], "left")
    out = out.select("doc_id", "n_shingles", F.when(F.col("cls").isNull(), F.col("doc_id")).otherwise(F.col("component_id")).alias("component_id"))
    return out.withColumn("kept", F.col("doc_id").eqNullSafe(F.col("component_id")))


def deduplicate(docs: DataFrame, size: int = SHINGLE, percent: int = PERCENT) -> DataFrame:
    """docs with one row of each group: the smallest doc_id's, and of its repeated rows the first by text."""
    names = docs.columns
    kept = cut(near_duplicates(docs, size, percent).where("kept").groupBy(F.col("doc_id").alias("_kept")).agg(F.count("*").alias("_rows")))
    out = docs.join(kept.select("_kept"), docs["doc_id"].eqNullSafe(kept["_kept"]), "left_semi")
    if not kept.where("_rows > 1").limit(1).count():
        return out
    # only where rows share a doc_id is a choice among them, and so another shuffle, needed
    again = Window.partitionBy("doc_id", "_th").orderBy(F.xxhash64(*names))
    return out.withColumn("_th", F.xxhash64("text")).withColumn("_n", F.row_number().over(again)).where("_n = 1").select(*names)


def op10_near_duplicates(spark, sf_dir):
    return near_duplicates(table(spark, sf_dir, "documents"))


OP10_SQL = rf"""
WITH RECURSIVE low AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
sh AS (SELECT DISTINCT doc_id, w[i + 1 : i + {SHINGLE}] AS s FROM (SELECT doc_id, w, unnest(range(0, greatest(len(w) - {SHINGLE}, 0) + 1)) AS i FROM low WHERE len(w) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM sh GROUP BY doc_id),
shared AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM sh a JOIN sh b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY 1, 2),
link AS (SELECT a, b FROM shared JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * c >= {PERCENT} * (x.n + y.n - c)),
edge AS (SELECT a, b FROM link UNION SELECT b, a FROM link),
reach(d, r) AS (SELECT doc_id, doc_id FROM documents UNION SELECT reach.d, edge.b FROM reach JOIN edge ON reach.r = edge.a),
comp AS (SELECT d, min(r) AS component_id FROM reach GROUP BY d)
SELECT doc_id, CAST(coalesce(n.n, 0) AS BIGINT) AS n_shingles, component_id, doc_id = component_id AS kept
FROM low LEFT JOIN n USING (doc_id) JOIN comp ON comp.d = doc_id
"""
