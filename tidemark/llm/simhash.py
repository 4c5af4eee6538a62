"""Document fingerprints: 128-bit SimHash and an exact Hamming search over it.

Terms are runs of SHINGLE words (ASCII white space divides words, A-Z is lower-cased);
a shorter text, if it has words, is one term. Each occurrence of a term votes, so a
term weighs as often as it occurs. Votes are summed three to a long, 21 bits each, per
block of 2**20 terms, so one generated loop serves 128 bits and no text is too long.

The neighbour of a document is the next one by doc_id (null ids first, ties by text).
Documents are dealt to ranges of ids; the first ones of a range also go to the range
before, so a neighbour needs no window over all rows and results do not depend on
where the ranges lie.

The search takes different fingerprints only: equal ones are counted before anything is
looked up, so a large group of copies is one fingerprint on either side.

Defined cases: a null text is the empty text; it has no terms and fingerprint zero;
a lone document is its own neighbour; repeated rows each count as a document, also as
each other's neighbours in the search; a null doc_id is never a query; an empty table gives an
empty result; other columns are ignored.
"""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tidemark.llm.base import ascii_lower, cut, matches, partitions, table, window_hash

SHINGLE = 5
BITS = 128
RADIUS = 3
#: Documents whose id this divides are the queries of the registered search.
EVERY = 50
#: Shares that the rows of one fingerprint are dealt to when counts are joined back.
SALTS = 32
WORD = r"[^\x20\x09-\x0D]+"
_FIELD = 21
_BLOCK = 20
_LANES = 22
_ONES = (1 << 42) | (1 << 21) | 1
_LEAST = -(1 << 63)


def _lane(h: Column, i: int) -> Column:
    """Bits i, i + 21 and i + 42 of a hash, or bit 63, as one long to be summed."""
    if i == _LANES - 1:
        return F.shiftrightunsigned(h, 63)
    return F.shiftrightunsigned(h, i).bitwiseAND(F.lit(_ONES))


def _votes(df: DataFrame, key: list[str], text: str) -> DataFrame:
    """Per key, which hashed halves (hi, lo) of the fingerprint of each text."""
    terms = df.select(*key, matches(ascii_lower(F.col(text)), WORD).alias("w"))
    last = F.size("w") - SHINGLE
    at = terms.select(*key, "w", F.explode(F.when(F.size("w") == 0, F.array(F.lit(-1))).otherwise(F.sequence(F.lit(0), F.greatest(last, F.lit(0))))).alias("at"))
    h = at.select(*key, "at", window_hash(F.col("w"), F.col("at"), SHINGLE).alias("h")).withColumn("g", F.xxhash64("h"))
    some = F.col("at") >= 0
    sums = [F.sum(F.when(some, _lane(F.col(x), i)).otherwise(0)).alias(f"{x}{i}") for x in "hg" for i in range(_LANES)]
    blocks = h.groupBy(*key, F.shiftright(F.col("at"), _BLOCK).alias("block")).agg(F.count(F.when(some, 1)).alias("n"), *sums)
    packed = blocks.select(*key, "n", F.array(*[f"{x}{i}" for x in "hg" for i in range(_LANES)]).alias("v"))
    return packed


def _ones(blocks: Column) -> Column:
    """How many terms of a text's blocks vote for each of the 128 bits."""
    lane = F.array(*[F.lit(half * _LANES + (_LANES - 1 if i == 63 else i % _FIELD)) for half in (0, 1) for i in range(64)])
    shift = F.array(*[F.lit(0 if i == 63 else _FIELD * (i // _FIELD)) for _ in (0, 1) for i in range(64)])
    field = lambda b, i: F.call_function("shiftright", F.get(b["v"], F.get(lane, i)), F.get(shift, i)).bitwiseAND(F.lit((1 << _FIELD) - 1))
    return F.transform(F.sequence(F.lit(0), F.lit(BITS - 1)), lambda i: F.aggregate(blocks, F.lit(0).cast("long"), lambda a, b: a + field(b, i)))


def _terms(blocks: Column) -> Column:
    return F.aggregate(blocks, F.lit(0).cast("long"), lambda a, b: a + b["n"])


def _half(ones: Column, terms: Column, first: int) -> Column:
    """64 majority bits, from place `first` of the votes."""
    bit = lambda i: F.when(F.get(ones, i + first) * 2 > terms, F.call_function("shiftleft", F.lit(1).cast("long"), i)).otherwise(F.lit(0).cast("long"))
    return F.aggregate(F.sequence(F.lit(0), F.lit(63)), F.lit(0).cast("long"), lambda a, i: a.bitwiseOR(bit(i)))


def simhash(df: DataFrame, key: list[str], text: str = "text") -> DataFrame:
    """One row per key (which must tell rows apart): key, hi, lo, fingerprint."""
    packed = _votes(df, key, text)
    per = packed.groupBy(*key).agg(F.collect_list(F.struct("n", "v")).alias("b"))
    per = per.select(*key, _ones(F.col("b")).alias("o"), _terms(F.col("b")).alias("n"))
    halves = per.select(*key, _half(F.col("o"), F.col("n"), 0).alias("hi"), _half(F.col("o"), F.col("n"), 64).alias("lo"))
    return halves.withColumn("fingerprint", as_text(F.col("hi"), F.col("lo")))


def as_text(hi: Column, lo: Column) -> Column:
    return F.lower(F.concat(F.lpad(F.hex(hi), 16, "0"), F.lpad(F.hex(lo), 16, "0")))


def likeness(hi: Column, lo: Column, hi2: Column, lo2: Column) -> Column:
    """Share of equal bits."""
    return F.lit(1.0) - (F.bit_count(hi.bitwiseXOR(hi2)) + F.bit_count(lo.bitwiseXOR(lo2))) / F.lit(float(BITS))


def _ranges(docs: DataFrame) -> list[int]:
    """First ids of ranges with about equally many rows; at most two per shuffle partition."""
    n = 2 * partitions(docs.sparkSession)
    row = docs.select(F.min("oid").alias("least"), F.percentile_approx("oid", [i / n for i in range(1, n)], 10 * n).alias("cuts")).first()
    return [] if row["least"] is None else sorted({row["least"], *row["cuts"]})


def _range_of(oid: Column, firsts: list[int]) -> Column:
    """Index of the last range that starts at or before an id: two short scans."""
    step = max(1, round(len(firsts) ** 0.5))
    rows = [firsts[i : i + step] for i in range(0, len(firsts), step)]
    heads = F.array(*[F.lit(r[0]).cast("long") for r in rows])
    table_ = F.array(*[F.array(*[F.lit(x).cast("long") for x in r]) for r in rows])
    row = F.size(F.filter(heads, lambda x: x <= oid)) - 1
    return row * step + F.size(F.filter(F.get(table_, row), lambda x: x <= oid)) - 1


def with_next(docs: DataFrame) -> DataFrame:
    """Rows (range, place, halo, doc_id, text, next_text); halo rows only serve as neighbours."""
    rows = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"), F.coalesce(F.col("doc_id"), F.lit(_LEAST)).alias("oid"))
    firsts = _ranges(rows)
    if not firsts:
        return rows.select(F.lit(0).alias("range"), F.lit(0).alias("place"), F.lit(False).alias("halo"), "doc_id", "text", F.col("text").alias("next_text"))
    at = _range_of(F.col("oid"), firsts)
    lead_in = F.array_contains(F.array(*[F.lit(x).cast("long") for x in firsts]), F.col("oid"))
    rows = rows.withColumn("r", at)
    copies = F.when(lead_in, F.array(F.struct(F.col("r").alias("range"), F.lit(0).alias("late")), F.struct(F.when(F.col("r") == 0, len(firsts) - 1).otherwise(F.col("r") - 1).alias("range"), F.lit(1).alias("late"))))
    copies = copies.otherwise(F.array(F.struct(F.col("r").alias("range"), F.lit(0).alias("late"))))
    dealt = rows.select("doc_id", "text", "oid", F.inline(copies)).withColumn("th", F.xxhash64("text"))
    order = Window.partitionBy("range").orderBy("late", "oid", "th")
    out = dealt.select("range", F.row_number().over(order).alias("place"), (F.col("late") == 1).alias("halo"), "doc_id", "text", F.lead("text").over(order).alias("next_text"), F.lag("late").over(order).alias("prior"))
    return out.where(~F.col("halo") | (F.col("prior") == 0)).drop("prior")


def fingerprints(docs: DataFrame) -> DataFrame:
    """Per document row: its fingerprint, that of its edited text, and likenesses."""
    return _marked(docs).drop("hi", "lo")


def _marked(docs: DataFrame) -> DataFrame:
    """What fingerprints() gives, and the fingerprint's halves hi and lo."""
    rows = with_next(docs)
    n = F.char_length("text")
    half = F.floor(n / 2).cast("int")
    edited = F.concat(F.left(F.col("text"), n - half), F.left(F.coalesce(F.col("next_text"), F.lit("")), half))
    rows = rows.select("range", "place", "halo", "doc_id", n.cast("long").alias("n_chars"), F.unhex(F.sha2(edited, 256)).alias("sha"), F.explode(F.array(F.struct(F.lit(0).alias("which"), F.col("text").alias("t")), F.struct(F.lit(1).alias("which"), edited.alias("t")))).alias("x"))
    rows = rows.where(~(F.col("halo") & (F.col("x.which") == 1))).select("range", "place", "halo", "doc_id", "n_chars", "sha", "x.which", "x.t")
    packed = _votes(rows, ["range", "place", "halo", "doc_id", "n_chars", "sha", "which"], "t")
    per = packed.groupBy("range", "place").agg(
        F.first("halo").alias("halo"), F.first("doc_id").alias("doc_id"), F.first("n_chars").alias("n_chars"), F.first("sha").alias("sha"),
        F.collect_list(F.struct("which", "n", "v")).alias("b"),
    )
    own, new = F.filter("b", lambda b: b["which"] == 0), F.filter("b", lambda b: b["which"] == 1)
    same = ["range", "place", "halo", "doc_id", "n_chars", "sha"]
    per = per.select(*same, own.alias("own"), new.alias("new"))
    per = per.select(*same, _ones(F.col("own")).alias("o"), _terms(F.col("own")).alias("n"), _ones(F.col("new")).alias("eo"), _terms(F.col("new")).alias("en"))
    per = per.select(*same, *[_half(F.col(o), F.col(n), first).alias(name) for o, n, first, name in (("o", "n", 0, "hi"), ("o", "n", 64, "lo"), ("eo", "en", 0, "ehi"), ("eo", "en", 64, "elo"))])
    order = Window.partitionBy("range").orderBy("place")
    per = per.withColumns({"nhi": F.lead("hi").over(order), "nlo": F.lead("lo").over(order)}).where(~F.col("halo"))
    return per.select(
        "doc_id", "n_chars", F.lower(F.hex("sha")).alias("edited_sha256"), as_text(F.col("hi"), F.col("lo")).alias("fingerprint"), as_text(F.col("ehi"), F.col("elo")).alias("edited_fingerprint"),
        likeness(F.col("hi"), F.col("lo"), F.col("ehi"), F.col("elo")).alias("near_edited"), likeness(F.col("hi"), F.col("lo"), F.col("nhi"), F.col("nlo")).alias("near_next"), "hi", "lo",
    )


def near_pairs(queries: DataFrame, corpus: DataFrame, radius: int = RADIUS, blocks: int | None = None) -> DataFrame:
    """All pairs (hi, lo, chi, clo, distance) of a query's and a corpus fingerprint at most radius bits apart, once each.

    queries and corpus: rows with hi and lo. The 128 bits are cut into blocks (radius + 2 unless
    told); radius of them can differ at most, so each choice of the others is one permuted table,
    looked up by its masked bits. Null fingerprints match nothing.
    """
    blocks = blocks or radius + 2
    if not 0 <= radius < blocks <= BITS:
        raise ValueError("0 <= radius < blocks <= 128")
    edges = [BITS * i // blocks for i in range(blocks + 1)]
    signed = lambda x: x - (1 << 64) if x >= 1 << 63 else x
    masks = [sum(((1 << edges[b + 1]) - 1) ^ ((1 << edges[b]) - 1) for b in kept) for kept in combinations(range(blocks), blocks - radius)]
    keys = F.array(*[F.xxhash64(F.lit(i), F.col("hi").bitwiseAND(F.lit(signed(m >> 64))), F.col("lo").bitwiseAND(F.lit(signed(m & ((1 << 64) - 1))))) for i, m in enumerate(masks)])
    different = lambda df: df.where(F.col("hi").isNotNull() & F.col("lo").isNotNull()).select("hi", "lo").distinct().select("hi", "lo", F.explode(keys).alias("k"))
    far = F.bit_count(F.col("hi").bitwiseXOR(F.col("chi"))) + F.bit_count(F.col("lo").bitwiseXOR(F.col("clo")))
    met = different(queries).join(different(corpus).withColumnsRenamed({"hi": "chi", "lo": "clo"}), "k")
    return met.withColumn("distance", far).where(F.col("distance") <= radius).select("hi", "lo", "chi", "clo", "distance").distinct()


def hamming_search(queries: DataFrame, corpus: DataFrame, radius: int = RADIUS, blocks: int | None = None) -> DataFrame:
    """All (query_id, id, distance) with fingerprints at most radius bits apart; queries and corpus: (id, hi, lo), ids unlike."""
    pairs = near_pairs(queries, corpus, radius, blocks).join(queries.select(F.col("id").alias("query_id"), "hi", "lo"), ["hi", "lo"])
    return pairs.join(corpus.select("id", F.col("hi").alias("chi"), F.col("lo").alias("clo")), ["chi", "clo"]).select("query_id", "id", "distance")


def hamming_counts(queries: DataFrame, corpus: DataFrame, radius: int = RADIUS, blocks: int | None = None) -> DataFrame:
    """Per different query fingerprint (hi, lo): n, the corpus rows at most radius bits from it. No pair of rows is made."""
    copies = corpus.groupBy(F.col("hi").alias("chi"), F.col("lo").alias("clo")).agg(F.count("*").alias("copies"))
    return near_pairs(queries, corpus, radius, blocks).join(copies, ["chi", "clo"]).groupBy("hi", "lo").agg(F.sum("copies").alias("n"))


def searched(docs: DataFrame, radius: int = RADIUS, every: int = EVERY) -> DataFrame:
    """fingerprints() and n_within: for documents whose id `every` divides, how many others have a fingerprint at most radius bits away; else null."""
    rows = cut(_marked(docs))
    is_query = F.coalesce(F.col("doc_id") % every == 0, F.lit(False))
    counts = hamming_counts(rows.where(is_query), rows, radius).select("hi", "lo", "n", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("salt"))
    queries = rows.where(is_query).withColumn("salt", F.pmod(F.xxhash64("doc_id"), F.lit(SALTS)).cast("int"))
    found = queries.join(counts, ["hi", "lo", "salt"]).withColumn("n_within", F.col("n") - 1).drop("salt", "n")
    return found.unionByName(rows.where(~is_query).withColumn("n_within", F.lit(None).cast("long"))).drop("hi", "lo")


def op5_fingerprint(spark, sf_dir):
    return searched(table(spark, sf_dir, "documents"))
