"""Benchmark decontamination: windows of benchmark words found in documents.

Words are maximal runs of ASCII digits, ASCII letters (lower-cased) and all
characters beyond ASCII. A window is WINDOW consecutive words of an item; an item
with fewer words, but some, is one window. Every window of every document is hashed
in generated code and looked up in the windows' hash table; a hit counts only
when the words themselves are equal.

The windows' table is broadcast while it has at most BROADCAST_WINDOWS rows
(checked by a count); beyond that the same join shuffles.

Defined cases: a null text or one without words has no hits; repeated rows each get
their own equal result; a null item_id can hit but isn't listed; empty tables give
an empty result or no hits; other columns of the inputs are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tidemark.llm.base import ascii_lower, matches, table, window_hash

WINDOW = 10
BROADCAST_WINDOWS = 2_000_000
WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
#: A word of the text as it stands, with what lies before it.
PIECE = r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]*[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"


def words(text: Column) -> Column:
    return matches(ascii_lower(text), WORD)


def benchmark_windows(benchmark: DataFrame, width: int = WINDOW) -> DataFrame:
    """One row per different window: its words, their number and the items that have it."""
    items = benchmark.select(F.col("item_id").cast("string").alias("item"), words(F.col("text")).alias("w")).where(F.size("w") > 0)
    at = items.select("item", "w", F.explode(F.sequence(F.lit(0), F.greatest(F.size("w") - width, F.lit(0)))).alias("at"))
    return at.select("item", F.slice("w", F.col("at") + 1, width).alias("gram")).groupBy("gram").agg(F.collect_set("item").alias("items")).withColumn("k", F.size("gram"))


def hits(docs: DataFrame, benchmark: DataFrame, width: int = WINDOW) -> DataFrame:
    """Rows (doc_id, th, tl, at, until, items, n_words): one per hit window and one
    without items for each document row, at = -1."""
    grams = benchmark_windows(benchmark, width)
    found = grams.groupBy("k").count().collect()  # at most `width` rows
    ks = sorted((r["k"] for r in found), reverse=True) or [width]
    small = sum(r["count"] for r in found) <= BROADCAST_WINDOWS
    docs = docs.select("doc_id", F.xxhash64("text").alias("th"), F.coalesce(F.octet_length("text"), F.lit(-1)).alias("tl"), words(F.col("text")).alias("w"))
    parts = []
    for k in ks:
        of_k = grams.where(F.col("k") == k).select("gram", "items", window_hash(F.col("gram"), F.lit(0), k).alias("gh"))
        first = -1 if k == ks[0] else 0
        n = F.size("w")
        starts = F.when(n >= k, F.sequence(F.lit(first), n - k))
        if first == -1:
            starts = F.coalesce(starts, F.array(F.lit(-1)))
        at = docs.select("*", F.explode(starts).alias("at")).withColumn("h", F.when(F.col("at") >= 0, window_hash(F.col("w"), F.col("at"), k)))
        of_k = F.broadcast(of_k) if small else of_k
        joined = at.join(of_k, (F.col("h") == F.col("gh")) & (F.slice("w", F.greatest(F.col("at"), F.lit(0)) + 1, k) == F.col("gram")), "left_outer" if first == -1 else "inner")
        joined = joined.where((F.col("at") < 0) | F.col("gram").isNotNull())
        parts.append(joined.select("doc_id", "th", "tl", "at", F.when(F.col("at") < 0, 0).otherwise(F.col("at") + k).alias("until"), "items", F.when(F.col("at") < 0, F.size("w")).alias("n_words")))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def contamination(docs: DataFrame, benchmark: DataFrame, width: int = WINDOW) -> DataFrame:
    """Per document row: doc_id, n_words, n_hit, n_items, items, items_sha256, contaminated."""
    key = ["doc_id", "th", "tl"]
    before = Window.partitionBy(*key).orderBy("at", "until").rowsBetween(Window.unboundedPreceding, -1)
    h = hits(docs, benchmark, width).withColumn("seen", F.coalesce(F.max("until").over(before), F.lit(0)))
    new = F.greatest(F.lit(0), F.col("until") - F.greatest("at", "seen"))
    out = h.groupBy(*key).agg(
        F.max("n_words").cast("long").alias("n_words"),
        F.sum(new).cast("long").alias("n_hit"),
        F.array_sort(F.array_distinct(F.flatten(F.collect_set("items")))).alias("items"),
        F.count(F.when(F.col("at") < 0, 1)).cast("int").alias("copies"),
    )
    return out.select(
        "doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"), "items",
        F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"),
        F.explode(F.sequence(F.lit(1), F.col("copies"))).alias("copy"),
    ).drop("copy")


def decontaminate(docs: DataFrame, benchmark: DataFrame, mode: str = "documents", width: int = WINDOW) -> DataFrame:
    """docs without contaminated documents, or with mode "spans" without the hit words.

    A removed span takes along what separates its words from the word before.
    """
    if mode not in ("documents", "spans"):
        raise ValueError("mode must be documents or spans")
    names = docs.columns
    h = hits(docs, benchmark, width).where("at >= 0")
    covered = h.groupBy(F.col("doc_id").alias("_id"), F.col("th").alias("_th"), F.col("tl").alias("_tl")).agg(F.array_distinct(F.flatten(F.collect_list(F.sequence(F.col("at"), F.col("until") - 1)))).alias("_hit"))
    keyed = docs.withColumns({"_th0": F.xxhash64("text"), "_tl0": F.coalesce(F.octet_length("text"), F.lit(-1))})
    same = keyed["doc_id"].eqNullSafe(covered["_id"]) & (keyed["_th0"] == covered["_th"]) & (keyed["_tl0"] == covered["_tl"])
    if mode == "documents":
        return keyed.join(covered, same, "left_anti").select(*names)
    both = keyed.join(covered, same, "left")
    pieces = matches(F.col("text"), PIECE)
    tail = F.regexp_extract("text", r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]*$", 0)
    kept = F.filter(pieces, lambda _, i: ~F.array_contains(F.col("_hit"), i))
    return both.withColumn("text", F.when(F.col("_hit").isNull(), F.col("text")).otherwise(F.concat(F.array_join(kept, ""), tail))).select(*names)


def op1_decontaminate(spark, sf_dir):
    out = contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return out.select("doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated")


OP1_SQL = rf"""
WITH low AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '{WORD}') AS w FROM documents),
items AS (SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '{WORD}') AS w FROM benchmark),
grams AS (SELECT DISTINCT item_id, w[i + 1 : i + {WINDOW}] AS gram FROM (SELECT item_id, w, unnest(range(0, greatest(len(w) - {WINDOW}, 0) + 1)) AS i FROM items WHERE len(w) > 0)),
ks AS (SELECT DISTINCT len(gram) AS k FROM grams),
places AS (SELECT doc_id, i, w[i + 1 : i + k] AS gram, k FROM (SELECT doc_id, w, k, unnest(range(0, len(w) - k + 1)) AS i FROM low, ks WHERE len(w) >= k)),
found AS (SELECT doc_id, i, k, item_id FROM places JOIN grams USING (gram)),
covered AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + k)) AS p FROM (SELECT DISTINCT doc_id, i, k FROM found)) GROUP BY doc_id),
listed AS (SELECT doc_id, count(*) AS n_items, sha256(string_agg(item, ',' ORDER BY item)) AS items_sha256 FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS item FROM found) GROUP BY doc_id)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items,
       coalesce(items_sha256, sha256('')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM low LEFT JOIN covered USING (doc_id) LEFT JOIN listed USING (doc_id)
"""
