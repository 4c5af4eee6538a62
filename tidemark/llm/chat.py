"""Chat formatting: logged snapshots collapse into maximal conversations, then render.

A log that stores a conversation after every turn holds its prefixes as conversations
of their own. Every prefix of a conversation has a rolling hash (each turn's hash is chained
to the one before); a conversation whose full hash is a proper prefix hash of another goes,
and of equal conversations the one with the smallest conv_id stays. Hashes are made distinct before they
are shuffled, so a common first turn or conversation costs one row per task.

Defined cases: turns are ordered by turn, then role, then text, nulls first; a null role or text is rendered
empty but hashed apart from an empty one; repeated rows are turns of their own; rows of a
null conv_id are one conversation; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tidemark.llm.base import table

OPEN, CLOSE = "<|im_start|>", "<|im_end|>"


def _link(role: Column, text: Column) -> Column:
    """Digest of a turn; lengths keep role and text apart, -1 marks a null."""
    part = lambda c: F.concat(F.coalesce(F.octet_length(c), F.lit(-1)).cast("string"), F.lit(":"), F.coalesce(c, F.lit("")))
    return F.sha2(F.concat(part(role), F.lit("|"), part(text)), 256)


def threads(log: DataFrame) -> DataFrame:
    """Per conv_id: turns in order and chain, the digest of each prefix."""
    turn = F.struct(F.col("turn"), F.col("role"), F.col("text"))
    per = log.groupBy("conv_id").agg(F.sort_array(F.collect_list(turn)).alias("turns"))
    chain = F.aggregate(
        "turns", F.array().cast("array<string>"),
        lambda a, t: F.concat(a, F.array(F.sha2(F.concat(F.coalesce(F.try_element_at(a, F.lit(-1)), F.lit("")), _link(t["role"], t["text"])), 256))),
    )
    return per.select("conv_id", "turns", chain.alias("chain"))


def maximal(log: DataFrame) -> DataFrame:
    """Conversations that are no proper prefix of another, one of equals: conv_id, turns, whole."""
    t = threads(log).withColumn("whole", F.element_at("chain", -1))
    proper = t.select(F.explode(F.slice("chain", 1, F.greatest(F.size("chain") - 1, F.lit(0)))).alias("whole")).distinct()
    one = t.groupBy("whole").agg(F.min(F.struct(F.col("conv_id").isNotNull(), F.col("conv_id"))).alias("m")).select("whole", F.col("m.conv_id").alias("conv_id"))
    kept = one.join(proper, "whole", "left_anti").select(F.col("conv_id").alias("kept_id"), F.col("whole").alias("kept_whole"))
    return t.join(kept, F.col("conv_id").eqNullSafe(F.col("kept_id")) & (F.col("whole") == F.col("kept_whole"))).select("conv_id", "turns", "whole")


def render(turns: Column) -> Column:
    one = lambda t: F.concat(F.lit(OPEN), F.coalesce(t["role"], F.lit("")), F.lit("\n"), F.coalesce(t["text"], F.lit("")), F.lit(CLOSE + "\n"))
    return F.array_join(F.transform(turns, one), "")


def format_chats(log: DataFrame) -> DataFrame:
    """Per maximal conversation: conv_id, n_turns, text."""
    return maximal(log).select("conv_id", F.size("turns").cast("long").alias("n_turns"), render(F.col("turns")).alias("text"))


def op7_chat(spark, sf_dir):
    return format_chats(table(spark, sf_dir, "conversations"))


OP7_SQL = f"""
WITH t AS (SELECT conv_id, turn, role, text, row_number() OVER (PARTITION BY conv_id ORDER BY turn NULLS FIRST, role NULLS FIRST, text NULLS FIRST) AS k FROM conversations),
seqs AS (SELECT conv_id, list(struct_pack(r := role, x := text) ORDER BY k) AS s, count(*) AS n,
         string_agg('{OPEN}' || coalesce(role, '') || chr(10) || coalesce(text, '') || '{CLOSE}' || chr(10), '' ORDER BY k) AS text FROM t GROUP BY conv_id),
prefixes AS (SELECT DISTINCT s[1 : j] AS s FROM (SELECT s, unnest(range(1, n)) AS j FROM seqs)),
one AS (SELECT s, min(conv_id) AS conv_id FROM seqs GROUP BY s)
SELECT q.conv_id, CAST(q.n AS BIGINT) AS n_turns, q.text
FROM seqs q JOIN one ON one.conv_id = q.conv_id WHERE NOT EXISTS (SELECT 1 FROM prefixes p WHERE p.s = q.s)
"""
