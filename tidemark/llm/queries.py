"""Registered queries of the corpus operators and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from tidemark.llm import chat, decontaminate, htmltext, langid, neardup, pieces, simhash, tokencount, urlfilter, warc


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        f.__name__: f
        for f in (
            decontaminate.op1_decontaminate,
            tokencount.op2_token_counts,
            htmltext.op3_html_text,
            pieces.op4_sentencepiece,
            simhash.op5_fingerprint,
            urlfilter.op6_url_filter,
            chat.op7_chat,
            warc.op8_warc,
            langid.op9_language,
            neardup.op10_near_duplicates,
        )
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op1_decontaminate": decontaminate.OP1_SQL,
        "op6_url_filter": urlfilter.OP6_SQL,
        "op7_chat": chat.OP7_SQL,
        "op8_warc": warc.OP8_SQL,
        "op10_near_duplicates": neardup.OP10_SQL,
    }
