"""A corpus pipeline of four operators; each stage's rows are written and read as the next one's documents.

language    documents without a letter or text (`und`) go; lang is set where it was null
near_dups   one document of each near-duplicate group stays; pairs of likeness NEAR percent or more are linked
benchmark   documents that hold a benchmark window go
pieces      the kept documents, encoded (ids) and decoded again: decoded_sha256, and whether that is the text (round_trip)
"""

from __future__ import annotations

import uuid

from tidemark import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tidemark.llm.base import shared_dir, table
from tidemark.llm.decontaminate import decontaminate
from tidemark.llm.langid import fit, held_out, identify
from tidemark.llm.neardup import deduplicate
from tidemark.llm.pieces import encode
from tidemark.plans.ship import ship

#: Least likeness, in percent, of near duplicates in the corpus; op10 by itself has 85.
NEAR = 80
COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ship(spark)
    model = fit(held_out(docs).where("NOT held_out"))
    judged = identify(docs, model).where("lang_pred <> 'und'")
    return judged.withColumn("lang", F.coalesce("lang", "lang_pred")).select(*COLUMNS)


def near_dups(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ship(spark)
    return deduplicate(docs, percent=NEAR).select(*COLUMNS)


def benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontaminate(docs, table(spark, sf_dir, "benchmark")).select(*COLUMNS)


def pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ship(spark)
    return encode(docs.select(*COLUMNS), _tokenizer_assets.path("piece_bpe_32k.model"), check=True)


STAGES = [("language", language), ("near_dups", near_dups), ("benchmark", benchmark), ("pieces", pieces)]

#: Language identification and BPE can't be said in SQL; tests hold run() against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    folder = f"{shared_dir(spark)}/pipeline-{uuid.uuid4().hex}"
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{name}")
        docs = spark.read.parquet(f"{folder}/{name}")
    return docs
