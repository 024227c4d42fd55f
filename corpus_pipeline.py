"""A corpus pipeline of five operators: language ID, line dedup, near-dedup, suffix-array dedup, packing.

Each stage reads the whole table that the one before wrote. All but the last return the columns of documents.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

from veilspark import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from veilspark.llm.common import shared_folder
from veilspark.llm.langid import held_out, keep_labelled, train
from veilspark.llm.lines import drop_repeated_lines
from veilspark.llm.near_dups import one_of_each
from veilspark.llm.packing import pack
from veilspark.llm.repeats import remove_repeats

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]
#: Languages of the corpus that is packed.
LANGUAGES = ("en",)


def _documents(rows: DataFrame) -> DataFrame:
    """The columns of documents, with n_chars of the text as it is now."""
    return rows.withColumn("n_chars", F.length("text").cast("long")).select(*COLUMNS)


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose text is predicted to be in none of `LANGUAGES` go, and those without a letter; the given lang is not looked at.

    Learns from labelled rows that op4 may learn from.
    """
    model = train(docs.where(~held_out(F.col("doc_id"))), _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"))
    return keep_labelled(docs, model, languages=LANGUAGES).select(*COLUMNS)


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Blocks of lines that an earlier document has go; so do documents of which nothing else is left."""
    rows = drop_repeated_lines(docs)
    return _documents(rows.where(~((F.col("n_removed") > 0) & ~F.col("text").rlike(r"\S"))))


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near duplicates stays."""
    return one_of_each(docs).select(*COLUMNS)


def repeated_spans(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Strings of 100 bytes that start earlier in the corpus go; so do documents of which no character is left."""
    rows = remove_repeats(docs, carry=("lang", "source"))
    return _documents(rows.withColumnRenamed("kept_text", "text").where((F.col("n_removed") == 0) | F.col("text").rlike(r"\S")))


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return pack(docs, _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.PATTERN)


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("language ID", language_id),
    ("line dedup", line_dedup),
    ("near-dedup", near_dedup),
    ("suffix-array dedup", repeated_spans),
    ("packing", packing),
]

#: Language ID learns its weights and packing tokenizes: not for SQL. Tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select(*COLUMNS)
    folder = f"{shared_folder(spark)}/pipeline-{uuid.uuid4().hex}"
    for i, (_, stage) in enumerate(STAGES):
        rows = stage(spark, docs, sf_dir)
        if i + 1 < len(STAGES):
            rows.write.parquet(f"{folder}/{i}")
            rows = spark.read.parquet(f"{folder}/{i}")
        docs = rows
    return docs
