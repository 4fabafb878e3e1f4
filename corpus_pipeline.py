"""Corpus pipeline over ``documents``.

Each stage works on all rows that the stage before kept; its result is written as
Parquet and read again as the next one's input. All stages but the last return the
columns of ``documents``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from knobwise.llm import exact_dedup, jaccard_join, language, mixing, pieces
from knobwise.llm.common import stage, table

#: A document stays if its language is determined with at least this probability.
LEAST_SCORE = 0.5


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language is determined; those without a letter, or without a clear language, go."""
    return language.keep_identified(docs, language.train_on_documents(docs), LEAST_SCORE)


def exact_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of equal texts."""
    return exact_dedup.keep_first(docs)


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document with the smallest id of each group that similar shingle sets connect; words and shingles as near-duplicates take them by default.

    Documents go by id and content: two texts of one id, or without an id, are judged on their own.
    """
    return jaccard_join.keep_one(docs, width=5, percent=80)


def mixed_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix of sources takes them: none, one or two times; rows of one id, or without an id, each as planned for it."""
    return mixing.repeat_rows(docs)


def piece_ids(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of every document."""
    return pieces.encode_pieces(docs)


STAGES = [
    ("language identification", language_id),
    ("exact dedup", exact_copies),
    ("n-gram Jaccard join", near_copies),
    ("source mixing", mixed_sources),
    ("piece encoding", piece_ids),
]

#: Language identification is a trained model and piece encoding has no SQL form; the stages are tested against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for k, (_, step) in enumerate(STAGES):
        docs = step(spark, docs, sf_dir)
        if k + 1 < len(STAGES):
            docs = stage(docs, f"pipeline-{k}")
    return docs
