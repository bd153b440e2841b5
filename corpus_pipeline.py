"""Corpus pipeline: language ID, near-duplicate removal, personal data, packing.

Each stage takes (spark, docs, sf_dir), works on all rows that its predecessor kept, and returns a
frame that is written as Parquet and read again as the next stage's input.

Cases, in every stage: an empty table gives an empty one; rows without an id stay as long as their text does; rows that
repeat an id pass language ID each by its own text, leave near duplicates as one row, and take a slot each in packing; extra columns
are carried on, whatever their names, up to the last stage.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from fuzzyplace.llm import langid, ngram_join, packing, pii
from fuzzyplace.llm.common import load, made, release, stored


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language is identified; null texts, texts without letters and undecided ones go."""
    return langid.keep_identified(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each component of near copies: that with the smallest id; empty texts link with nothing and stay."""
    return ngram_join.keep_one(docs)


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, personal data replaced by its kind; n_chars follows the text; overlapping finds become one."""
    return pii.redact_documents(docs)


def batches(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The place of every document in the token-budget batches; documents of equal length are placed by id."""
    return packing.pack(docs)


STAGES = [("language_id", language), ("near_duplicates", near_duplicates), ("personal_data", personal_data), ("packing", batches)]

#: No SQL form: language ID learns a model, and packing runs a dynamic programme. Tested by brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the whole documents table."""
    docs, start = load(spark, sf_dir, "documents"), made()
    for name, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir), name)
        # Only the stage's result is read on: its own tables and the stage before can go.
        release(spark, start, made() - 1)
        start = made() - 1
    return STAGES[-1][1](spark, docs, sf_dir)
