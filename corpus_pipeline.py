"""From raw documents to packed sequences, by five of the corpus operators.

Stages take (spark, docs, sf_dir) and return a DataFrame, which is written as Parquet
and read again as the next one's ``docs``. All but the last return the columns of the
documents. They handle what their operators handle: nulls in any column, empty and
very long texts, repeated rows, empty tables and extra columns.
"""

from __future__ import annotations

import os

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from wayrank.llm import langid, mixing, packing, shingles, toxicity
from wayrank.llm.common import cut, held_out, table


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language is known; texts far from every language's centroids go.

    So do texts that are null or have no letters, and all of them if no row outside the
    held-out fold names a language. Other columns don't matter and come through.
    """
    model = langid.fit(docs.where(~held_out(F.col("doc_id"))))
    return docs.where(~langid.predict_column(model, F.col("text"))["rejected"])


def toxicity_filter(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose toxicity score is below one half.

    Null is the empty text, which is scored like any other; without labels of both
    classes nothing goes. Other columns don't matter and come through.
    """
    model = toxicity.fit(docs, table(spark, sf_dir, "labels"))
    return docs.where(toxicity.score_column(model, F.col("text")) < 0.5)


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies (five-word shingles, similarity 0.8 or more).

    SimHash links by vantage-point trees give candidates, banded least hashes those beyond
    the trees' reach, and whole shingle sets decide. It is the one with the least doc_id. Documents that share an id or have none are told
    apart by their texts; of rows alike in both one stays.
    """
    return shingles.keep_one(docs)


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents, whole, as often as the mix takes them; texts without words go."""
    return mixing.apply_whole(docs)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of the documents with their places in sequences of 1024 tokens; null is the empty text."""
    return packing.pack(docs)


STAGES = [("language", language), ("toxicity", toxicity_filter), ("near_duplicates", near_copies), ("mixture", mixture), ("packing", packed)]

#: Language models, toxicity scores and fingerprints are not expressible in SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES[:-1]:
        docs = cut(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
