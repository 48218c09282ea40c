"""A cleaning pipeline over ``documents``: language, toxicity, exact and near copies, packing.

Each stage works on all rows that its predecessor kept and, but for the last, returns the columns of ``documents``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from segmatch.llm import exact_dedup, language_id, packing, simhash, toxicity
from segmatch.llm.common import stored, table
from segmatch.llm.queries import vocabulary


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in which a language is found. Null texts and texts without a letter go; repeated rows each stay."""
    return language_id.keep_known(docs, language_id.fit(docs))


def toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that aren't toxic; without labels of both kinds, all. Null and empty texts stay where most labels are 0."""
    return toxicity.drop_toxic(docs, toxicity.fit_labels(docs, table(spark, sf_dir, "labels")))


def exact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each text without white space: the longest, then of the least doc_id (null first). Null counts as empty."""
    return exact_dedup.exact_dedup(docs)


def near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies: five-word shingles, similarity 0.8 or more; the least doc_id stays (null first)."""
    return simhash.drop_near_copies(docs)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents, packed into sequences of at most 2048 ids; a null text has the end id alone."""
    return packing.pack(docs, vocabulary("byte_bpe_50k.json"), known=200_000)


STAGES = [("language", language), ("toxicity", toxic), ("exact", exact), ("near", near), ("packing", pack)]

#: The models, fingerprints and packing can't be written in SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
