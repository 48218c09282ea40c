"""Similarity of record pairs, and exact lookup."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def tfidf_pairs(left: DataFrame, right: DataFrame) -> DataFrame:
    """(q, rid, score) of vectors left(q, tok, v) and right(rid, tok, v) that share a token."""
    both = left.withColumnRenamed("v", "w").join(right, "tok")
    return both.groupBy("q", "rid").agg(F.sum(F.col("w") * F.col("v")).alias("score"))


def exact_lookup(spans: DataFrame, dictionary: DataFrame) -> DataFrame:
    """Spans (text_id, t, u, span) whose words equal a record's: (text_id, t, u, rid)."""
    return spans.join(dictionary.select("rid", F.col("rec").alias("span")), "span").select("text_id", "t", "u", "rid")
