"""Accuracy of segmentations, and agreement of methods."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def spans_of(frame: DataFrame, column: str) -> DataFrame:
    return frame.select("text_id", F.inline(column)).select("text_id", "t", "u", "y")


def token_accuracy(predicted: DataFrame, gold: DataFrame) -> DataFrame:
    """(tokens, correct, accuracy): share of positions with the right label; both are spans (text_id, t, u, y)."""
    at = lambda d, name: d.select("text_id", F.explode(F.sequence("t", "u")).alias("pos"), F.col("y").alias(name))
    both = at(gold, "g").join(at(predicted, "p"), ["text_id", "pos"], "left")
    return both.agg(F.count("*").alias("tokens"), F.sum(F.when(F.col("g") == F.col("p"), 1).otherwise(0)).alias("correct"), F.round(F.avg(F.when(F.col("g") == F.col("p"), 1.0).otherwise(0.0)), 6).alias("accuracy"))


def span_prf(predicted: DataFrame, gold: DataFrame) -> DataFrame:
    """(label, p, r, f1) over exact spans, without ``other``."""
    mark = lambda d, name: d.where("y <> 'other'").withColumn(name, F.lit(1))
    both = mark(gold, "g").join(mark(predicted, "q"), ["text_id", "t", "u", "y"], "full")
    hits, said, there = F.sum(F.col("g") * F.col("q")), F.sum("q"), F.sum("g")
    out = both.groupBy(F.col("y").alias("label")).agg(F.coalesce(hits, F.lit(0)).alias("h"), F.coalesce(said, F.lit(0)).alias("s"), F.coalesce(there, F.lit(0)).alias("g"))
    p, r = F.col("h") / F.greatest(F.col("s"), F.lit(1)), F.col("h") / F.greatest(F.col("g"), F.lit(1))
    return out.select("label", F.round(p, 6).alias("p"), F.round(r, 6).alias("r"), F.round(F.when(p + r > 0, 2 * p * r / (p + r)).otherwise(0.0), 6).alias("f1"))


def differing(a: DataFrame, b: DataFrame, slack: float = 1e-6) -> DataFrame:
    """(differing): texts whose scores differ or that only one side has."""
    both = a.select("text_id", F.col("score").alias("x")).join(b.select("text_id", F.col("score").alias("y")), "text_id", "full")
    return both.agg(F.sum(F.when(F.abs(F.col("x") - F.col("y")) <= slack, 0).otherwise(1)).alias("differing"))
