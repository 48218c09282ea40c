"""Query vectors and the bounds that say which lists and spans matter."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from segmatch.functions.weights import added_square, divisor, raw_weight
from segmatch.plans.index import DictIndex

KEYS = ["text_id", "t", "u"]


def known_tokens(rows: DataFrame, ix: DictIndex, oov: str = "rare") -> DataFrame:
    """Add idf and max_v to rows with a ``tok``. Unknown tokens weigh as if one record had them (``rare``) or nothing (``zero``)."""
    unknown = F.lit(float(ix.n)) if oov == "rare" else F.lit(1.0)
    base = F.ln(unknown) if ix.idf_kind == "plain" or oov != "rare" else F.log1p(unknown)
    weight = F.coalesce("idf", base)
    if "is_word" in rows.columns:  # delimiters count towards a span's length but weigh nothing
        weight = F.when(F.col("is_word"), weight).otherwise(0.0)
    return rows.join(ix.lookup().select("tok", "idf", "max_v"), "tok", "left").withColumns({"idf": weight, "max_v": F.coalesce("max_v", F.lit(0.0))})


def spans(tokens: DataFrame, longest: int) -> DataFrame:
    """(text_id, t, u, pos, tok, ...): every span of at most ``longest`` tokens, a row for each token in it."""
    sized = tokens.withColumn("last", F.max("pos").over(W.partitionBy("text_id")))
    starts = sized.withColumn("t", F.explode(F.sequence(F.greatest(F.lit(1), F.col("pos") - (longest - 1)), F.col("pos"))))
    ends = F.sequence(F.col("pos"), F.least(F.col("t") + (longest - 1), F.col("last")))
    return starts.withColumn("u", F.explode(ends)).drop("last")


def vectors(rows: DataFrame, keys: list[str], norm: str = "l2") -> DataFrame:
    """Query vectors (keys, tok, tf, w, max_v) of token rows (keys, tok, idf, max_v); a zero vector has no rows."""
    tf = rows.groupBy(*keys, "tok").agg(F.count("*").alias("tf"), F.first("idf").alias("idf"), F.first("max_v").alias("max_v"))
    raw = tf.withColumn("raw", raw_weight(F.col("tf"), F.col("idf")))
    size = divisor(F.sum(F.col("raw") * F.col("raw")).over(W.partitionBy(*keys)), norm)
    return raw.withColumn("w", F.col("raw") / size).where("w is not null").drop("raw")


def split_strong_weak(vecs: DataFrame, keys: list[str], eps: float, order: str = "weight") -> DataFrame:
    """Add ``strong``, ``cum`` and ``slack``.

    From the light end, tokens are weak while their greatest possible contributions sum to less than ``eps``; a record
    that reaches ``eps`` then has a strong token. ``order``: by query weight, or by idf.
    """
    by = ["w" if order == "weight" else "idf"]
    light_first = W.partitionBy(*keys).orderBy(*[F.col(c).asc() for c in by], F.col("tok").desc()).rowsBetween(W.unboundedPreceding, 0)
    out = vecs.withColumn("cum", F.sum(F.col("w") * F.col("max_v")).over(light_first))
    out = out.withColumn("strong", F.round("cum", 9) >= F.lit(eps))
    slack = F.sum(F.when(~F.col("strong"), F.col("w") * F.col("max_v")).otherwise(0.0)).over(W.partitionBy(*keys))
    return out.withColumn("slack", slack)


def span_vectors(tokens: DataFrame, ix: DictIndex, longest: int, oov: str = "rare") -> DataFrame:
    return vectors(spans(known_tokens(tokens, ix, oov), longest), KEYS, ix.norm)


def global_strong(split: DataFrame) -> DataFrame:
    """(text_id, tok) of tokens that are strong in some span."""
    return split.where("strong").select("text_id", "tok").distinct()


def grid(tokens: DataFrame, longest: int) -> DataFrame:
    """(text_id, t, pos, tok, copies, ...): each token as it joins the spans that start at t; ``copies`` of it came before."""
    starts = tokens.withColumn("t", F.explode(F.sequence(F.greatest(F.lit(1), F.col("pos") - (longest - 1)), F.col("pos"))))
    return starts.withColumn("copies", F.row_number().over(W.partitionBy("text_id", "t", "tok").orderBy("pos")) - 1)


def span_sizes(tokens: DataFrame, longest: int, norm: str = "l2") -> DataFrame:
    """(text_id, t, u, size) of all spans by one running sum for each start; size is null for a zero vector."""
    run = W.partitionBy("text_id", "t").orderBy("pos").rowsBetween(W.unboundedPreceding, 0)
    squares = F.sum(added_square(F.col("copies"), F.col("idf"))).over(run)
    return grid(tokens, longest).select("text_id", "t", F.col("pos").alias("u"), divisor(squares, norm).alias("size"))


def over(score: Column, eps: float, strict: bool = False) -> Column:
    """Whether a score reaches the threshold; at 0, whether it is more than 0."""
    s = F.round(score, 9)
    return s > F.lit(eps) if strict or eps <= 0 else s >= F.lit(eps)


def match_bounds(split: DataFrame, eps: float, norm: str = "l2") -> DataFrame:
    """(text_id, t, u, lo, hi, exact) from token statistics alone.

    hi is the sum of greatest contributions, at most 1 for unit vectors; below ``eps`` there is no match and the value 0
    is exact. The record that attains a token's greatest weight scores at least that contribution, so lo is the best of them.
    """
    part = F.col("w") * F.col("max_v")
    out = split.groupBy(*KEYS).agg(F.sum(part).alias("hi"), F.max(part).alias("lo"))
    hi = F.least(F.col("hi"), F.lit(1.0)) if norm == "l2" else F.col("hi")
    none = F.round(hi, 9) < F.lit(eps)
    low = F.when(F.round("lo", 9) >= F.lit(eps), F.col("lo")).otherwise(0.0)
    return out.select(*KEYS, F.when(none, 0.0).otherwise(F.least(low, hi)).alias("lo"), F.when(none, 0.0).otherwise(hi).alias("hi"), (none | (F.round(low, 9) == F.round(hi, 9))).alias("exact"))
