"""Features of spans, as columns; dictionary features are the only costly ones."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from segmatch.functions.text import capitalised, is_word, shape, units

#: Order of the cheap features in a span's array.
CHEAP = ["bias", "capital", "before_delimiter", "single", "has_delimiter"]


def unit_texts(texts: DataFrame) -> DataFrame:
    """(text_id, units) of (text_id, text)."""
    return texts.select("text_id", units(F.col("text")).alias("units"))


def span_rows(unit_arrays: DataFrame, longest: int) -> DataFrame:
    """(text_id, n, t, u, units) of every span of at most ``longest`` units, made in-row."""
    n = F.size("units")
    starts = unit_arrays.where(n > 0).select("text_id", n.alias("n"), "units", F.explode(F.sequence(F.lit(1), n)).alias("t"))
    return starts.select("text_id", "n", "t", F.explode(F.sequence(F.col("t"), F.least(F.col("t") + (longest - 1), F.col("n")))).alias("u"), "units")


def first(units_: Column, t: Column) -> Column:
    return F.element_at(units_, t)


def inside(units_: Column, t: Column, u: Column) -> Column:
    return F.slice(units_, t, u - t + 1)


def starts_capital(units_: Column, t: Column) -> Column:
    return capitalised(first(units_, t))


def before_delimiter(units_: Column, u: Column, n: Column, marks: str | None = None) -> Column:
    """Whether the unit after the span is a delimiter, or one of ``marks``."""
    after = F.get(units_, u)
    return F.when(u < n, after.isin(*marks) if marks else ~is_word(after)).otherwise(False)


def span_shape(units_: Column, t: Column, u: Column) -> Column:
    return F.array_join(F.transform(inside(units_, t, u), shape), " ")


def has_delimiter(units_: Column, t: Column, u: Column) -> Column:
    return F.exists(inside(units_, t, u), lambda x: ~is_word(x))


def dict_max(matches: DataFrame, name: str) -> DataFrame:
    """(text_id, t, u, name): the greatest similarity of each span that has a match."""
    return matches.groupBy("text_id", "t", "u").agg(F.max("score").alias(name))


def dict_topk(matches: DataFrame) -> DataFrame:
    """Number, greatest, mean and least of a span's matches, and the gap between the two best."""
    second = F.coalesce(F.max(F.when(F.col("rank") == 2, F.col("score"))), F.lit(0.0))
    return matches.groupBy("text_id", "t", "u").agg(F.count("*").alias("cnt"), F.max("score").alias("max"), F.avg("score").alias("mean"), F.min("score").alias("kth"), (F.max("score") - second).alias("gap"))


def flag(c: Column) -> Column:
    return F.when(c, 1.0).otherwise(0.0)


def cheap(spans: DataFrame) -> DataFrame:
    """(text_id, n, t, u) with one column for each cheap feature."""
    u_, t, u, n = F.col("units"), F.col("t"), F.col("u"), F.col("n")
    return spans.select("text_id", "n", "t", "u", F.lit(1.0).alias("bias"), flag(starts_capital(u_, t)).alias("capital"), flag(before_delimiter(u_, u, n)).alias("before_delimiter"), flag(u == t).alias("single"), flag(has_delimiter(u_, t, u)).alias("has_delimiter"))


def with_matches(spans: DataFrame, matches: dict[str, DataFrame]) -> DataFrame:
    """(text_id, n, t, u, f array): cheap features, then the greatest similarity in each dictionary, 0 without a match."""
    out = cheap(spans)
    for name, found in matches.items():
        out = out.join(dict_max(found, name), ["text_id", "t", "u"], "left")
    cols = [F.col(c) for c in CHEAP] + [F.coalesce(F.col(c), F.lit(0.0)) for c in matches]
    return out.select("text_id", "n", "t", "u", F.array(*cols).alias("f"))


def with_bounds(spans: DataFrame, bounds: dict[str, DataFrame]) -> DataFrame:
    """(text_id, n, t, u, lo array, hi array): cheap features are equal in both; dictionary features as bounded."""
    out = cheap(spans)
    for name, b in bounds.items():
        out = out.join(b.select("text_id", "t", "u", F.col("lo").alias(f"lo_{name}"), F.col("hi").alias(f"hi_{name}")), ["text_id", "t", "u"], "left")
    side = lambda s: F.array(*[F.col(c) for c in CHEAP], *[F.coalesce(F.col(f"{s}_{c}"), F.lit(0.0)) for c in bounds])
    return out.select("text_id", "n", "t", "u", side("lo").alias("lo"), side("hi").alias("hi"))
