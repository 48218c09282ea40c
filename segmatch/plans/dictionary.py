"""Dictionaries (rid, rec, toks) taken from the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from segmatch.functions.text import words
from segmatch.sources.tables import table


def numbered(recs: DataFrame) -> DataFrame:
    """(rid, rec, toks) with rid by order of rec, on ``recs(rec)`` of distinct token strings.

    Records are numbered within ranges of their first characters and the ranges by their sizes, so no task orders them all.
    """
    keyed = recs.withColumn("head", F.substring("rec", 1, 3))
    sizes = keyed.groupBy("head").agg(F.count("*").alias("n"))
    before = F.coalesce(F.sum("n").over(W.orderBy("head").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    starts = sizes.select("head", before.alias("before"))
    own = F.row_number().over(W.partitionBy("head").orderBy("rec"))
    rid = (F.col("own") + F.col("before")).cast("long").alias("rid")
    return keyed.withColumn("own", own).join(starts, "head").select(rid, "rec", F.split("rec", " ").alias("toks"))


def pieces(docs: DataFrame, split: str, least: int, most: int | None) -> DataFrame:
    toks = docs.select(F.explode(F.split("text", split)).alias("s")).select(words(F.col("s")).alias("toks"))
    fits = F.size("toks") >= least if most is None else F.size("toks").between(least, most)
    return toks.where(fits).select(F.array_join("toks", " ").alias("rec")).distinct()


def titles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sentences of 3 to 20 words."""
    return numbered(pieces(table(spark, sf_dir, "documents").select("text"), r"[.!?\n]+", 3, 20))


def authors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Phrases of 2 to 4 words."""
    return numbered(pieces(table(spark, sf_dir, "documents").select("text"), r"[.,!?\n]+", 2, 4))


def authors_of(spark: SparkSession, sf_dir: str, lang: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").where(F.col("lang") == lang).select("text")
    return numbered(pieces(docs, r"[.,!?\n]+", 2, 4))


def venues(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Titles of web pages."""
    title = F.regexp_extract("html", r"<title>([^<]*)</title>", 1)
    bare = F.regexp_replace(title, r"&[a-z]+;", " ")
    return numbered(table(spark, sf_dir, "pages").select(F.array_join(words(bare), " ").alias("rec")).where("rec <> ''").distinct())


def passages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sentences of benchmark items, of 3 words or more."""
    return numbered(pieces(table(spark, sf_dir, "benchmark").select("text"), r"[.!?\n]+", 3, None))


def names(spark: SparkSession, sf_dir: str, source: str, column: str) -> DataFrame:
    """Distinct names of a table."""
    return numbered(table(spark, sf_dir, source).select(F.array_join(words(F.col(column)), " ").alias("rec")).where("rec <> ''").distinct())


def parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return names(spark, sf_dir, "part", "p_name")


def subset(dictionary: DataFrame, percent: int) -> DataFrame:
    """The records whose rid modulo 100 is under ``percent``."""
    return dictionary.where(F.pmod("rid", F.lit(100)) < percent)


BUILDERS = {"title": titles, "author": authors, "venue": venues, "part": parts}
