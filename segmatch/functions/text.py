"""Tokens, sentences and token shapes as column expressions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# The patterns of words, and of words or single delimiters.
WORD = r"([\p{L}\p{N}]+)"
UNIT = r"([\p{L}\p{N}]+|[^\s\p{L}\p{N}])"


def words(text: Column) -> Column:
    """Lower-case words in order."""
    return F.regexp_extract_all(F.lower(text), F.lit(WORD), F.lit(1))


def units(text: Column) -> Column:
    """Words and single delimiters in order, as written."""
    return F.regexp_extract_all(text, F.lit(UNIT), F.lit(1))


def is_word(unit: Column) -> Column:
    return unit.rlike(r"^[\p{L}\p{N}]")


def shape(unit: Column) -> Column:
    """Token shape: X for upper case, x for lower case, 9 for digits; runs of lower case and digits are one."""
    out = F.regexp_replace(unit, r"\p{Lu}", "X")
    out = F.regexp_replace(out, r"\p{Ll}+", "x")
    return F.regexp_replace(out, r"\p{N}+", "9")


def capitalised(unit: Column) -> Column:
    return unit.rlike(r"^\p{Lu}")


def word_rows(texts: DataFrame) -> DataFrame:
    """(text_id, pos, tok) of texts (text_id, text): words only, positions from 1."""
    return texts.select("text_id", F.posexplode(words(F.col("text"))).alias("p", "tok")).select("text_id", (F.col("p") + 1).alias("pos"), "tok")


def unit_rows(texts: DataFrame) -> DataFrame:
    """(text_id, pos, surface, tok, is_word) of texts (text_id, text): words and delimiters."""
    rows = texts.select("text_id", F.posexplode(units(F.col("text"))).alias("p", "surface"))
    return rows.select("text_id", (F.col("p") + 1).alias("pos"), "surface", F.lower("surface").alias("tok"), is_word(F.col("surface")).alias("is_word"))
