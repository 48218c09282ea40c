"""TF-IDF weights as column expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def idf(n: Column, df: Column, kind: str = "plain") -> Column:
    """ln(N / df), or ln(1 + N / df) for ``smooth``."""
    ratio = n.cast("double") / df
    return F.ln(ratio) if kind == "plain" else F.log1p(ratio)


def raw_weight(tf: Column, idf_: Column) -> Column:
    """ln(tf + 1) * idf: the weight before normalisation."""
    return F.log1p(tf.cast("double")) * idf_


def added_weight(copies: Column, idf_: Column) -> Column:
    """What one more copy of a token adds to its raw weight after ``copies`` of it."""
    return (F.log1p((copies + 1).cast("double")) - F.log1p(copies.cast("double"))) * idf_


def added_square(copies: Column, idf_: Column) -> Column:
    """What one more copy adds to the square of the raw weight."""
    return (F.pow(F.log1p((copies + 1).cast("double")), 2.0) - F.pow(F.log1p(copies.cast("double")), 2.0)) * idf_ * idf_


def divisor(sum_of_squares: Column, norm: str = "l2") -> Column:
    """Length of a vector, or the plain sum of squares for ``sumsq``; null for a zero vector, which matches nothing."""
    d = F.sqrt(sum_of_squares) if norm == "l2" else sum_of_squares
    return F.when(sum_of_squares > 0, d)
