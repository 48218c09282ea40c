"""Given tables, text sources, the index on disk, and scratch tables."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from segmatch.session import shared_dir


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch(spark: SparkSession, label: str) -> str:
    return f"{shared_dir(spark)}/segmatch-{label}-{uuid.uuid4().hex[:12]}"


def stored(df: DataFrame, label: str) -> DataFrame:
    """Write and read again, so that later plans start from files and a lost executor costs one task."""
    path = scratch(df.sparkSession, label)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def read_text(spark: SparkSession, path: str, form: str, schema: T.StructType) -> DataFrame:
    """Texts or dictionary records from CSV, JSON lines or Parquet, always with an explicit schema."""
    reader = spark.read.schema(schema)
    return reader.option("header", "true").csv(path) if form == "csv" else reader.json(path) if form == "json" else reader.parquet(path)


def jdbc_dictionary(spark: SparkSession, url: str, relation: str, low: int, high: int, partitions: int) -> DataFrame:
    """A dictionary (rid, rec) in a database, read in ranges of rid by many tasks."""
    return spark.read.jdbc(url, relation, column="rid", lowerBound=low, upperBound=high, numPartitions=partitions)


def save_partitioned(df: DataFrame, path: str, by: str) -> DataFrame:
    """Write partitioned by a column, as an index of several dictionaries is kept; a filter on it prunes files."""
    df.write.partitionBy(by).mode("overwrite").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
