"""The inverted index: postings, token statistics and forward vectors of a dictionary."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from segmatch.functions.weights import divisor, idf, raw_weight
from segmatch.sources.tables import scratch

#: Token statistics of up to so many tokens are broadcast; beyond it they are joined by token.
BROADCAST_TOKENS = 2_000_000


@dataclass
class DictIndex:
    """``postings(tok, rid, v)``; ``stats(tok, df, idf, max_v)``; ``n`` records. The handle also keeps how V was made."""

    postings: DataFrame
    stats: DataFrame
    n: int
    tokens: int
    norm: str = "l2"
    idf_kind: str = "plain"
    postings_n: int | None = None
    shards: list | None = None
    rows: DataFrame | None = None  # (rid, toks, vs): whole records with their weights, as they are stored
    given: DataFrame | None = None  # (rid, toks): the records as they came, stored

    def size(self) -> int:
        """Number of postings, counted once."""
        if self.postings_n is None:
            self.postings_n = self.postings.count()
        return self.postings_n

    def lookup(self) -> DataFrame:
        """Statistics, as a broadcast side only where their size is known to be small."""
        return F.broadcast(self.stats) if self.tokens <= BROADCAST_TOKENS else self.stats

    def forward(self) -> DataFrame:
        """(rid, vec map): records as vectors, for point queries."""
        return self.postings.groupBy("rid").agg(F.map_from_entries(F.collect_list(F.struct("tok", "v"))).alias("vec"))

    def save(self, path: str) -> None:
        """Postings sorted by token, then by falling weight; files are pruned by their token ranges."""
        self.postings.repartitionByRange("tok").sortWithinPartitions("tok", F.desc("v"), "rid").write.mode("overwrite").parquet(f"{path}/postings")
        self.stats.write.mode("overwrite").parquet(f"{path}/stats")

    def save_bucketed(self, name: str, buckets: int) -> None:
        """Postings as a table bucketed by token, so that joins on it don't shuffle the index."""
        self.postings.write.mode("overwrite").bucketBy(buckets, "tok").sortBy("tok", "v").saveAsTable(name)


def load(spark: SparkSession, path: str, n: int, norm: str = "l2", idf_kind: str = "plain") -> DictIndex:
    postings = spark.read.schema("tok string, rid long, v double").parquet(f"{path}/postings")
    stats = spark.read.schema("tok string, df long, idf double, max_v double").parquet(f"{path}/stats")
    return DictIndex(postings, stats, n, stats.count(), norm, idf_kind)


def term_counts(dictionary: DataFrame) -> DataFrame:
    return dictionary.select("rid", F.explode("toks").alias("tok")).groupBy("rid", "tok").agg(F.count("*").alias("tf"))


def weighted(dictionary: DataFrame, n: int, norm: str = "l2", idf_kind: str = "plain") -> DataFrame:
    """(rid, tok, tf, df, idf, v) of all records; a record of zero length has no v."""
    return weigh_counts(term_counts(dictionary), n, norm, idf_kind)


def weigh_counts(tf: DataFrame, n: int, norm: str = "l2", idf_kind: str = "plain") -> DataFrame:
    """As ``weighted``, from term counts (rid, tok, tf) of ``n`` records."""
    df = tf.groupBy("tok").agg(F.count("*").alias("df")).withColumn("idf", idf(F.lit(n), F.col("df"), idf_kind))
    rows = tf.join(df, "tok").withColumn("raw", raw_weight(F.col("tf"), F.col("idf")))
    size = rows.groupBy("rid").agg(divisor(F.sum(F.col("raw") * F.col("raw")), norm).alias("size"))
    return rows.join(size, "rid").select("rid", "tok", "tf", "df", "idf", (F.col("raw") / F.col("size")).alias("v"))


def token_stats(rows: DataFrame) -> DataFrame:
    return rows.groupBy("tok").agg(F.first("df").alias("df"), F.first("idf").alias("idf"), F.coalesce(F.max("v"), F.lit(0.0)).alias("max_v"))


def weigh_records(records: DataFrame, counts: DataFrame, n: int, norm: str, idf_kind: str) -> DataFrame:
    """(rid, toks, vs) of records (rid, toks): different tokens and their weights, without moving a record.

    ``counts(tok, df)`` are broadcast and have the tokens of two records or more; any other token has one.
    """
    got = counts.toArrow()
    known = records.sparkSession.sparkContext.broadcast(dict(zip(got["tok"].to_pylist(), got["df"].to_pylist(), strict=True)))

    def weigh(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        df_of = known.value
        for b in batches:
            toks = b.column(1)
            flat = toks.flatten().dictionary_encode()
            names = flat.dictionary
            ratio = n / np.array([df_of.get(t, 1) for t in names.to_pylist()], float)
            rows = np.repeat(np.arange(b.num_rows), toks.value_lengths().to_numpy())
            pairs, tf = np.unique(rows * max(1, len(names)) + flat.indices.to_numpy(), return_counts=True)
            rows, code = pairs // max(1, len(names)), pairs % max(1, len(names))
            raw = np.log1p(tf.astype(float)) * (np.log(ratio) if idf_kind == "plain" else np.log1p(ratio))[code]
            size = np.bincount(rows, raw * raw, b.num_rows)
            good = size[rows] > 0
            v = np.divide(raw, (np.sqrt(size) if norm == "l2" else size)[rows], out=np.zeros(len(raw)), where=good)
            ends = pa.array(np.concatenate([[0], np.cumsum(np.bincount(rows, minlength=b.num_rows))]).astype(np.int32))
            lists = [pa.ListArray.from_arrays(ends, x) for x in (names.take(pa.array(code)), pa.array(v, mask=~good))]
            yield pa.RecordBatch.from_arrays([b.column(0), *lists], names=["rid", "toks", "vs"])

    return records.mapInArrow(weigh, "rid long, toks array<string>, vs array<double>")


def build(dictionary: DataFrame, norm: str = "l2", idf_kind: str = "plain") -> DictIndex:
    """Weigh the records once and keep them, and token statistics, as files.

    Only counts of tokens are shuffled, up to BROADCAST_TOKENS tokens of two records or more; beyond it, postings are.
    """
    spark = dictionary.sparkSession
    held = scratch(spark, "dict")
    dictionary.select("rid", "toks").write.parquet(held)
    dictionary = spark.read.schema("rid long, toks array<string>").parquet(held)
    n = dictionary.count()
    path = scratch(spark, "index")
    several = dictionary.select(F.explode(F.array_distinct("toks")).alias("tok")).groupBy("tok").agg(F.count("*").alias("df")).where("df > 1")
    several.write.parquet(f"{path}/df")
    several = spark.read.schema("tok string, df long").parquet(f"{path}/df")
    records = None
    if several.count() <= BROADCAST_TOKENS:
        weigh_records(dictionary, several, max(n, 1), norm, idf_kind).write.parquet(f"{path}/records")
        records = spark.read.schema("rid long, toks array<string>, vs array<double>").parquet(f"{path}/records")
        rows = records.select("rid", F.inline(F.arrays_zip(F.col("toks").alias("tok"), F.col("vs").alias("v"))))
        counts = rows.groupBy("tok").agg(F.count("*").alias("df"), F.coalesce(F.max("v"), F.lit(0.0)).alias("max_v"))
        counts.select("tok", "df", idf(F.lit(max(n, 1)), F.col("df"), idf_kind).alias("idf"), "max_v").write.parquet(f"{path}/stats")
    else:
        weighted(dictionary, max(n, 1), norm, idf_kind).write.parquet(f"{path}/weights")
        rows = spark.read.schema("rid long, tok string, tf long, df long, idf double, v double").parquet(f"{path}/weights")
        token_stats(rows).write.parquet(f"{path}/stats")
    stats = spark.read.schema("tok string, df long, idf double, max_v double").parquet(f"{path}/stats")
    return DictIndex(rows.where("v is not null").select("tok", "rid", "v"), stats, n, stats.count(), norm, idf_kind, rows=records, given=dictionary)
