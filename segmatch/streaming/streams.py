"""Streams: windows over late events, deduplication, joins in time, state, and texts matched as they arrive."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from segmatch.functions.text import word_rows
from segmatch.operators import batch
from segmatch.plans.index import DictIndex
from segmatch.sources.tables import scratch


def file_stream(spark: SparkSession, source: DataFrame, path: str) -> DataFrame:
    """A stream of the files at ``path``, which has the schema of ``source``."""
    return spark.readStream.schema(source.schema).option("maxFilesPerTrigger", 4).parquet(path)


def drained(stream: DataFrame, label: str, mode: str = "append", keys: list[str] | None = None) -> DataFrame:
    """Run a stream over all that is there, into files, and read them.

    ``append`` results are written as they come. Each batch of a ``complete`` result replaces the one before. Of ``update``
    results, with the ``keys`` of a row, each key's row of the last batch that has it counts; batches are files of their
    own, so that one which is run again replaces itself.
    """
    spark = stream.sparkSession
    out, state = scratch(spark, label), scratch(spark, f"{label}-state")
    writer = stream.writeStream.option("checkpointLocation", state).trigger(availableNow=True).outputMode(mode)
    if mode == "append":
        writer.format("parquet").start(out).awaitTermination()
        return spark.read.schema(stream.schema).parquet(out)
    if mode == "update" and not keys:
        raise ValueError("rows of an update need keys")
    writer.foreachBatch(lambda df, n: df.write.mode("overwrite").parquet(f"{out}/batch={n if mode == 'update' else 0}")).start().awaitTermination()
    if mode == "complete":
        return spark.read.schema(stream.schema).parquet(f"{out}/batch=0")
    rows = spark.read.schema(T.StructType([*stream.schema.fields, T.StructField("batch", T.LongType())])).parquet(out)
    last = F.max_by(F.struct(*[c for c in rows.columns if c not in keys]), "batch").alias("last")
    return rows.groupBy(*keys).agg(last).select(*keys, "last.*").drop("batch")


def timed(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """Events with a zoned time and a watermark."""
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)


def windowed(events: DataFrame, width: str, slide: str | None = None) -> DataFrame:
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return events.groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n"))


def sessions(events: DataFrame, gap: str) -> DataFrame:
    return events.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"))


def views_before(purchases: DataFrame, views: DataFrame, within: str) -> DataFrame:
    """Pairs of a purchase and a view by the same user within a time before it."""
    p = purchases.select(F.col("event_id").alias("purchase"), F.col("user_id").alias("pu"), F.col("ts").alias("pt"))
    v = views.select(F.col("event_id").alias("viewed"), F.col("user_id").alias("vu"), F.col("ts").alias("vt"))
    near = (F.col("pu") == F.col("vu")) & (F.col("vt") <= F.col("pt")) & (F.col("vt") >= F.col("pt") - F.expr(f"INTERVAL {within}"))
    return p.join(v, near).select("purchase", "viewed")


def running_tokens(turns: DataFrame) -> DataFrame:
    """(conv_id, turns, tokens): words of each conversation so far, kept as state."""

    def update(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        n, tokens = state.get if state.exists else (0, 0)
        for frame in frames:
            n += len(frame)
            tokens += int(frame["n"].sum())
        state.update((n, tokens))
        yield pd.DataFrame({"conv_id": [key[0]], "turns": [n], "tokens": [tokens]})

    counted = turns.select("conv_id", F.size(F.split("text", " ")).alias("n"))
    return counted.groupBy("conv_id").applyInPandasWithState(update, "conv_id long, turns long, tokens long", "n long, tokens long", "update", "NoTimeout")


def match_stream(texts: DataFrame, ix: DictIndex, k: int, eps: float, longest: int, label: str = "matches") -> DataFrame:
    """Match texts (text_id, text) as they arrive against a fixed dictionary, one micro-batch at a time."""
    spark = texts.sparkSession
    out, state = scratch(spark, label), scratch(spark, f"{label}-state")

    def each(df: DataFrame, number: int) -> None:
        batch.segmented(word_rows(df), ix, k, eps, longest).write.mode("overwrite").parquet(f"{out}/batch={number}")

    texts.writeStream.option("checkpointLocation", state).trigger(availableNow=True).foreachBatch(each).start().awaitTermination()
    return spark.read.schema("text_id long, t int, u int, rank int, rid long, score double").parquet(f"{out}/batch=*")


def refreshed(term_counts: DataFrame, records: DataFrame) -> tuple[DataFrame, Callable[[], int]]:
    """Term counts (rid, tok, tf) with new records (rid, toks) merged in; weights follow from counts when read, as N and idf change for all."""
    new = records.select("rid", F.explode("toks").alias("tok")).groupBy("rid", "tok").agg(F.count("*").alias("tf"))
    merged = term_counts.join(records.select("rid"), "rid", "left_anti").unionByName(new)
    return merged, lambda: merged.select("rid").distinct().count()
