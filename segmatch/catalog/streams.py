"""Streaming queries, run over all that is there; their twins are batch SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from segmatch.catalog.common import ARTICLES, EPS, index_of, sql_batch
from segmatch.plans import workloads
from segmatch.sources.tables import scratch, table
from segmatch.streaming import streams

Q: dict = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def add(f):
        Q[f.__name__] = f
        if sql is not None:
            SQL[f.__name__] = sql
        return f

    return add


def events(spark, sf_dir):
    return streams.file_stream(spark, table(spark, sf_dir, "events"), f"{sf_dir}/events.parquet*")


def _out(df):
    return df.select(F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "event_type", "n")


@query("SELECT strftime(time_bucket(INTERVAL 1 DAY, ts, TIMESTAMP '1970-01-01'), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def stream_tumbling(spark, sf_dir):
    return _out(streams.drained(streams.windowed(streams.timed(events(spark, sf_dir)), "1 day"), "tumbling", "complete"))


@query("""SELECT strftime(s, '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM (SELECT event_type, unnest([b, b - INTERVAL 12 HOUR]) AS s FROM (SELECT event_type, time_bucket(INTERVAL 12 HOUR, ts, TIMESTAMP '1970-01-01') AS b FROM events)) GROUP BY 1, 2""")
def stream_sliding(spark, sf_dir):
    return _out(streams.drained(streams.windowed(streams.timed(events(spark, sf_dir)), "1 day", "12 hours"), "sliding", "complete"))


@query("""SELECT user_id, count(*) AS n FROM (SELECT user_id, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (
SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, s""")
def stream_session(spark, sf_dir):
    return streams.drained(streams.sessions(streams.timed(events(spark, sf_dir)), "6 hours"), "session", "complete").select("user_id", "n")


@query("SELECT event_type, count(DISTINCT event_id) AS n FROM events GROUP BY event_type")
def stream_dedup(spark, sf_dir):
    once = streams.drained(streams.timed(events(spark, sf_dir), "60 days").dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "event_type"), "dedup")
    return once.groupBy("event_type").agg(F.count("*").alias("n"))


@query("""SELECT strftime(s, '%Y-%m-%d %H:%M:%S') AS start, event_type, n FROM (SELECT time_bucket(INTERVAL 1 DAY, ts, TIMESTAMP '1970-01-01') AS s, event_type, count(*) AS n FROM events GROUP BY 1, 2)
WHERE s + INTERVAL 1 DAY <= (SELECT max(ts) - INTERVAL 2 DAY FROM events)""")
def stream_late(spark, sf_dir):
    """Append mode gives only windows that the watermark has passed."""
    return _out(streams.drained(streams.windowed(streams.timed(events(spark, sf_dir), "2 days"), "1 day"), "late"))


@query("SELECT p.event_id AS purchase, v.event_id AS viewed FROM events p JOIN events v ON p.user_id = v.user_id AND v.ts <= p.ts AND v.ts >= p.ts - INTERVAL 6 HOUR WHERE p.event_type = 'purchase' AND v.event_type = 'view'")
def stream_interval_join(spark, sf_dir):
    e = streams.timed(events(spark, sf_dir), "60 days")
    f = streams.timed(events(spark, sf_dir), "60 days")
    return streams.drained(streams.views_before(e.where("event_type = 'purchase'"), f.where("event_type = 'view'"), "6 HOURS"), "pairs")


@query("SELECT conv_id, count(*) AS turns, sum(len(string_split(text, ' ')))::BIGINT AS tokens FROM conversations GROUP BY conv_id")
def stream_state(spark, sf_dir):
    turns = streams.file_stream(spark, table(spark, sf_dir, "conversations"), f"{sf_dir}/conversations.parquet*")
    spark_out = streams.drained(streams.running_tokens(turns), "state", "update", ["conv_id"])
    return spark_out


@query(sql_batch("author", longest=4, texts=ARTICLES))
def stream_text_topk(spark, sf_dir):
    path = scratch(spark, "incoming")
    workloads.articles(spark, sf_dir).repartition(2).write.parquet(path)
    texts = streams.file_stream(spark, spark.read.parquet(path), path)
    return streams.match_stream(texts, index_of(spark, sf_dir, "author"), 10, EPS, 4)
