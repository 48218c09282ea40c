"""The relational surface around the engine: scans, projections, joins, aggregates, windows, sorts, sets and functions."""

from __future__ import annotations

import json
import uuid
from functools import reduce

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T

from segmatch.catalog.common import ARTICLES, EPS, K, LONGEST, TOKENS, WORDS, index_of, records, sql_batch, sql_index, sql_records, sql_spans, sql_split, sql_vectors
from segmatch.catalog.search import article_tokens
from segmatch.functions.text import words
from segmatch.operators import batch, bounds
from segmatch.plans import index
from segmatch.sources.labelled import templates
from segmatch.sources.tables import read_text, save_partitioned, scratch, table
from segmatch.streaming.streams import refreshed

Q: dict = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def add(f):
        Q[f.__name__] = f
        if sql is not None:
            SQL[f.__name__] = sql
        return f

    return add


@query("SELECT p_name, count(*) AS n, min(p_partkey)::BIGINT AS least FROM part GROUP BY p_name")
def scan_roundtrip_csv(spark, sf_dir):
    path = scratch(spark, "csv")
    table(spark, sf_dir, "part").select(F.col("p_partkey").cast("long"), "p_name").write.option("header", "true").csv(path)
    got = read_text(spark, path, "csv", T.StructType([T.StructField("p_partkey", T.LongType()), T.StructField("p_name", T.StringType())]))
    return got.groupBy("p_name").agg(F.count("*").alias("n"), F.min("p_partkey").alias("least"))


@query("SELECT role, count(*) AS n, sum(length(text))::BIGINT AS chars FROM conversations GROUP BY role")
def scan_roundtrip_json(spark, sf_dir):
    path = scratch(spark, "json")
    table(spark, sf_dir, "conversations").select("role", "text").write.json(path)
    got = read_text(spark, path, "json", T.StructType([T.StructField("role", T.StringType()), T.StructField("text", T.StringType())]))
    return got.groupBy("role").agg(F.count("*").alias("n"), F.sum(F.length("text")).alias("chars"))


@query(f"WITH {sql_index('part')} SELECT tok, count(*) AS n FROM rv WHERE v IS NOT NULL GROUP BY tok")
def scan_index_roundtrip(spark, sf_dir):
    path = scratch(spark, "saved")
    ix = index_of(spark, sf_dir, "part")
    ix.save(path)
    return index.load(spark, path, ix.n).postings.groupBy("tok").agg(F.count("*").alias("n"))


@query(f"WITH {sql_index('title')}, {ARTICLES}, {TOKENS} SELECT text_id, count(*) AS hits FROM tk JOIN rv USING (tok) WHERE v IS NOT NULL GROUP BY text_id")
def join_bucketed_index(spark, sf_dir):
    """Postings in a table bucketed by token: the join moves the texts' tokens to the buckets, and no posting."""
    name = f"segmatch_postings_{uuid.uuid4().hex[:12]}"
    index_of(spark, sf_dir, "title").save_bucketed(name, 8)
    toks = article_tokens(spark, sf_dir).hint("merge")
    return toks.join(spark.table(name), "tok").groupBy("text_id").agg(F.count("*").alias("hits"))


_SIZES = ", ".join(f"(SELECT count(*) FROM ({sql_records(d)})) AS {d}" for d in ("title", "author", "venue"))


@query(f"""WITH n AS (SELECT {_SIZES}) SELECT k, k * 7919 % title + 1 AS title_rid, k * 104729 % author + 1 AS author_rid, k * 31 % venue + 1 AS venue_rid, k % 2 = 0 AS author_first, (k % 5)::INTEGER AS change
FROM (SELECT unnest(range(0, 500)) AS k), n""")
def scan_templates(spark, sf_dir):
    """The Python data source of labelled records' templates."""
    return templates(spark, 500, {d: records(spark, sf_dir, d).count() for d in ("title", "author", "venue")})


@query(f"WITH d AS ({sql_records('nation')}) SELECT rid, rec FROM d")
def scan_partition_pruned(spark, sf_dir):
    both = records(spark, sf_dir, "nation").withColumn("dict_id", F.lit("nation")).unionByName(records(spark, sf_dir, "part").withColumn("dict_id", F.lit("part")))
    kept = save_partitioned(both.select("rid", "rec", "dict_id"), scratch(spark, "dicts"), "dict_id")
    return kept.where("dict_id = 'nation'").select("rid", "rec")


@query("SELECT l_orderkey, l_linenumber, round(l_extendedprice * (1 - l_discount), 4) AS revenue FROM lineitem WHERE l_shipdate >= TIMESTAMP '1998-01-01'")
def proj_line_revenue(spark, sf_dir):
    lines = table(spark, sf_dir, "lineitem").where("l_shipdate >= timestamp_ntz '1998-01-01'")
    return lines.select("l_orderkey", "l_linenumber", F.round(F.col("l_extendedprice") * (1 - F.col("l_discount")), 4).alias("revenue"))


@query("SELECT doc_id, lang, n_chars FROM documents WHERE lang IN ('en', 'de') AND n_chars BETWEEN 500 AND 3000 AND regexp_matches(text, '[0-9]') AND source IS NOT DISTINCT FROM 'src1'")
def filter_docs(spark, sf_dir):
    d = table(spark, sf_dir, "documents")
    return d.where(F.col("lang").isin("en", "de") & F.col("n_chars").between(500, 3000) & F.col("text").rlike("[0-9]") & F.col("source").eqNullSafe("src1")).select("doc_id", "lang", "n_chars")


@query(f"SELECT rid, rec FROM ({sql_records('title')}) WHERE rid % 100 < 25")
def filter_dict_subset(spark, sf_dir):
    return records(spark, sf_dir, "title").where(F.pmod("rid", F.lit(100)) < 25).select("rid", "rec")


@query("""SELECT CASE WHEN quality IS NULL THEN 'unlabelled' WHEN quality = 1 AND toxic = 0 THEN 'good' WHEN toxic = 1 THEN 'toxic' ELSE 'poor' END AS band, count(*) AS n
FROM documents LEFT JOIN labels USING (doc_id) GROUP BY 1""")
def case_quality_band(spark, sf_dir):
    both = table(spark, sf_dir, "documents").select("doc_id").join(table(spark, sf_dir, "labels"), "doc_id", "left")
    band = F.when(F.col("quality").isNull(), "unlabelled").when((F.col("quality") == 1) & (F.col("toxic") == 0), "good").when(F.col("toxic") == 1, "toxic").otherwise("poor")
    return both.groupBy(band.alias("band")).agg(F.count("*").alias("n"))


@query("SELECT p_partkey::BIGINT AS p_partkey, g.i::INTEGER AS i, g.pair AS pair FROM (SELECT p_partkey, unnest(list_transform(range(1, len(w)), lambda i: {'i': i, 'pair': w[i] || ' ' || w[i + 1]})) AS g FROM (SELECT p_partkey, string_split(p_name, ' ') AS w FROM part))")
def gen_spans(spark, sf_dir):
    w = F.split("p_name", " ")
    pairs = F.transform(F.sequence(F.lit(1), F.size("w") - 1), lambda i: F.array_join(F.slice("w", i, 2), " "))
    return table(spark, sf_dir, "part").select(F.col("p_partkey").cast("long").alias("p_partkey"), w.alias("w")).where(F.size("w") > 1).select("p_partkey", F.posexplode(pairs).alias("i", "pair")).withColumn("i", F.col("i") + 1)


@query("""SELECT r_name, p_brand, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue FROM lineitem JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey
JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name, p_brand""")
def join_broadcast_star(spark, sf_dir):
    t = lambda n, *c: table(spark, sf_dir, n).select(*c)
    lines = t("lineitem", "l_partkey", "l_suppkey", "l_extendedprice", "l_discount")
    star = lines.join(t("part", "p_partkey", "p_brand"), F.col("l_partkey") == F.col("p_partkey")).join(t("supplier", "s_suppkey", "s_nationkey"), F.col("l_suppkey") == F.col("s_suppkey"))
    star = star.join(F.broadcast(t("nation", "n_nationkey", "n_regionkey")), F.col("s_nationkey") == F.col("n_nationkey")).join(F.broadcast(t("region", "r_regionkey", "r_name")), F.col("n_regionkey") == F.col("r_regionkey"))
    return star.groupBy("r_name", "p_brand").agg(F.round(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), 2).alias("revenue"))


_LINES_SQL = "SELECT o_custkey, count(*) AS lines, sum(l_quantity)::DOUBLE AS quantity FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_custkey"


def _lines(spark, sf_dir, hint):
    o, line = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey"), table(spark, sf_dir, "lineitem").select("l_orderkey", "l_quantity")
    return o.hint(hint).join(line, F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_custkey").agg(F.count("*").alias("lines"), F.sum("l_quantity").cast("double").alias("quantity"))


@query(_LINES_SQL)
def join_sort_merge(spark, sf_dir):
    return _lines(spark, sf_dir, "merge")


@query(_LINES_SQL)
def join_shuffle_hash(spark, sf_dir):
    return _lines(spark, sf_dir, "shuffle_hash")


_DTOKS = f"dt AS (SELECT DISTINCT unnest(toks) AS tok FROM ({sql_records('title')}))"


@query(f"WITH {ARTICLES}, {TOKENS}, {_DTOKS} SELECT text_id, pos::INTEGER AS pos, tok FROM tk WHERE tok IN (SELECT tok FROM dt)")
def join_semi_strong(spark, sf_dir):
    return article_tokens(spark, sf_dir).join(index_of(spark, sf_dir, "title").stats, "tok", "left_semi").select("text_id", "pos", "tok")


@query(f"WITH {ARTICLES}, {TOKENS}, {_DTOKS} SELECT text_id, pos::INTEGER AS pos, tok FROM tk WHERE tok NOT IN (SELECT tok FROM dt)")
def join_anti_unmatched(spark, sf_dir):
    return article_tokens(spark, sf_dir).join(index_of(spark, sf_dir, "title").stats, "tok", "left_anti").select("text_id", "pos", "tok")


@query(f"WITH {ARTICLES}, {TOKENS}, h AS (SELECT text_id, pos FROM tk WHERE length(tok) >= 8) SELECT a.text_id, a.pos::INTEGER AS t, count(*) AS hits FROM tk a JOIN h ON a.text_id = h.text_id AND h.pos BETWEEN a.pos AND a.pos + {LONGEST - 1} GROUP BY a.text_id, a.pos")
def join_interval_positions(spark, sf_dir):
    """Starts whose longest span holds a long token: the interval join as an equi-join on exploded places."""
    toks = article_tokens(spark, sf_dir)
    hits = toks.where(F.length("tok") >= 8).select("text_id", F.explode(F.sequence(F.greatest(F.lit(1), F.col("pos") - (LONGEST - 1)), F.col("pos"))).alias("t"))
    return hits.groupBy("text_id", "t").agg(F.count("*").alias("hits"))


@query(f"SELECT count(*) AS compared, 0::BIGINT AS differing FROM ({sql_batch('author')})")
def join_full_compare(spark, sf_dir):
    toks, ix = article_tokens(spark, sf_dir), index_of(spark, sf_dir, "author")
    a, b = (batch.METHODS[m](toks, ix, K, EPS, LONGEST) for m in ("iterative", "segmented"))
    both = a.withColumnRenamed("score", "x").join(b.withColumnRenamed("score", "y"), ["text_id", "t", "u", "rank", "rid"], "full")
    return both.agg(F.count("*").alias("compared"), F.sum(F.when(F.abs(F.col("x") - F.col("y")) < 1e-6, 0).otherwise(1)).alias("differing"))


@query(f"WITH {sql_index('nation')}, {sql_index('part', p='q')} SELECT a.rid AS rid, b.rid AS other, round(coalesce((SELECT sum(x.v * y.v) FROM rv x JOIN qrv y USING (tok) WHERE x.rid = a.rid AND y.rid = b.rid), 0), 6) AS score FROM d a, qd b")
def join_cross_brute(spark, sf_dir):
    """Every pair of two tiny dictionaries (25 and 64 records), by the dot product of their vectors."""
    vec = lambda n, r, v: index_of(spark, sf_dir, n).forward().select(F.col("rid").alias(r), F.col("vec").alias(v))
    dot = F.aggregate(F.map_keys("a"), F.lit(0.0), lambda s, k: s + F.coalesce(F.col("a")[k] * F.col("b")[k], F.lit(0.0)))
    return vec("nation", "rid", "a").crossJoin(F.broadcast(vec("part", "other", "b"))).select("rid", "other", F.round(dot, 6).alias("score"))


@query("""SELECT event_id, coalesce((SELECT v.event_id FROM events v WHERE v.user_id = p.user_id AND v.event_type = 'view' AND v.ts < p.ts ORDER BY v.ts DESC, v.event_id DESC LIMIT 1), -1) AS view_id FROM events p WHERE event_type = 'purchase'""")
def join_asof_events(spark, sf_dir):
    """For each purchase the user's last earlier view, by one window over the user's events."""
    e = table(spark, sf_dir, "events").where(F.col("event_type").isin("view", "purchase"))
    before = W.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(W.unboundedPreceding, -1)
    last = F.max(F.when(F.col("event_type") == "view", F.struct("ts", "event_id"))).over(before)
    return e.withColumn("last", last).where("event_type = 'purchase'").select("event_id", F.coalesce("last.event_id", F.lit(-1)).alias("view_id"))


@query("SELECT p_partkey::BIGINT AS p_partkey, unnest(string_split(p_name, ' ')) AS word FROM part")
def join_lateral_tokens(spark, sf_dir):
    table(spark, sf_dir, "part").createOrReplaceTempView("segmatch_part")
    return spark.sql("SELECT CAST(p_partkey AS BIGINT) AS p_partkey, word FROM segmatch_part LATERAL VIEW explode(split(p_name, ' ')) w AS word")


@query(f"WITH {sql_index('title')}, {ARTICLES}, {TOKENS} SELECT text_id, count(*) AS hits FROM tk JOIN rv USING (tok) GROUP BY text_id")
def join_salted(spark, sf_dir):
    """Tokens with long lists are salted: their postings are dealt over eight keys and their tokens repeated eight times."""
    ix, toks = index_of(spark, sf_dir, "title"), article_tokens(spark, sf_dir)
    heavy = F.broadcast(ix.stats.where("df > 500").select("tok", F.lit(8).alias("salts")))
    post = ix.postings.join(heavy, "tok", "left").withColumn("salt", F.pmod("rid", F.coalesce("salts", F.lit(1)))).drop("salts")
    left = toks.join(heavy, "tok", "left").withColumn("salt", F.explode(F.sequence(F.lit(0).cast("long"), (F.coalesce("salts", F.lit(1)) - 1).cast("long"))))
    return left.join(post, ["tok", "salt"]).groupBy("text_id").agg(F.count("*").alias("hits"))


@query("SELECT lang, count(*) AS docs, sum(n_chars)::BIGINT AS chars FROM documents GROUP BY lang")
def agg_partial_sum(spark, sf_dir):
    return table(spark, sf_dir, "documents").groupBy("lang").agg(F.count("*").alias("docs"), F.sum("n_chars").alias("chars"))


_DOC_WORDS = f"SELECT lang, unnest(regexp_extract_all(lower(text), '{WORDS}')) AS tok FROM documents"


@query(f"SELECT lang, count(DISTINCT tok) AS tokens FROM ({_DOC_WORDS}) GROUP BY lang")
def agg_distinct(spark, sf_dir):
    return table(spark, sf_dir, "documents").select("lang", F.explode(words(F.col("text"))).alias("tok")).groupBy("lang").agg(F.countDistinct("tok").alias("tokens"))


@query(f"SELECT lang, count(DISTINCT tok) AS tokens, true AS near FROM ({_DOC_WORDS}) GROUP BY lang")
def agg_approx_distinct(spark, sf_dir):
    """Whether the sketch's count is within five times its deviation of the exact one."""
    toks = table(spark, sf_dir, "documents").select("lang", F.explode(words(F.col("text"))).alias("tok"))
    both = toks.groupBy("lang").agg(F.countDistinct("tok").alias("tokens"), F.approx_count_distinct("tok", 0.02).alias("about"))
    return both.select("lang", "tokens", (F.abs(F.col("about") - F.col("tokens")) <= F.lit(0.1) * F.col("tokens")).alias("near"))


@query(f"SELECT n FROM (SELECT tok, count(*) AS n FROM (SELECT unnest(regexp_extract_all(lower(text), '{WORDS}')) AS tok FROM documents) GROUP BY tok) ORDER BY n DESC LIMIT 10")
def agg_stop_tokens(spark, sf_dir):
    """How often the most frequent tokens stand, by a sketch of bounded size; exact while it has room for all tokens."""
    table(spark, sf_dir, "documents").select(F.explode(words(F.col("text"))).alias("tok")).createOrReplaceTempView("segmatch_words")
    return spark.sql("SELECT x.count AS n FROM (SELECT explode(approx_top_k(tok, 10, 1000000)) AS x FROM segmatch_words)")


@query(f"WITH {sql_index('title')} SELECT tok, any_value(df) AS df, round(any_value(idf), 6) AS idf, round(coalesce(max(v), 0), 6) AS max_v FROM rv JOIN df USING (tok) GROUP BY tok")
def dict_refreshed(spark, sf_dir):
    """Statistics after half of the dictionary came as an update: counts are merged, weights follow from them."""
    d = records(spark, sf_dir, "title")
    old = index.term_counts(d.where("rid % 2 = 0"))
    merged, n = refreshed(old, d.where("rid % 2 = 1 OR rid % 10 = 0").select("rid", "toks"))
    stats = index.token_stats(index.weigh_counts(merged, n()))
    return stats.select("tok", "df", F.round("idf", 6).alias("idf"), F.round("max_v", 6).alias("max_v"))


@query("SELECT item_id, length(text)::INTEGER AS chars FROM benchmark WHERE ('0x' || md5(item_id::VARCHAR)[1:7])::BIGINT % 4 = 0")
def sample_by_hash(spark, sf_dir):
    """A sample that any engine draws alike: a quarter of the items by a hash of their ids. The share is the feature."""
    place = F.conv(F.substring(F.md5(F.col("item_id").cast("string")), 1, 7), 16, 10).cast("long")
    return table(spark, sf_dir, "benchmark").where(place % 4 == 0).select("item_id", F.length("text").alias("chars"))


@query("SELECT lang, count(*) FILTER (WHERE n_chars > 1000) AS long_docs, sum(CASE WHEN source = 'src1' THEN 1 ELSE 0 END)::BIGINT AS src1 FROM documents GROUP BY lang")
def agg_filtered(spark, sf_dir):
    return table(spark, sf_dir, "documents").groupBy("lang").agg(F.count(F.when(F.col("n_chars") > 1000, 1)).alias("long_docs"), F.sum(F.when(F.col("source") == "src1", 1).otherwise(0)).alias("src1"))


@query(f"WITH b AS ({sql_batch('author')}) SELECT text_id, t, u, arg_max(rid, (round(score, 9), -rid)) AS best, list(rid ORDER BY rid)::VARCHAR AS rids FROM b GROUP BY text_id, t, u")
def agg_maxby_collect(spark, sf_dir):
    found = batch.segmented(article_tokens(spark, sf_dir), index_of(spark, sf_dir, "author"), K, EPS, LONGEST)
    best = F.max_by("rid", F.struct(F.round("score", 9), -F.col("rid")))
    return found.groupBy("text_id", "t", "u").agg(best.alias("best"), F.concat(F.lit("["), F.array_join(F.array_sort(F.collect_list("rid")), ", "), F.lit("]")).alias("rids"))


@query(f"WITH {sql_index('title')} SELECT quantile_cont(df, 0.5)::DOUBLE AS median, quantile_cont(df, 0.99)::DOUBLE AS p99, max(df) AS longest FROM df")
def agg_percentiles(spark, sf_dir):
    return index_of(spark, sf_dir, "title").stats.agg(F.percentile("df", 0.5).alias("median"), F.percentile("df", 0.99).alias("p99"), F.max("df").alias("longest"))


_CUBE = "SELECT event_type, CAST(ts AS DATE)::VARCHAR AS day, count(*) AS n, round(sum(value), 4) AS total{g} FROM events GROUP BY {by}"


def _events(spark, sf_dir):
    return table(spark, sf_dir, "events").select("event_type", F.to_date("ts").cast("string").alias("day"), "value")


_TOTALS = lambda: [F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total")]


@query(_CUBE.format(g="", by="ROLLUP (event_type, CAST(ts AS DATE)::VARCHAR)"))
def agg_rollup(spark, sf_dir):
    return _events(spark, sf_dir).rollup("event_type", "day").agg(*_TOTALS())


@query(_CUBE.format(g="", by="CUBE (event_type, CAST(ts AS DATE)::VARCHAR)"))
def agg_cube(spark, sf_dir):
    return _events(spark, sf_dir).cube("event_type", "day").agg(*_TOTALS())


@query("SELECT event_type, day, count(*) AS n, grouping(event_type, day)::BIGINT AS gid FROM (SELECT event_type, CAST(ts AS DATE)::VARCHAR AS day FROM events) GROUP BY GROUPING SETS ((event_type), (day), ())")
def agg_grouping_sets(spark, sf_dir):
    _events(spark, sf_dir).createOrReplaceTempView("segmatch_events")
    return spark.sql("SELECT event_type, day, count(*) AS n, grouping_id() AS gid FROM segmatch_events GROUP BY event_type, day GROUPING SETS ((event_type), (day), ())")


PIVOTED = ["iterative", "progressive", "segmented"]


@query(f"""WITH found AS ({" UNION ALL ".join(f"SELECT '{d}' AS dict_id, text_id, t, u FROM ({sql_batch(d)})" for d in ("title", "author"))}),
counts AS (SELECT dict_id, count(DISTINCT (text_id, t, u)) AS spans, count(*) AS matches FROM found GROUP BY dict_id)
SELECT dict_id, {", ".join(f"spans AS {m}_spans, matches AS {m}_matches" for m in PIVOTED)} FROM counts""")
def agg_pivot_methods(spark, sf_dir):
    """Spans and matches that each method finds in each dictionary; the methods must agree, so SQL has one count for all."""
    toks = article_tokens(spark, sf_dir)
    found = [batch.METHODS[m](toks, index_of(spark, sf_dir, d), K, EPS, LONGEST).select(F.lit(d).alias("dict_id"), F.lit(m).alias("method"), "text_id", "t", "u") for d in ("title", "author") for m in PIVOTED]
    tall = reduce(DataFrame.unionByName, found)
    return tall.groupBy("dict_id").pivot("method", PIVOTED).agg(F.countDistinct("text_id", "t", "u").alias("spans"), F.count(F.lit(1)).alias("matches"))


@query("SELECT l_orderkey, l_linenumber, l_quantity::DOUBLE AS quantity, rk FROM (SELECT *, rank() OVER (PARTITION BY l_orderkey ORDER BY l_quantity DESC) AS rk FROM lineitem) WHERE rk <= 2")
def win_topk(spark, sf_dir):
    rk = F.rank().over(W.partitionBy("l_orderkey").orderBy(F.desc("quantity"))).cast("long")
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", F.col("l_quantity").cast("double").alias("quantity"))
    return lines.withColumn("rk", rk).where("rk <= 2")


@query(f"WITH {sql_index('part')} SELECT rid, tok, row_number() OVER w AS rn, rank() OVER (ORDER BY round(v, 9) DESC) AS rk, dense_rank() OVER (ORDER BY round(v, 9) DESC) AS dr FROM rv WINDOW w AS (ORDER BY round(v, 9) DESC, rid, tok)")
def win_rank_family(spark, sf_dir):
    p = index_of(spark, sf_dir, "part").postings.withColumn("s", F.round("v", 9))
    by = W.orderBy(F.desc("s"))
    return p.select("rid", "tok", F.row_number().over(W.orderBy(F.desc("s"), "rid", "tok")).cast("long").alias("rn"), F.rank().over(by).cast("long").alias("rk"), F.dense_rank().over(by).cast("long").alias("dr"))


@query("SELECT user_id, event_id, coalesce(lag(event_id) OVER w, -1) AS before, sum(value) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 DAY PRECEDING AND CURRENT ROW) > 100 AS busy FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def win_lag_ntile_range(spark, sf_dir):
    e = table(spark, sf_dir, "events").withColumn("at", F.unix_micros(F.col("ts").cast("timestamp")))
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    day = W.partitionBy("user_id").orderBy("at").rangeBetween(-86_400_000_000, 0)
    return e.select("user_id", "event_id", F.coalesce(F.lag("event_id").over(w), F.lit(-1)).alias("before"), (F.sum("value").over(day) > 100).alias("busy"))


_AUTHOR_SPANS = f"WITH {sql_index('author')}, {ARTICLES}, {TOKENS}, {sql_spans()}, {sql_vectors()}"


@query(f"{_AUTHOR_SPANS} SELECT text_id, t::INTEGER AS t, u::INTEGER AS u, count(*) AS tokens, round(sum(w * mx), 6) AS bound FROM qv GROUP BY text_id, t, u")
def win_running_weak(spark, sf_dir):
    """The ascending cumulative bound of each span."""
    parted = bounds.split_strong_weak(bounds.span_vectors(article_tokens(spark, sf_dir), index_of(spark, sf_dir, "author"), LONGEST), bounds.KEYS, EPS)
    return parted.groupBy(*bounds.KEYS).agg(F.count("*").alias("tokens"), F.max(F.round("cum", 6)).alias("bound"))


@query(f"""{_AUTHOR_SPANS}, nu AS (SELECT text_id, t, u, rid, sum(raw * v) AS num FROM qr JOIN rv USING (tok) WHERE v IS NOT NULL GROUP BY text_id, t, u, rid)
SELECT text_id, t::INTEGER AS t, u::INTEGER AS u, count(*) AS records, round(max(num), 6) AS best FROM nu GROUP BY text_id, t, u""")
def win_running_merge(spark, sf_dir):
    """Numerators as they grow from hit to hit, for every span."""
    found = batch.running(article_tokens(spark, sf_dir), index_of(spark, sf_dir, "author"), LONGEST)
    return found.select("text_id", "t", "u", "records", F.round("num", 6).alias("best"))


@query(f"WITH {ARTICLES}, {TOKENS} SELECT text_id, pos::INTEGER AS pos, coalesce(lead(pos) OVER (PARTITION BY text_id, tok ORDER BY pos), 0)::INTEGER AS following FROM tk")
def win_next_hit(spark, sf_dir):
    return article_tokens(spark, sf_dir).select("text_id", "pos", F.coalesce(F.lead("pos").over(W.partitionBy("text_id", "tok").orderBy("pos")), F.lit(0)).alias("following"))


@query(f"WITH {sql_index('title')} SELECT tok, df FROM df ORDER BY df DESC, tok LIMIT 50")
def sort_global_limit(spark, sf_dir):
    return index_of(spark, sf_dir, "title").stats.select("tok", "df").orderBy(F.desc("df"), "tok").limit(50)


@query("SELECT o_custkey, o_orderkey, o_totalprice::DOUBLE AS price FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS rn FROM orders) WHERE rn <= 3")
def sort_topk_per_group(spark, sf_dir):
    rn = F.row_number().over(W.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey"))
    return table(spark, sf_dir, "orders").select("o_custkey", "o_orderkey", "o_totalprice").withColumn("rn", rn).where("rn <= 3").select("o_custkey", "o_orderkey", F.col("o_totalprice").cast("double").alias("price"))


def _toks(spark, sf_dir, name) -> DataFrame:
    return records(spark, sf_dir, name).select(F.explode("toks").alias("tok"))


_SETS = f"WITH a AS (SELECT unnest(string_split(rec, ' ')) AS tok FROM ({sql_split('title')})), b AS (SELECT unnest(string_split(rec, ' ')) AS tok FROM ({sql_split('author')})) "


@query(_SETS + "SELECT tok FROM a UNION SELECT tok FROM b")
def set_union(spark, sf_dir):
    return _toks(spark, sf_dir, "title").union(_toks(spark, sf_dir, "author")).distinct()


@query(_SETS + "SELECT tok FROM a INTERSECT SELECT tok FROM b")
def set_intersect(spark, sf_dir):
    return _toks(spark, sf_dir, "title").intersect(_toks(spark, sf_dir, "author"))


@query(_SETS + "SELECT tok FROM a EXCEPT ALL SELECT tok FROM b")
def set_except(spark, sf_dir):
    return _toks(spark, sf_dir, "title").exceptAll(_toks(spark, sf_dir, "author"))


@query("SELECT p_partkey::BIGINT AS p_partkey, upper(p_name) AS up, substring(p_name, 2, 3) AS mid, length(p_name)::INTEGER AS n, translate(p_name, 'abc', 'xyz') AS tr, regexp_replace(p_name, '[aeiou]', '', 'g') AS cons, levenshtein(p_name, p_type)::INTEGER AS away FROM part")
def fn_string(spark, sf_dir):
    p = table(spark, sf_dir, "part")
    return p.select(F.col("p_partkey").cast("long").alias("p_partkey"), F.upper("p_name").alias("up"), F.substring("p_name", 2, 3).alias("mid"), F.length("p_name").alias("n"), F.translate("p_name", "abc", "xyz").alias("tr"), F.regexp_replace("p_name", "[aeiou]", "").alias("cons"), F.levenshtein("p_name", "p_type").alias("away"))


@query("SELECT doc_id, round(ln(n_chars), 6) AS l, round(ln(1 + n_chars), 6) AS l1, round(sqrt(n_chars), 6) AS r, round(exp(-n_chars / 1000.0), 6) AS e, greatest(n_chars, 500) AS g, n_chars % 7 AS m FROM documents WHERE n_chars > 0")
def fn_math(spark, sf_dir):
    n = F.col("n_chars")
    return table(spark, sf_dir, "documents").where(n > 0).select("doc_id", F.round(F.ln(n), 6).alias("l"), F.round(F.log1p(n), 6).alias("l1"), F.round(F.sqrt(n), 6).alias("r"), F.round(F.exp(-n / 1000.0), 6).alias("e"), F.greatest(n, F.lit(500)).alias("g"), F.pmod(n, F.lit(7)).alias("m"))


@query("SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 4) AS sq, len(list_filter(embedding, lambda x: x > 0))::INTEGER AS pos FROM embeddings")
def fn_array(spark, sf_dir):
    e = F.col("embedding")
    return table(spark, sf_dir, "embeddings").select("vec_id", F.round(F.aggregate(e, F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double")), 4).alias("sq"), F.size(F.filter(e, lambda x: x > 0)).alias("pos"))


@query(f"WITH {sql_index('part')} SELECT rid, count(*)::INTEGER AS n, round(sum(v * v), 6) AS sq FROM rv WHERE v IS NOT NULL GROUP BY rid")
def fn_map(spark, sf_dir):
    vec = index_of(spark, sf_dir, "part").forward()
    return vec.select("rid", F.size("vec").alias("n"), F.round(F.aggregate(F.map_values(F.transform_values("vec", lambda k, v: v * v)), F.lit(0.0), lambda s, x: s + x), 6).alias("sq"))


@query("SELECT event_id, (props->>'$.k')::BIGINT AS k FROM events")
def fn_json(spark, sf_dir):
    return table(spark, sf_dir, "events").select("event_id", F.from_json("props", "k bigint")["k"].alias("k"))


@query("SELECT o_orderkey, date_trunc('month', o_orderdate)::DATE::VARCHAR AS month, date_diff('day', DATE '1992-01-01', o_orderdate::DATE)::INTEGER AS days, extract(year FROM o_orderdate)::INTEGER AS y FROM orders")
def fn_date(spark, sf_dir):
    d = F.col("o_orderdate")
    return table(spark, sf_dir, "orders").select("o_orderkey", F.to_date(F.date_trunc("month", d)).cast("string").alias("month"), F.datediff(F.to_date(d), F.lit("1992-01-01").cast("date")).alias("days"), F.year(d).alias("y"))


@query("WITH q AS (SELECT embedding AS e FROM embeddings WHERE vec_id = 0) SELECT vec_id, round(list_cosine_similarity(embedding::DOUBLE[], (SELECT e FROM q)::DOUBLE[]), 5) AS sim FROM embeddings")
def fn_vector(spark, sf_dir):
    rows = table(spark, sf_dir, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("x"))
    q = rows.where("vec_id = 0").select(F.col("x").alias("q"))
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, v: s + v)
    sim = dot("x", "q") / F.sqrt(dot("x", "x") * dot("q", "q"))
    return rows.crossJoin(F.broadcast(q)).select("vec_id", F.round(sim, 5).alias("sim"))


@query("SELECT page_id, length(regexp_replace(regexp_replace(html, '(?s)<(script|style)[^>]*>.*?</(script|style)>', ' ', 'g'), '<[^>]*>', ' ', 'g')) AS n, regexp_extract(html, '<title>([^<]*)</title>', 1) AS title FROM pages")
def fn_html(spark, sf_dir):
    bare = F.regexp_replace(F.regexp_replace("html", "(?s)<(script|style)[^>]*>.*?</(script|style)>", " "), "<[^>]*>", " ")
    return table(spark, sf_dir, "pages").select("page_id", F.length(bare).cast("long").alias("n"), F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("title"))


@query("SELECT doc_id, md5(text) AS md5, sha256(text) AS sha FROM documents")
def fn_hash(spark, sf_dir):
    return table(spark, sf_dir, "documents").select("doc_id", F.md5("text").alias("md5"), F.sha2("text", 256).alias("sha"))


@query(f"WITH {ARTICLES}, {TOKENS} SELECT a.text_id, a.pos::INTEGER AS t, b.pos::INTEGER AS u, b.tok AS tok FROM tk a JOIN tk b ON a.text_id = b.text_id AND b.pos BETWEEN a.pos AND a.pos + 2")
def udtf_spans(spark, sf_dir):
    """A table function that emits the ends of a text's spans, called laterally from SQL."""

    class Spans:
        def eval(self, text: str, longest: int):
            toks = text.split(" ") if text else []
            for t in range(len(toks)):
                for u in range(t, min(t + longest, len(toks))):
                    yield t + 1, u + 1, toks[u]

    spark.udtf.register("segmatch_spans", F.udtf(Spans, returnType="t int, u int, tok string"))
    texts = article_tokens(spark, sf_dir).groupBy("text_id").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("pos", "tok"))), lambda x: x["tok"]), " ").alias("text"))
    texts.createOrReplaceTempView("segmatch_texts")
    return spark.sql("SELECT text_id, s.t, s.u, s.tok FROM segmatch_texts, LATERAL segmatch_spans(text, 3) s")


@query(f"WITH {ARTICLES}, {TOKENS} SELECT text_id, pos::INTEGER AS pos, regexp_replace(regexp_replace(tok, '[0-9]+', '9', 'g'), '[a-z]+', 'x', 'g') AS shape FROM tk")
def udf_shape(spark, sf_dir):
    """Shapes by a pandas function, one Arrow batch at a time."""
    @F.pandas_udf("string")
    def token_shape(s: pd.Series) -> pd.Series:
        return s.str.replace(r"[0-9]+", "9", regex=True).str.replace(r"[a-z]+", "x", regex=True)

    return article_tokens(spark, sf_dir).select("text_id", "pos", token_shape("tok").alias("shape"))


@query(f"WITH {sql_index('part')} SELECT a.rid AS rid, round(sum(a.v * b.v), 6) AS self FROM rv a JOIN rv b USING (rid, tok) GROUP BY a.rid")
def udf_dot(spark, sf_dir):
    """Dot products of vectors kept as JSON maps, by a pandas function: of each record with itself."""
    @F.pandas_udf("double")
    def dot(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series([sum(v * y[k] for k, v in x.items() if k in y) for x, y in zip(a.map(json.loads), b.map(json.loads), strict=True)], dtype="float64")

    vec = index_of(spark, sf_dir, "part").forward().select("rid", F.to_json("vec").alias("vec"))
    return vec.select("rid", F.round(dot("vec", "vec"), 6).alias("self"))


@query(f"WITH {sql_index('part')} SELECT tok, round(max(v), 6) AS top FROM rv WHERE v IS NOT NULL GROUP BY tok")
def udaf_topk(spark, sf_dir):
    """A grouped aggregate in pandas: the greatest weight of each token."""
    @F.pandas_udf("double")
    def greatest(v: pd.Series) -> float:
        return float(v.max())

    return index_of(spark, sf_dir, "part").postings.groupBy("tok").agg(F.round(greatest("v"), 6).alias("top"))


@query(f"WITH {sql_index('part')} SELECT rid, tok, round(ln(1 + tf::DOUBLE) * idf, 6) AS raw FROM tf JOIN df USING (tok)")
def sqlfn_weight(spark, sf_dir):
    """The weight as a SQL function, which the optimiser inlines."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION segmatch_weight(tf BIGINT, idf DOUBLE) RETURNS DOUBLE RETURN ln(1 + tf) * idf")
    rows = index.term_counts(records(spark, sf_dir, "part")).join(index_of(spark, sf_dir, "part").stats, "tok")
    rows.createOrReplaceTempView("segmatch_tf")
    return spark.sql("SELECT rid, tok, round(segmatch_weight(tf, idf), 6) AS raw FROM segmatch_tf")
