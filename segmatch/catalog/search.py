"""Dictionaries, indexes, splits, top-k searches, sweeps and costs."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from segmatch.catalog.common import ARTICLES, CITATIONS, EPS, K, LONGEST, SPLIT, TOKENS, WORDS, index_of, once, records, sql_batch, sql_index, sql_records, sql_spans, sql_vectors
from segmatch.functions.text import unit_rows, word_rows, words
from segmatch.operators import batch, bounds, cost, features, held, lowerbound, passages, similarity, topk
from segmatch.plans import workloads
from segmatch.sources.tables import stored, table

Q: dict = {}
SQL: dict[str, str] = {}


def query(f):
    Q[f.__name__] = f
    return f


def union(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)


#: Words of the longest title.
TITLE_WORDS = 20


def article_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    return once(spark, sf_dir, "article_words", lambda: workloads.article_words(spark, sf_dir))


@query
def dict_profile(spark, sf_dir):
    return union([cost.dict_profile(records(spark, sf_dir, d), d) for d in ("title", "author", "part", "venue")])


SQL["dict_profile"] = "WITH " + ", ".join(f"{d} AS ({sql_records(d)})" for d in ("title", "author", "part", "venue")) + " " + " UNION ALL ".join(
    f"""SELECT '{d}' AS dict_id, (SELECT count(*) FROM {d}) AS records, (SELECT round(avg(len(toks)), 6) FROM {d}) AS avg_len, count(*) AS tokens, sum(df)::BIGINT AS postings, max(df) AS longest
FROM (SELECT tok, count(DISTINCT rid) AS df FROM (SELECT rid, unnest(toks) AS tok FROM {d}) GROUP BY tok)""" for d in ("title", "author", "part", "venue"))


@query
def text_profile(spark, sf_dir):
    return cost.text_profile(workloads.article_words(spark, sf_dir), "articles").unionByName(cost.text_profile(word_rows(workloads.citations(spark, sf_dir)), "citations"))


SQL["text_profile"] = f"""WITH {ARTICLES}, {TOKENS}, {CITATIONS.replace("texts AS", "texts2 AS")}, {TOKENS.replace("tk AS", "tk2 AS").replace("FROM texts)", "FROM texts2)")}
SELECT 'articles' AS source, count(*) AS texts, round(avg(n), 6) AS avg_tokens FROM (SELECT text_id, count(*) AS n FROM tk GROUP BY text_id)
UNION ALL SELECT 'citations', count(*), round(avg(n), 6) FROM (SELECT text_id, count(*) AS n FROM tk2 GROUP BY text_id)"""


@query
def doc_tokens(spark, sf_dir):
    return word_rows(table(spark, sf_dir, "benchmark").select(F.col("item_id").alias("text_id"), "text"))


SQL["doc_tokens"] = f"WITH texts AS (SELECT item_id AS text_id, text FROM benchmark), {TOKENS} SELECT text_id, pos::INTEGER AS pos, tok FROM tk"


@query
def segments_all(spark, sf_dir):
    toks = workloads.articles(spark, sf_dir).select("text_id", words(F.col("text")).alias("units"))
    rows = features.span_rows(toks, LONGEST)
    return rows.select("text_id", "t", "u", F.array_join(features.inside(F.col("units"), F.col("t"), F.col("u")), " ").alias("span"))


SQL["segments_all"] = f"""WITH {ARTICLES}, {TOKENS}, {sql_spans()}
SELECT sp.text_id, t::INTEGER AS t, u::INTEGER AS u, string_agg(tok, ' ' ORDER BY pos) AS span FROM sp JOIN tk ON tk.text_id = sp.text_id AND pos BETWEEN t AND u GROUP BY sp.text_id, t, u"""


@query
def token_stats(spark, sf_dir):
    return index_of(spark, sf_dir, "title").stats.select("tok", "df", F.round("idf", 6).alias("idf"), F.round("max_v", 6).alias("max_v"))


SQL["token_stats"] = f"WITH {sql_index('title')} SELECT tok, any_value(df) AS df, round(any_value(idf), 6) AS idf, round(coalesce(max(v), 0), 6) AS max_v FROM rv JOIN df USING (tok) GROUP BY tok"


@query
def postings_head(spark, sf_dir):
    rk = F.row_number().over(W.partitionBy("tok").orderBy(F.desc(F.round("v", 9)), "rid"))
    return index_of(spark, sf_dir, "title").postings.withColumn("rk", rk).where("rk <= 10").select("tok", "rid", F.round("v", 6).alias("v"), "rk")


SQL["postings_head"] = f"""WITH {sql_index('title')} SELECT tok, rid, round(v, 6) AS v, rk::INTEGER AS rk FROM (
SELECT *, row_number() OVER (PARTITION BY tok ORDER BY round(v, 9) DESC, rid) AS rk FROM rv WHERE v IS NOT NULL) WHERE rk <= 10"""


@query
def weights_sumsq(spark, sf_dir):
    return index_of(spark, sf_dir, "part", norm="sumsq").postings.select("rid", "tok", F.round("v", 6).alias("v"))


SQL["weights_sumsq"] = f"WITH {sql_index('part', norm='sumsq')} SELECT rid, tok, round(v, 6) AS v FROM rv WHERE v IS NOT NULL"


@query
def idf_smooth(spark, sf_dir):
    return index_of(spark, sf_dir, "part", idf_kind="smooth").postings.select("rid", "tok", F.round("v", 6).alias("v"))


SQL["idf_smooth"] = f"WITH {sql_index('part', idf='smooth')} SELECT rid, tok, round(v, 6) AS v FROM rv WHERE v IS NOT NULL"


@query
def pair_similarity(spark, sf_dir):
    p = index_of(spark, sf_dir, "part").postings
    return similarity.tfidf_pairs(p.withColumnRenamed("rid", "q"), p).select("q", "rid", F.round("score", 6).alias("score"))


SQL["pair_similarity"] = f"WITH {sql_index('part')} SELECT a.rid AS q, b.rid AS rid, round(sum(a.v * b.v), 6) AS score FROM rv a JOIN rv b USING (tok) GROUP BY a.rid, b.rid"


def sentences(spark, sf_dir):
    """Query tokens (qid, tok, idf, max_v): benchmark sentences against the title dictionary."""
    ix = index_of(spark, sf_dir, "title")
    rows = records(spark, sf_dir, "bench").select(F.col("rid").alias("qid"), F.explode("toks").alias("tok"))
    return bounds.known_tokens(rows, ix), ix


SENTENCES = f"""{sql_index('title')}, bd AS ({sql_records('bench')}), qt AS (SELECT rid AS qid, tok, count(*) AS tf FROM (SELECT rid, unnest(toks) AS tok FROM bd) GROUP BY rid, tok),
mx AS (SELECT tok, max(v) AS mx FROM rv GROUP BY tok),
qr AS (SELECT qid, tok, coalesce(idf, ln((SELECT n FROM n)::DOUBLE)) AS idf, ln(1 + tf::DOUBLE) * coalesce(idf, ln((SELECT n FROM n)::DOUBLE)) AS raw, coalesce(mx, 0) AS mx FROM qt LEFT JOIN df USING (tok) LEFT JOIN mx USING (tok)),
qv AS (SELECT * FROM (SELECT qid, tok, idf, mx, raw / nullif(sqrt(sum(raw * raw) OVER (PARTITION BY qid)), 0) AS w FROM qr) WHERE w IS NOT NULL)"""


def _split(spark, sf_dir, order):
    rows, ix = sentences(spark, sf_dir)
    out = bounds.split_strong_weak(bounds.vectors(rows, ["qid"], ix.norm), ["qid"], EPS, order)
    return out.select("qid", "tok", F.round("w", 6).alias("w"), "strong", F.round("slack", 6).alias("slack"))


def _split_sql(order):
    return f"""WITH {SENTENCES}, so AS (SELECT *, round(sum(w * mx) OVER (PARTITION BY qid ORDER BY {order}, tok DESC ROWS UNBOUNDED PRECEDING), 9) >= {EPS} AS strong FROM qv)
SELECT qid, tok, round(w, 6) AS w, strong, round(sum(CASE WHEN strong THEN 0 ELSE w * mx END) OVER (PARTITION BY qid), 6) AS slack FROM so"""


@query
def split_strong_weak(spark, sf_dir):
    return _split(spark, sf_dir, "weight")


@query
def split_by_idf(spark, sf_dir):
    return _split(spark, sf_dir, "idf")


SQL["split_strong_weak"], SQL["split_by_idf"] = _split_sql("w"), _split_sql("idf")


def _simple(k=K, **how):
    def run(spark, sf_dir):
        rows, ix = sentences(spark, sf_dir)
        return topk.simple(rows, ix, ["qid"], k, EPS, **how)

    return run


def _simple_sql(k=K, op=">="):
    return f"""WITH {SENTENCES}, sc AS (SELECT qid, rid, sum(w * v) AS s FROM qv JOIN rv USING (tok) GROUP BY qid, rid HAVING round(sum(w * v), 9) {op} {EPS})
SELECT qid, rank::INTEGER AS rank, rid, round(s, 6) AS score FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY round(s, 9) DESC, rid) AS rank FROM sc) WHERE rank <= {k}"""


Q |= {"simple_topk": _simple(), "simple_topk_k1": _simple(1), "simple_topk_strict": _simple(strict=True), "simple_all_lists": _simple(split=False), "simple_by_idf": _simple(order="idf")}
SQL |= {"simple_topk": _simple_sql(), "simple_topk_k1": _simple_sql(1), "simple_topk_strict": _simple_sql(op=">"), "simple_all_lists": _simple_sql(), "simple_by_idf": _simple_sql()}


@query
def simple_early_stop(spark, sf_dir):
    """Whole lists in blocks of falling weight, until what is ahead can't matter; by workers that hold the dictionary."""
    rows, ix = sentences(spark, sf_dir)
    found = held.search_queries(rows.select("qid", "tok"), ix, K, EPS)
    return found.select("qid", F.posexplode("found").alias("place", "x")).select("qid", (F.col("place") + 1).alias("rank"), F.col("x.rid").alias("rid"), F.round("x.score", 6).alias("score"))


SQL["simple_early_stop"] = _simple_sql()


def _cursor(tighter):
    def run(spark, sf_dir):
        rows, ix = sentences(spark, sf_dir)
        found = held.search_queries(rows.select("qid", "tok"), ix, K, EPS, tighter=tighter)
        return found.select("qid", F.size("found").alias("found"), "strong", "postings", "candidates", "points")

    return run


#: What the search with early stop reads, under the tighter bound of a candidate and under the same bound for all.
Q |= {"simple_cursor": _cursor(True), "simple_cursor_uniform": _cursor(False)}


@query
def global_strong(spark, sf_dir):
    toks, ix = article_tokens(spark, sf_dir), index_of(spark, sf_dir, "title")
    strong = bounds.global_strong(cost.split_spans(toks, ix, LONGEST, EPS)).withColumn("s", F.lit(True))
    return toks.join(strong, ["text_id", "tok"], "left").select("text_id", "pos", "tok", F.coalesce("s", F.lit(False)).alias("strong"))


def _parted(name="title", eps=EPS):
    return f"WITH {sql_index(name)}, {ARTICLES}, {TOKENS}, {sql_spans()}, {sql_vectors()}, {SPLIT.format(eps=eps)}"


SQL["global_strong"] = f"""{_parted()} SELECT text_id, pos::INTEGER AS pos, tok, (text_id, tok) IN (SELECT (text_id, tok) FROM sw WHERE strong) AS strong FROM tk"""


def _batch(method, name, texts=article_tokens, **how):
    def run(spark, sf_dir):
        return batch.METHODS[method](texts(spark, sf_dir), index_of(spark, sf_dir, name), **{"k": K, "eps": EPS, "longest": LONGEST, **how})

    return run


for _d in ("title", "author"):
    for _m in batch.METHODS:
        # Titles have up to TITLE_WORDS words, so shorter spans alone would leave out the matches of longer ones.
        _longest = TITLE_WORDS if _d == "title" and _m != "progressive" else LONGEST
        Q[f"batch_{_m}_{_d}"] = _batch(_m, _d, longest=_longest)
        SQL[f"batch_{_m}_{_d}"] = sql_batch(_d, longest=_longest)
Q["batch_segmented_conv"] = _batch("segmented", "title", lambda s, d: stored(word_rows(workloads.citations(s, d)), "tokens"))
SQL["batch_segmented_conv"] = sql_batch("title", texts=CITATIONS)
for _m in ("iterative", "progressive", "segmented"):
    Q[f"batch_{_m}_strict"] = _batch(_m, "author", strict=True)
    SQL[f"batch_{_m}_strict"] = sql_batch("author").replace(f"9) >= {EPS}", f"9) > {EPS}")
    Q[f"batch_{_m}_join"] = _batch(_m, "author", plan="join")
    SQL[f"batch_{_m}_join"] = sql_batch("author")
Q["batch_segmented_by_rule"] = _batch("segmented", "title", short=None)
SQL["batch_segmented_by_rule"] = sql_batch("title")
Q["batch_oov_zero"] = _batch("segmented", "author", oov="zero")
SQL["batch_oov_zero"] = sql_batch("author", oov="zero")


@query
def batch_eps1(spark, sf_dir):
    """A threshold of 1 turns the dictionary off."""
    texts = article_tokens(spark, sf_dir).agg(F.countDistinct("text_id").alias("texts"))
    return texts.crossJoin(_batch("segmented", "title", eps=1.0)(spark, sf_dir).agg(F.count("*").alias("matches")))


SQL["batch_eps1"] = f"WITH {ARTICLES}, {TOKENS} SELECT count(DISTINCT text_id) AS texts, 0::BIGINT AS matches FROM tk"
ORDER_DICTS = ["customer", "nation", "part", "supplier"]


@query
def multi_dict_topk(spark, sf_dir):
    """Several dictionaries over the same texts, each with its own index."""
    toks = stored(unit_rows(workloads.labelled_orders(spark, sf_dir)), "units")
    parts = [batch.segmented(toks, index_of(spark, sf_dir, d), K, EPS, 4).withColumn("dict_id", F.lit(d)) for d in ORDER_DICTS]
    return union(parts).select("dict_id", "text_id", "t", "u", "rank", "rid", "score")


def _count(found: DataFrame, name: str, value) -> DataFrame:
    return found.agg(F.lit(value).alias(name), F.countDistinct("text_id", "t", "u").alias("spans"), F.count("*").alias("matches"))


def _count_sql(inner: str, name: str, value) -> str:
    return f"SELECT {value} AS {name}, count(DISTINCT (text_id, t, u)) AS spans, count(*) AS matches FROM ({inner})"


def _sweep(name, values, make, sql):
    Q[name[0]] = lambda spark, sf_dir: union([_count(make(v)(spark, sf_dir), name[1], v) for v in values])
    SQL[name[0]] = " UNION ALL ".join(_count_sql(sql(v), name[1], f"{v}::DOUBLE" if isinstance(v, float) else f"{v}::INTEGER") for v in values)


_sweep(("eps_sweep_matches", "eps"), [0.3, 0.5, 0.7, 0.9], lambda v: _batch("segmented", "author", eps=v), lambda v: sql_batch("author", eps=v))
_sweep(("k_sweep", "k"), [1, 5, 10, 50], lambda v: _batch("segmented", "author", k=v), lambda v: sql_batch("author", k=v))


def _sized(percent):
    def run(spark, sf_dir):
        return batch.segmented(article_tokens(spark, sf_dir), index_of(spark, sf_dir, "author", percent), K, EPS, LONGEST)

    return run


_sweep(("dbsize_sweep_matches", "percent"), [10, 25, 50, 75, 100], _sized, lambda v: sql_batch("author", percent=v))


@query
def eps_sweep_strong(spark, sf_dir):
    toks, ix = article_tokens(spark, sf_dir), index_of(spark, sf_dir, "title")
    return union([cost.strong_profile(toks, ix, LONGEST, e, "title").select(F.lit(e).alias("eps"), "strong", "strong_postings") for e in (0.3, 0.5, 0.7, 0.9)])


def _strong_sql(name, eps):
    return f"""SELECT '{name}' AS dict_id, {eps}::DOUBLE AS eps, count(*) AS tokens, count(*) FILTER (WHERE s) AS strong, coalesce(sum(CASE WHEN s THEN df END), 0)::BIGINT AS strong_postings, sum(df)::BIGINT AS all_postings
FROM ({_parted(name, eps)} SELECT (text_id, tok) IN (SELECT (text_id, tok) FROM sw WHERE strong) AS s, coalesce(df, 0) AS df FROM tk LEFT JOIN df USING (tok))"""


SQL["eps_sweep_strong"] = " UNION ALL ".join(f"SELECT eps, strong, strong_postings FROM ({_strong_sql('title', e)})" for e in (0.3, 0.5, 0.7, 0.9))


@query
def strong_profile(spark, sf_dir):
    toks = article_tokens(spark, sf_dir)
    return union([cost.strong_profile(toks, index_of(spark, sf_dir, d), LONGEST, EPS, d) for d in ("title", "author")])


SQL["strong_profile"] = " UNION ALL ".join(f"SELECT dict_id, tokens, strong, strong_postings, all_postings FROM ({_strong_sql(d, EPS)})" for d in ("title", "author"))


@query
def cost_merges(spark, sf_dir):
    return cost.list_merges(article_tokens(spark, sf_dir), index_of(spark, sf_dir, "title"), LONGEST, EPS)


SQL["cost_merges"] = f"""{_parted()}, gs AS (SELECT text_id, pos FROM tk WHERE (text_id, tok) IN (SELECT (text_id, tok) FROM sw WHERE strong))
SELECT 'iterative' AS method, sum(greatest(s - 1, 0))::BIGINT AS n FROM (SELECT count(*) FILTER (WHERE strong) AS s FROM sw GROUP BY text_id, t, u)
UNION ALL SELECT 'progressive', sum(least(pos, {LONGEST}) - 1)::BIGINT FROM tk
UNION ALL SELECT 'segmented', count(*) FROM gs a JOIN gs b ON a.text_id = b.text_id AND b.pos > a.pos AND b.pos - a.pos < {LONGEST}"""


@query
def cost_fetches(spark, sf_dir):
    return cost.fetches(article_tokens(spark, sf_dir), index_of(spark, sf_dir, "title"), LONGEST, EPS)


SQL["cost_fetches"] = f"""{_parted()} SELECT 'naive' AS method, count(*) AS n FROM sw WHERE strong
UNION ALL SELECT 'iterative', count(DISTINCT (text_id, tok)) FROM sw WHERE strong UNION ALL SELECT 'segmented', count(DISTINCT (text_id, tok)) FROM sw WHERE strong
UNION ALL SELECT 'progressive', count(DISTINCT (text_id, tok)) FROM tk"""

_CANDIDATES = f""", pa AS (SELECT text_id, t, u, rid, sum(w * v) AS partial FROM sw JOIN rv USING (tok) WHERE strong GROUP BY text_id, t, u, rid),
sl AS (SELECT text_id, t, u, sum(CASE WHEN strong THEN 0 ELSE w * mx END) AS slack FROM sw GROUP BY text_id, t, u),
pk AS (SELECT *, row_number() OVER (PARTITION BY text_id, t, u ORDER BY partial DESC) AS place FROM pa),
kt AS (SELECT text_id, t, u, max(CASE WHEN place = {K} THEN partial END) AS kth FROM pk GROUP BY text_id, t, u),
ca AS (SELECT pa.*, slack FROM pa JOIN sl USING (text_id, t, u) JOIN kt USING (text_id, t, u) WHERE partial + slack >= greatest({EPS}, coalesce(kth, 0)) - 1e-9)"""


@query
def cost_candidates(spark, sf_dir):
    return cost.candidate_counts(article_tokens(spark, sf_dir), index_of(spark, sf_dir, "author"), LONGEST, EPS, K)


SQL["cost_candidates"] = f"{_parted('author')}{_CANDIDATES} SELECT 'before' AS method, count(*) AS n FROM pa UNION ALL SELECT 'after', count(*) FROM ca"


@query
def cost_point_queries(spark, sf_dir):
    return cost.point_queries(article_tokens(spark, sf_dir), index_of(spark, sf_dir, "author"), LONGEST, EPS, K)


_GLOBAL = """gl AS (SELECT DISTINCT text_id, tok FROM sw WHERE strong),
gf AS (SELECT sw.*, gl.tok IS NOT NULL AS gs FROM sw LEFT JOIN gl ON gl.text_id = sw.text_id AND gl.tok = sw.tok),
gp AS (SELECT text_id, t, u, sum(CASE WHEN gs THEN 0 ELSE 1 END) AS n_weak, sum(CASE WHEN gs THEN 0 ELSE w * mx END) AS slack FROM gf GROUP BY text_id, t, u),
gm AS (SELECT text_id, t, u, rid, sum(w * v) AS partial FROM gf JOIN rv USING (tok) WHERE gs GROUP BY text_id, t, u, rid)"""
SQL["cost_point_queries"] = f"""{_parted('author')}{_CANDIDATES}, {_GLOBAL}
SELECT 'naive' AS method, count(*) AS n FROM ca WHERE slack > 0 UNION ALL SELECT 'iterative', count(DISTINCT (text_id, rid)) FROM ca WHERE slack > 0
UNION ALL SELECT 'segmented', count(DISTINCT (text_id, rid)) FROM gm JOIN gp USING (text_id, t, u) WHERE n_weak > 0 AND partial + slack >= {EPS} - 1e-9"""


@query
def cost_units(spark, sf_dir):
    """Postings merged by each method: the stand-in for time."""
    return cost.units(article_tokens(spark, sf_dir), index_of(spark, sf_dir, "title"), LONGEST, EPS, K)


SQL["cost_units"] = f"""{_parted()}, gs AS (SELECT text_id, pos, tok FROM tk WHERE (text_id, tok) IN (SELECT (text_id, tok) FROM sw WHERE strong))
SELECT 'iterative' AS method, sum(df)::BIGINT AS postings FROM sw JOIN df USING (tok) WHERE strong
UNION ALL SELECT 'progressive', sum(df * least(pos, {LONGEST}))::BIGINT FROM tk JOIN df USING (tok)
UNION ALL SELECT 'segmented', sum(df * least(pos, {LONGEST}))::BIGINT FROM gs JOIN df USING (tok)"""


COSTED = ["iterative", "progressive", "segmented", "by_rule", "lower_bound", "naive"]


def _work(name):
    def run(spark, sf_dir):
        return cost.work(article_tokens(spark, sf_dir), index_of(spark, sf_dir, name), COSTED, LONGEST, EPS, K)

    return run


#: Work as the methods do it, counted in the workers, by method; and by text, in the order of Iterative's time.
Q |= {"work_title": _work("title"), "work_author": _work("author")}


@query
def work_curve(spark, sf_dir):
    """Units and milliseconds of each text, texts in the order of Iterative's milliseconds."""
    return cost.curve(held.measure(article_tokens(spark, sf_dir), index_of(spark, sf_dir, "title"), ["iterative", "segmented", "lower_bound"], K, EPS, LONGEST))


@query
def work_ratios(spark, sf_dir):
    """Speed-ups over texts: mean and greatest of Iterative to Segmented, of Segmented to the lower bound, of Progressive to Iterative."""
    return cost.ratios(held.measure(article_tokens(spark, sf_dir), index_of(spark, sf_dir, "title"), ["iterative", "progressive", "segmented", "lower_bound"], K, EPS, LONGEST))


@query
def lower_bound_title(spark, sf_dir):
    return lowerbound.greedy(lowerbound.span_costs(article_tokens(spark, sf_dir), index_of(spark, sf_dir, "title"), LONGEST))


@query
def lower_bound_optimal(spark, sf_dir):
    return lowerbound.optimal(lowerbound.span_costs(article_tokens(spark, sf_dir), index_of(spark, sf_dir, "title"), LONGEST))


_COSTS = f"""{_parted()}{_CANDIDATES}, po AS (SELECT text_id, t, u, count(*) AS points FROM ca WHERE slack > 0 GROUP BY text_id, t, u),
rd AS (SELECT text_id, t, u, sum(df) AS postings FROM sw JOIN df USING (tok) WHERE strong GROUP BY text_id, t, u),
sc AS (SELECT s.text_id, s.t, s.u, coalesce(postings, 0) + {lowerbound.POINT} * coalesce(points, 0) AS c FROM (SELECT DISTINCT text_id, t, u FROM sw) s LEFT JOIN rd USING (text_id, t, u) LEFT JOIN po USING (text_id, t, u))""".replace("WITH ", "WITH RECURSIVE ", 1)
SQL["lower_bound_optimal"] = f"""{_COSTS}, ec AS (SELECT text_id, u, list({{'t': t, 'c': c}}) AS cells FROM sc GROUP BY text_id, u), ln AS (SELECT text_id, max(u) AS n FROM sc GROUP BY text_id),
dp AS (SELECT text_id, n, 0 AS i, [0.0::DOUBLE] AS d FROM ln UNION ALL
SELECT dp.text_id, n, i + 1, list_append(d, greatest(d[i + 1], coalesce(list_max(list_transform(cells, lambda c: d[c.t] + c.c)), 0))) FROM dp LEFT JOIN ec ON ec.text_id = dp.text_id AND ec.u = i + 1 WHERE i < n)
SELECT text_id, d[n + 1] AS lb FROM dp WHERE i = n"""
SQL["lower_bound_title"] = f"""{_COSTS}, gr AS (SELECT DISTINCT text_id, 0 AS step, 0.0::DOUBLE AS lb, []::STRUCT(a BIGINT, b BIGINT)[] AS took FROM sc UNION ALL
SELECT text_id, step + 1, lb + c, list_append(took, {{'a': t, 'b': u}}) FROM (
  SELECT gr.text_id, step, lb, took, t, u, c, row_number() OVER (PARTITION BY gr.text_id ORDER BY c DESC, t, u) AS place FROM gr JOIN sc ON sc.text_id = gr.text_id
  WHERE len(list_filter(took, lambda x: NOT (u < x.a OR x.b < t))) = 0) WHERE place = 1)
SELECT text_id, arg_max(lb, step) AS lb, max(step) AS picked FROM gr GROUP BY text_id"""


@query
def contamination_spans(spark, sf_dir):
    """Documents that carry a benchmark sentence, and where it first stands; an equal span has the similarity 1."""
    docs = table(spark, sf_dir, "documents").select("doc_id", words(F.col("text")).alias("toks"))
    found = passages.find(docs, "doc_id", records(spark, sf_dir, "bench").select(F.col("rid").alias("item"), "toks"))
    return found.select("doc_id", "item", "t", "u", F.lit(1.0).alias("score"))


SQL["contamination_spans"] = f"""WITH bd AS ({sql_records('bench')}), dt AS (SELECT doc_id, ' ' || array_to_string(regexp_extract_all(lower(text), '{WORDS}'), ' ') || ' ' AS flat FROM documents),
pl AS (SELECT doc_id, rid AS item, (len(string_split(flat[1:strpos(flat, ' ' || rec || ' ')], ' ')) - 1)::INTEGER AS t, len(toks) AS n FROM dt JOIN bd ON contains(flat, ' ' || rec || ' '))
SELECT doc_id, item, t, (t + n - 1)::INTEGER AS u, 1.0::DOUBLE AS score FROM pl"""


@query
def page_spans(spark, sf_dir):
    """Whole web pages without markup against the title dictionary."""
    toks = stored(word_rows(workloads.page_texts(spark, sf_dir)), "tokens")
    return batch.segmented(toks, index_of(spark, sf_dir, "title"), K, EPS, 4)


_BARE = "html"
for _pattern in workloads.MARKUP:
    _BARE = f"regexp_replace({_BARE}, '{_pattern}', ' ', 'g')"
SQL["page_spans"] = sql_batch("title", longest=4, texts=f"texts AS (SELECT page_id AS text_id, {_BARE} AS text FROM pages)")


@query
def exact_lookup(spark, sf_dir):
    """Spans whose words are a record: the floor for any similarity."""
    return similarity.exact_lookup(segments_all(spark, sf_dir), records(spark, sf_dir, "author"))


SQL["exact_lookup"] = f"WITH d AS ({sql_records('author')}), s AS ({SQL['segments_all']}) SELECT text_id, t, u, rid FROM s JOIN d ON rec = span"
