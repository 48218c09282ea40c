"""Indexes shared by queries of one session, and the SQL that the twins have in common."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from segmatch.plans import dictionary, index, workloads
from segmatch.sources.tables import stored

_BUILT: dict = {}

def once(spark: SparkSession, sf_dir: str, name: str, make) -> DataFrame:
    """A table that several queries share, written once in a session."""
    key = (spark.sparkContext.applicationId, sf_dir, name, "table")
    if key not in _BUILT:
        _BUILT[key] = stored(make(), name)
    return _BUILT[key]


WORDS = r"[\p{L}\p{N}]+"
UNITS = r"[\p{L}\p{N}]+|[^\s\p{L}\p{N}]"
LONGEST, EPS, K = 6, 0.5, 10


def records(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    if name in dictionary.BUILDERS:
        return dictionary.BUILDERS[name](spark, sf_dir)
    if name == "bench":
        return dictionary.passages(spark, sf_dir)
    if name.startswith("author_"):
        return dictionary.authors_of(spark, sf_dir, name.split("_")[1])
    return workloads.order_indexes(spark, sf_dir)[name]


def index_of(spark: SparkSession, sf_dir: str, name: str, percent: int = 100, **how) -> index.DictIndex:
    """The index of a dictionary, built once in a session."""
    key = (spark.sparkContext.applicationId, sf_dir, name, percent, tuple(sorted(how.items())))
    if key not in _BUILT:
        d = records(spark, sf_dir, name)
        _BUILT[key] = index.build(dictionary.subset(d, percent) if percent < 100 else d, **how)
    return _BUILT[key]


def sql_split(name: str, where: str = "") -> str:
    split, low, high, source = {"title": (r"[.!?\n]+", 3, 20, "documents"), "author": (r"[.,!?\n]+", 2, 4, "documents"), "bench": (r"[.!?\n]+", 3, 100000, "benchmark")}[name]
    return f"""SELECT DISTINCT array_to_string(w, ' ') AS rec FROM (
      SELECT regexp_extract_all(lower(s), '{WORDS}') AS w FROM (SELECT unnest(regexp_split_to_array(text, '{split}')) AS s FROM {source} {where}))
      WHERE len(w) BETWEEN {low} AND {high}"""


def sql_names(source: str, column: str) -> str:
    return f"SELECT DISTINCT array_to_string(regexp_extract_all(lower({column}), '{WORDS}'), ' ') AS rec FROM {source} WHERE len(regexp_extract_all(lower({column}), '{WORDS}')) > 0"


def sql_records(name: str) -> str:
    """rid, rec, toks."""
    if name.startswith("author_"):
        recs = sql_split("author", f"WHERE lang = '{name.split('_')[1]}'")
    elif name in ("title", "author", "bench"):
        recs = sql_split(name)
    elif name == "venue":
        recs = f"""SELECT DISTINCT rec FROM (SELECT array_to_string(regexp_extract_all(lower(regexp_replace(regexp_extract(html, '<title>([^<]*)</title>', 1), '&[a-z]+;', ' ', 'g')), '{WORDS}'), ' ') AS rec FROM pages) WHERE rec <> ''"""
    else:
        recs = sql_names(*{"part": ("part", "p_name"), "customer": ("customer", "c_name"), "nation": ("nation", "n_name"), "supplier": ("supplier", "s_name")}[name])
    return f"SELECT row_number() OVER (ORDER BY rec) AS rid, rec, string_split(rec, ' ') AS toks FROM ({recs})"


def sql_index(name: str, percent: int = 100, norm: str = "l2", idf: str = "plain", p: str = "") -> str:
    """CTEs {p}d, {p}n, {p}df and {p}rv(rid, tok, v)."""
    only = f" WHERE rid % 100 < {percent}" if percent < 100 else ""
    size = "sqrt(sum(raw * raw) OVER (PARTITION BY rid))" if norm == "l2" else "(sum(raw * raw) OVER (PARTITION BY rid))"
    ratio = f"(SELECT n FROM {p}n)::DOUBLE / count(*)"
    return f"""{p}d AS (SELECT * FROM ({sql_records(name)}){only}),
{p}n AS (SELECT count(*) AS n FROM {p}d),
{p}tf AS (SELECT rid, tok, count(*) AS tf FROM (SELECT rid, unnest(toks) AS tok FROM {p}d) GROUP BY rid, tok),
{p}df AS (SELECT tok, count(*) AS df, {f"ln({ratio})" if idf == "plain" else f"ln(1 + {ratio})"} AS idf FROM {p}tf GROUP BY tok),
{p}rw AS (SELECT rid, tok, ln(1 + tf::DOUBLE) * idf AS raw FROM {p}tf JOIN {p}df USING (tok)),
{p}rv AS (SELECT rid, tok, raw / nullif({size}, 0) AS v FROM {p}rw)"""


ARTICLES = "texts AS (SELECT item_id AS text_id, text FROM benchmark)"
TOKENS = f"tk AS (SELECT text_id, unnest(w) AS tok, generate_subscripts(w, 1) AS pos FROM (SELECT text_id, regexp_extract_all(lower(text), '{WORDS}') AS w FROM texts))"
CITATIONS = f"""texts AS (SELECT text_id, min(text) AS text FROM (
  SELECT conv_id * 100 + turn AS text_id, array_to_string(regexp_extract_all(lower(text), '{WORDS}'), ' ') AS text FROM conversations) GROUP BY text_id)"""


def sql_spans(longest: int = LONGEST) -> str:
    return f"""sp AS (SELECT a.text_id, a.pos AS t, b.pos AS u FROM tk a JOIN tk b ON a.text_id = b.text_id AND b.pos BETWEEN a.pos AND a.pos + {longest - 1})"""


def sql_vectors(longest: int = LONGEST, oov: str = "rare", p: str = "") -> str:
    """CTEs sp, {p}qv(text_id, t, u, tok, tf, idf, w, mx)."""
    unknown = f"ln((SELECT n FROM {p}n)::DOUBLE)" if oov == "rare" else "0.0"
    return f"""{p}st AS (SELECT sp.text_id, t, u, tok, count(*) AS tf FROM sp JOIN tk ON tk.text_id = sp.text_id AND pos BETWEEN t AND u GROUP BY sp.text_id, t, u, tok),
{p}mx AS (SELECT tok, max(v) AS mx FROM {p}rv GROUP BY tok),
{p}qr AS (SELECT text_id, t, u, tok, tf, coalesce(idf, {unknown}) AS idf, ln(1 + tf::DOUBLE) * coalesce(idf, {unknown}) AS raw, coalesce(mx, 0) AS mx
  FROM {p}st LEFT JOIN {p}df USING (tok) LEFT JOIN {p}mx USING (tok)),
{p}qv AS (SELECT * FROM (SELECT text_id, t, u, tok, tf, idf, mx, raw / nullif(sqrt(sum(raw * raw) OVER (PARTITION BY text_id, t, u)), 0) AS w FROM {p}qr) WHERE w IS NOT NULL)"""


def sql_scored(eps: float = EPS, p: str = "") -> str:
    return f"""{p}sc AS (SELECT text_id, t, u, rid, sum(w * v) AS s FROM {p}qv JOIN {p}rv USING (tok) WHERE w > 0 AND v > 0 GROUP BY text_id, t, u, rid HAVING round(sum(w * v), 9) >= {eps})"""


def sql_batch(name: str, eps: float = EPS, k: int = K, longest: int = LONGEST, texts: str = ARTICLES, oov: str = "rare", percent: int = 100, tokens: str = TOKENS) -> str:
    return f"""WITH {sql_index(name, percent)}, {texts}, {tokens}, {sql_spans(longest)}, {sql_vectors(longest, oov)}, {sql_scored(eps)},
rk AS (SELECT *, row_number() OVER (PARTITION BY text_id, t, u ORDER BY round(s, 9) DESC, rid) AS rank FROM sc)
SELECT text_id, t::INTEGER AS t, u::INTEGER AS u, rank::INTEGER AS rank, rid, round(s, 6) AS score FROM rk WHERE rank <= {k}"""


SPLIT = """so AS (SELECT *, sum(w * mx) OVER (PARTITION BY text_id, t, u ORDER BY w, tok DESC ROWS UNBOUNDED PRECEDING) AS cum FROM qv),
sw AS (SELECT *, round(cum, 9) >= {eps} AS strong FROM so)"""
