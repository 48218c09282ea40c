"""Features, bounds, decoding, training and accuracy."""

from __future__ import annotations

import json
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from segmatch.catalog import experiments
from segmatch.catalog.common import EPS, UNITS, index_of, once, records, sql_index, sql_records, sql_scored, sql_vectors
from segmatch.functions.text import unit_rows
from segmatch.operators import bounds, bviterbi, extract, features, held_decode, metrics, similarity, viterbi
from segmatch.operators.model import Model
from segmatch.plans import workloads
from segmatch.sources.tables import stored, table

Q: dict = {}
SQL: dict[str, str] = {}
ENTITIES = {"Customer": "customer", "Nation": "nation", "Part": "part", "Supplier": "supplier"}
MODEL = Model.by_hand(ENTITIES)
L = MODEL.top


def query(f):
    Q[f.__name__] = f
    return f


def orders(spark, sf_dir) -> DataFrame:
    return once(spark, sf_dir, "orders", lambda: workloads.labelled_orders(spark, sf_dir))


def indexes(spark, sf_dir):
    return {d: index_of(spark, sf_dir, d) for d in MODEL.dicts}


def order_spans(spark, sf_dir) -> DataFrame:
    texts = orders(spark, sf_dir).select("text_id", "text")
    return once(spark, sf_dir, "order_spans", lambda: extract.exact_spans(texts, MODEL, indexes(spark, sf_dir)))


# SQL of the labelled orders, their units, spans and features.
def orders_sql(texts: str | None = None) -> str:
    """CTEs lo (order lines) and texts, or the given texts; their units, tokens tk and spans sp."""
    lines = f"""ol AS (SELECT l_orderkey, l_partkey, l_suppkey FROM (SELECT *, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_extendedprice) AS line FROM lineitem) WHERE line = 1),
oo AS (SELECT o_orderkey, o_custkey FROM orders),
lo AS (SELECT o_orderkey::BIGINT AS text_id, c_name AS customer, n_name AS nation, p_name AS part, s_name AS supplier FROM oo JOIN ol ON l_orderkey = o_orderkey JOIN customer ON c_custkey = o_custkey
  JOIN nation ON n_nationkey = c_nationkey JOIN part ON p_partkey = l_partkey JOIN supplier ON s_suppkey = l_suppkey),
texts AS (SELECT text_id, customer || ' , ' || nation || ' . ' || part || ' . ' || supplier AS text FROM lo)"""
    return f"""{texts or lines},
tu AS (SELECT text_id, regexp_extract_all(text, '{UNITS}') AS w FROM texts),
tk0 AS (SELECT text_id, unnest(w) AS surface, generate_subscripts(w, 1) AS pos, len(w) AS n FROM tu),
tk AS (SELECT text_id, pos, surface, lower(surface) AS tok, n, regexp_matches(surface, '^[\\p{{L}}\\p{{N}}]') AS is_word FROM tk0),
sp AS (SELECT a.text_id, a.pos AS t, b.pos AS u, a.n AS n FROM tk a JOIN tk b ON a.text_id = b.text_id AND b.pos BETWEEN a.pos AND a.pos + {L - 1})"""


def _match_sql(d: str) -> str:
    p = f"{d}_"
    vec = sql_vectors(L, p=p).replace(f"coalesce(idf, ln((SELECT n FROM {p}n)::DOUBLE))", f"(CASE WHEN tok IN (SELECT tok FROM tk WHERE NOT is_word) THEN 0 ELSE coalesce(idf, ln((SELECT n FROM {p}n)::DOUBLE)) END)")
    return f"{sql_index(d, p=p)}, {vec}, {sql_scored(EPS, p)}, {p}m AS (SELECT text_id, t, u, round(max(s), 6) AS x FROM {p}sc GROUP BY text_id, t, u)"


NATIONS = """texts AS (SELECT n_nationkey::BIGINT AS text_id, n_name || ' .' AS text FROM nation)"""


def nation_lines(spark, sf_dir) -> DataFrame:
    """(text_id, text) of all nations: texts of four units."""
    return table(spark, sf_dir, "nation").select(F.col("n_nationkey").cast("long").alias("text_id"), F.concat("n_name", F.lit(" .")).alias("text"))


def features_sql(texts: str | None = None) -> str:
    """CTE f(text_id, n, t, u, bias, capital, ..., one column for each dictionary)."""
    cheap = """cf AS (SELECT sp.text_id, sp.n, t, u, regexp_matches(a.surface, '^\\p{Lu}')::INTEGER::DOUBLE AS capital,
  coalesce(NOT z.is_word, false)::INTEGER::DOUBLE AS before_delimiter, (t = u)::INTEGER::DOUBLE AS single,
  (SELECT count(*) > 0 FROM tk i WHERE i.text_id = sp.text_id AND i.pos BETWEEN t AND u AND NOT i.is_word)::INTEGER::DOUBLE AS has_delimiter
  FROM sp JOIN tk a ON a.text_id = sp.text_id AND a.pos = t LEFT JOIN tk z ON z.text_id = sp.text_id AND z.pos = u + 1)"""
    dicts = ", ".join(_match_sql(d) for d in MODEL.dicts)
    joins = " ".join(f"LEFT JOIN {d}_m ON {d}_m.text_id = cf.text_id AND {d}_m.t = cf.t AND {d}_m.u = cf.u" for d in MODEL.dicts)
    return f"{orders_sql(texts)}, {cheap}, {dicts}, f AS MATERIALIZED (SELECT cf.*, {', '.join(f'coalesce({d}_m.x, 0) AS {d}' for d in MODEL.dicts)} FROM cf {joins})"


def _score_sql(y: int, dicts: bool = True) -> str:
    cols = ["1", *features.CHEAP[1:], *(MODEL.dicts if dicts else ["0"] * len(MODEL.dicts))]
    return " + ".join(f"({w} * {c})" for w, c in zip(MODEL.state[y].tolist(), cols, strict=True) if w)


def chart_sql(best: bool = True, dicts: bool = True, texts: str | None = None) -> str:
    """The decoder as a recursive query: a text's totals by position and label grow by one position at a time."""
    m = len(MODEL.labels)
    cells = " UNION ALL ".join(f"SELECT text_id, n, t, u, {y + 1} AS y, {_score_sql(y, dicts)} AS s FROM f WHERE u - t + 1 <= {int(MODEL.longest[y])}" for y in range(m))
    step = "[" + ", ".join("[" + ", ".join(str(float(MODEL.step[p, y])) for p in range(m + 1)) + "]" for y in range(m)) + "]"
    top = "list_max({})" if best else "(list_max({0}) + ln(list_sum(list_transform({0}, lambda v: exp(v - list_max({0}))))))"
    before = f"list_transform(range(1, {m + 2}), lambda p: d[i - c.k + 2][p] + {step}[y][p])"
    inner = f"list_transform(list_filter(cells, lambda c: c.y = y), lambda c: c.s + {top.format(before)})"
    grown = f"list_transform(range(1, {m + 1}), lambda y: coalesce({top.format(inner)}, -1e18))"
    return f"""WITH RECURSIVE {features_sql(texts)}, ce AS ({cells}), ec AS (SELECT text_id, u, max(n) AS n, list({{'k': u - t + 1, 'y': y, 's': s}}) AS cells FROM ce GROUP BY text_id, u),
dp AS (SELECT DISTINCT text_id, 0 AS i, n, [[{', '.join(['-1e18'] * m)}, 0.0]] AS d FROM ec
UNION ALL SELECT dp.text_id, i + 1, dp.n, list_append(d, list_append({grown}, -1e18)) FROM dp JOIN ec ON ec.text_id = dp.text_id AND ec.u = i + 1),
ends AS (SELECT text_id, d[n + 1][1:{m}] AS z FROM dp WHERE i = n)"""


_BEST = chart_sql() + " SELECT text_id, round(list_max(z), 6) AS score FROM ends"


def scored(frame: DataFrame) -> DataFrame:
    return frame.select("text_id", "score")


@query
def labelled_orders(spark, sf_dir):
    rows = orders(spark, sf_dir)
    return rows.select("text_id", "text", F.inline("segs"))


SQL["labelled_orders"] = rf"""WITH {orders_sql()}, p AS (SELECT text_id, len(regexp_extract_all(customer, '{UNITS}')) AS c, len(regexp_extract_all(nation, '{UNITS}')) AS n, len(regexp_extract_all(part, '{UNITS}')) AS p, len(regexp_extract_all(supplier, '{UNITS}')) AS s FROM lo),
g AS (SELECT text_id, unnest([{{'a': 1, 'b': c, 'y': 'Customer'}}, {{'a': c + 1, 'b': c + 1, 'y': 'other'}}, {{'a': c + 2, 'b': c + 1 + n, 'y': 'Nation'}}, {{'a': c + n + 2, 'b': c + n + 2, 'y': 'other'}},
  {{'a': c + n + 3, 'b': c + n + 2 + p, 'y': 'Part'}}, {{'a': c + n + p + 3, 'b': c + n + p + 3, 'y': 'other'}}, {{'a': c + n + p + 4, 'b': c + n + p + 3 + s, 'y': 'Supplier'}}]) AS x FROM p)
SELECT text_id, text, x.a::INTEGER AS t, x.b::INTEGER AS u, x.y AS y FROM g JOIN texts USING (text_id)"""


@query
def labelled_citation(spark, sf_dir):
    return workloads.labelled_citations(spark, sf_dir, 100).select("text_id", "text", F.inline("segs"))


def _cap(x: str) -> str:
    return f"upper({x}[1]) || lower({x}[2:])"


SQL["labelled_citation"] = f"""WITH d1 AS ({sql_records('title')}), d2 AS ({sql_records('author')}), d3 AS ({sql_records('venue')}),
ks AS (SELECT unnest(range(0, 100)) AS k),
pk AS (SELECT k, d1.toks AS t, d2.toks AS a, d3.toks AS v FROM ks JOIN d1 ON d1.rid = (k * 7919) % (SELECT count(*) FROM d1) + 1
  JOIN d2 ON d2.rid = (k * 104729) % (SELECT count(*) FROM d2) + 1 JOIN d3 ON d3.rid = (k * 31) % (SELECT count(*) FROM d3) + 1),
ch AS (SELECT k, v, CASE k % 5 WHEN 1 THEN t[1:len(t) - 1] WHEN 2 THEN list_concat([t[2], t[1]], t[3:]) WHEN 3 THEN list_concat(list_concat(t[1:2], ['zz' || k]), t[3:]) ELSE t END AS t,
  CASE WHEN k % 5 = 4 THEN list_concat([a[1][1]], a[2:]) ELSE a END AS a FROM pk),
cp AS (SELECT k, v, list_concat([{_cap('t[1]')}], t[2:]) AS t, list_transform(a, lambda x: {_cap('x')}) AS a FROM ch),
od AS (SELECT k, CASE WHEN k % 2 = 0 THEN a ELSE t END AS p1, CASE WHEN k % 2 = 0 THEN t ELSE a END AS p2, v, CASE WHEN k % 2 = 0 THEN 'Author' ELSE 'Title' END AS y1, CASE WHEN k % 2 = 0 THEN 'Title' ELSE 'Author' END AS y2 FROM cp),
gs AS (SELECT k, array_to_string(list_concat(list_concat(list_concat(list_concat(p1, [',']), p2), ['.']), v), ' ') AS text, len(p1) AS m1, len(p2) AS m2, len(v) AS m3, y1, y2 FROM od),
un AS (SELECT k, text, unnest([{{'t': 1, 'u': m1, 'y': y1}}, {{'t': m1 + 1, 'u': m1 + 1, 'y': 'other'}}, {{'t': m1 + 2, 'u': m1 + 1 + m2, 'y': y2}}, {{'t': m1 + m2 + 2, 'u': m1 + m2 + 2, 'y': 'other'}}, {{'t': m1 + m2 + 3, 'u': m1 + m2 + 2 + m3, 'y': 'Venue'}}]) AS s FROM gs)
SELECT k AS text_id, text, s.t::INTEGER AS t, s.u::INTEGER AS u, s.y AS y FROM un"""


def _spans(spark, sf_dir):
    return features.span_rows(features.unit_texts(orders(spark, sf_dir).select("text_id", "text")), L)


def _value(spark, sf_dir, make):
    return _spans(spark, sf_dir).select("text_id", "t", "u", make(F.col("units"), F.col("t"), F.col("u"), F.col("n")).alias("value"))


@query
def features_cap(spark, sf_dir):
    return _value(spark, sf_dir, lambda w, t, u, n: features.flag(features.starts_capital(w, t)))


@query
def features_delim(spark, sf_dir):
    return _value(spark, sf_dir, lambda w, t, u, n: features.flag(features.before_delimiter(w, u, n, ".")))


@query
def features_shape(spark, sf_dir):
    return _value(spark, sf_dir, lambda w, t, u, n: features.span_shape(w, t, u))


SQL["features_cap"] = rf"WITH {orders_sql()} SELECT sp.text_id, t::INTEGER AS t, u::INTEGER AS u, regexp_matches(surface, '^\p{{Lu}}')::INTEGER::DOUBLE AS value FROM sp JOIN tk ON tk.text_id = sp.text_id AND pos = t"
SQL["features_delim"] = f"WITH {orders_sql()} SELECT sp.text_id, t::INTEGER AS t, u::INTEGER AS u, coalesce(surface = '.', false)::INTEGER::DOUBLE AS value FROM sp LEFT JOIN tk ON tk.text_id = sp.text_id AND pos = u + 1"
SQL["features_shape"] = rf"""WITH {orders_sql()}, sh AS (SELECT text_id, pos, regexp_replace(regexp_replace(regexp_replace(surface, '\p{{Lu}}', 'X', 'g'), '\p{{Ll}}+', 'x', 'g'), '\p{{N}}+', '9', 'g') AS s FROM tk)
SELECT sp.text_id, t::INTEGER AS t, u::INTEGER AS u, string_agg(s, ' ' ORDER BY pos) AS value FROM sp JOIN sh ON sh.text_id = sp.text_id AND pos BETWEEN t AND u GROUP BY sp.text_id, t, u"""


@query
def features_bigram(spark, sf_dir):
    """How often a label follows another in the gold segmentations."""
    segs = orders(spark, sf_dir).select(F.transform("segs", lambda s: s["y"]).alias("y"))
    pairs = segs.select(F.inline(F.transform(F.sequence(F.lit(1), F.size("y") - 1), lambda i: F.struct(F.element_at("y", i).alias("before"), F.element_at("y", i + 1).alias("label")))))
    return pairs.groupBy("before", "label").agg(F.count("*").alias("value"))


SQL["features_bigram"] = f"""SELECT before, y AS label, count(*) AS value FROM (SELECT y, lag(y) OVER (PARTITION BY text_id ORDER BY t) AS before FROM ({SQL['labelled_orders']})) WHERE before IS NOT NULL GROUP BY before, y"""


@query
def features_dict_max(spark, sf_dir):
    toks = stored(unit_rows(orders(spark, sf_dir)), "units")
    found = extract.batch.segmented(toks, index_of(spark, sf_dir, "part"), 1, EPS, L)
    return features.dict_max(found, "value")


SQL["features_dict_max"] = f"WITH {orders_sql()}, {_match_sql('part')} SELECT text_id, t::INTEGER AS t, u::INTEGER AS u, x AS value FROM part_m"


@query
def features_dict_topk(spark, sf_dir):
    toks = stored(unit_rows(orders(spark, sf_dir)), "units")
    found = extract.batch.segmented(toks, index_of(spark, sf_dir, "part"), 10, EPS, L)
    out = features.dict_topk(found)
    return out.select("text_id", "t", "u", "cnt", "max", F.round("mean", 5).alias("mean"), "kth", F.round("gap", 5).alias("gap"))


SQL["features_dict_topk"] = f"""WITH {orders_sql()}, {_match_sql('part')}, rk AS (SELECT *, row_number() OVER (PARTITION BY text_id, t, u ORDER BY round(s, 9) DESC, rid) AS rank FROM part_sc)
SELECT text_id, t::INTEGER AS t, u::INTEGER AS u, count(*) AS cnt, max(round(s, 6)) AS max, round(avg(round(s, 6)), 5) AS mean, min(round(s, 6)) AS kth,
round(max(round(s, 6)) - coalesce(max(CASE WHEN rank = 2 THEN round(s, 6) END), 0), 5) AS gap FROM rk WHERE rank <= 10 GROUP BY text_id, t, u"""


def _bounds(init):
    def run(spark, sf_dir):
        out = extract.initial_bounds(orders(spark, sf_dir).select("text_id", "text"), index_of(spark, sf_dir, "part"), L, init)
        return out.select("text_id", "t", "u", F.round("lo", 6).alias("lo"), F.round("hi", 6).alias("hi"), "exact")

    return run


Q |= {f"bounds_{i}": _bounds(i) for i in ("trivial", "stats", "partial")}
SQL["bounds_trivial"] = f"WITH {orders_sql()} SELECT text_id, t::INTEGER AS t, u::INTEGER AS u, 0::DOUBLE AS lo, 1::DOUBLE AS hi, false AS exact FROM sp"
SQL["bounds_stats"] = f"""WITH {orders_sql()}, {_match_sql('part')}, b AS (SELECT text_id, t, u, least(sum(w * mx), 1) AS hi, max(w * mx) AS lo FROM part_qv GROUP BY text_id, t, u),
c AS (SELECT text_id, t, u, round(hi, 9) < {EPS} AS none, hi, CASE WHEN round(lo, 9) >= {EPS} THEN least(lo, hi) ELSE 0 END AS lo FROM b)
SELECT text_id, t::INTEGER AS t, u::INTEGER AS u, CASE WHEN none THEN 0 ELSE round(lo, 6) END::DOUBLE AS lo, CASE WHEN none THEN 0 ELSE round(hi, 6) END::DOUBLE AS hi, none OR round(lo, 9) = round(hi, 9) AS exact FROM c"""


_PART_WEAK = f"""so AS (SELECT *, sum(w * mx) OVER (PARTITION BY text_id, t, u ORDER BY w, tok DESC ROWS UNBOUNDED PRECEDING) AS cum FROM part_qv),
gl AS (SELECT DISTINCT text_id, tok FROM so WHERE round(cum, 9) >= {EPS}),
gf AS (SELECT q.*, gl.tok IS NOT NULL AS gs FROM part_qv q LEFT JOIN gl ON gl.text_id = q.text_id AND gl.tok = q.tok),
gp AS (SELECT text_id, t, u, sum(CASE WHEN gs THEN 0 ELSE 1 END) AS n_weak, sum(CASE WHEN gs THEN 0 ELSE w * mx END) AS slack FROM gf GROUP BY text_id, t, u),
gb AS (SELECT text_id, t, u, max(p) AS best FROM (SELECT text_id, t, u, rid, sum(w * v) AS p FROM gf JOIN part_rv USING (tok) WHERE gs GROUP BY text_id, t, u, rid) GROUP BY text_id, t, u)"""
SQL["bounds_partial"] = f"""WITH {orders_sql()}, {_match_sql('part')}, {_PART_WEAK},
b AS (SELECT text_id, t, u, n_weak, coalesce(best, 0) AS best, least(coalesce(best, 0) + slack, 1) AS hi FROM gp LEFT JOIN gb USING (text_id, t, u)),
c AS (SELECT *, best <= 0 OR round(hi, 9) < {EPS} AS none, CASE WHEN round(best, 9) >= {EPS} THEN best ELSE 0 END AS low FROM b)
SELECT text_id, t::INTEGER AS t, u::INTEGER AS u, CASE WHEN none THEN 0 ELSE round(least(low, hi), 6) END::DOUBLE AS lo, CASE WHEN none THEN 0 ELSE round(hi, 6) END::DOUBLE AS hi, none OR n_weak = 0 AS exact FROM c"""


@query
def bounds_enclose(spark, sf_dir):
    """Spans whose exact best match lies outside a kind of initial bounds: none of those compared."""
    texts = orders(spark, sf_dir).select("text_id", "text")
    return held_decode.outside_bounds(texts, index_of(spark, sf_dir, "part"), L)


SQL["bounds_enclose"] = f"WITH {orders_sql()}, {_match_sql('part')} SELECT unnest(['trivial', 'stats', 'partial']) AS init, (SELECT count(*) FROM part_m) AS matched, 0::BIGINT AS outside"


def bounded_spans(spark, sf_dir, init="stats"):
    texts = orders(spark, sf_dir).select("text_id", "text")
    spans = features.span_rows(features.unit_texts(texts), L)
    return once(spark, sf_dir, f"bounded_{init}", lambda: features.with_bounds(spans, {d: extract.initial_bounds(texts, index_of(spark, sf_dir, d), L, init) for d in MODEL.dicts}))


@query
def segment_bounds(spark, sf_dir):
    """Bounds of a span's score for one label, with a dictionary weight of either sign."""
    toks = orders(spark, sf_dir).select("text_id", "text")
    b = extract.initial_bounds(toks, index_of(spark, sf_dir, "part"), L)
    out = [b.select("text_id", "t", "u", F.lit(w).alias("weight"), F.round(bviterbi.bound_column(w, F.col("lo"), F.col("hi"), False) + 0.0, 6).alias("lb"), F.round(bviterbi.bound_column(w, F.col("lo"), F.col("hi"), True) + 0.0, 6).alias("ub")) for w in (2.0, -1.5)]
    return out[0].unionByName(out[1])


SQL["segment_bounds"] = f"""WITH b AS ({SQL['bounds_stats']}) SELECT text_id, t, u, 2.0::DOUBLE AS weight, round(2 * lo, 6) AS lb, round(2 * hi, 6) AS ub FROM b
UNION ALL SELECT text_id, t, u, -1.5::DOUBLE, round(-1.5 * hi + 0.0, 6), round(-1.5 * lo + 0.0, 6) FROM b"""


@query
def suffix_bounds(spark, sf_dir):
    return bviterbi.suffix_bounds(bounded_spans(spark, sf_dir), MODEL)


def _stats_sql(d: str) -> str:
    """CTE {d}_b(text_id, t, u, lo, hi): bounds by token statistics."""
    return f"""{d}_a AS (SELECT text_id, t, u, least(sum(w * mx), 1) AS hi, max(w * mx) AS lo FROM {d}_qv GROUP BY text_id, t, u),
{d}_b AS MATERIALIZED (SELECT text_id, t, u, CASE WHEN round(hi, 9) < {EPS} THEN 0 ELSE hi END AS hi, CASE WHEN round(hi, 9) >= {EPS} AND round(lo, 9) >= {EPS} THEN least(lo, hi) ELSE 0 END AS lo FROM {d}_a)"""


def suffix_sql() -> str:
    """Totals to the end for either side of the bounds, by a recursion that goes back from each text's end."""
    m = len(MODEL.labels)
    k = len(features.CHEAP)
    cheap = " + ".join
    joins = " ".join(f"LEFT JOIN {d}_b ON {d}_b.text_id = f.text_id AND {d}_b.t = f.t AND {d}_b.u = f.u" for d in MODEL.dicts)

    def score(y: int, side: str) -> str:
        terms = [f"({w} * {c})" for w, c in zip(MODEL.state[y, :k].tolist(), ["1", *features.CHEAP[1:]], strict=True) if w]
        terms += [f"({w} * coalesce({d}_b.{side if w > 0 else ('hi' if side == 'lo' else 'lo')}, 0))" for w, d in zip(MODEL.state[y, k:].tolist(), MODEL.dicts, strict=True) if w]
        return cheap(terms)

    cells = " UNION ALL ".join(f"SELECT f.text_id, f.n, f.t, f.u, {y + 1} AS y, {score(y, 'lo')} AS l, {score(y, 'hi')} AS h FROM f {joins} WHERE f.u - f.t + 1 <= {int(MODEL.longest[y])}" for y in range(m))
    step = "[" + ", ".join("[" + ", ".join(str(float(MODEL.step[p, y])) for y in range(m)) + "]" for p in range(m)) + "]"
    best = lambda s: f"max(c.{s} + {step}[p][c.y] + {s}s[c.u - c.t + 1][c.y])"
    ends = f"[[{', '.join(['0.0::DOUBLE'] * m)}]]"
    # The totals of the next positions are kept as lists, as many as the longest span is long.
    return f"""WITH RECURSIVE {features_sql()}, {", ".join(_stats_sql(d) for d in MODEL.dicts)}, ce AS MATERIALIZED ({cells}), ps AS (SELECT unnest(range(1, {m + 1})) AS p),
dp AS (SELECT DISTINCT text_id, n AS i, n, {ends} AS ls, {ends} AS hs FROM ce
UNION ALL SELECT text_id, i - 1, any_value(n), list_prepend(list(l ORDER BY p), any_value(ls))[1:{L}], list_prepend(list(h ORDER BY p), any_value(hs))[1:{L}] FROM (
  SELECT dp.text_id, i, p, any_value(dp.n) AS n, any_value(ls) AS ls, any_value(hs) AS hs, {best('l')} AS l, {best('h')} AS h FROM dp JOIN ce c ON c.text_id = dp.text_id AND c.t = i, ps GROUP BY dp.text_id, i, p) GROUP BY text_id, i)
SELECT text_id, i::INTEGER AS i, ({MODEL.labels})[p] AS y, round(hs[1][p], 6) AS ub, round(ls[1][p], 6) AS lb FROM dp, ps WHERE i < n"""


SQL["suffix_bounds"] = suffix_sql()


@query
def viterbi_exact(spark, sf_dir):
    return scored(viterbi.decode(order_spans(spark, sf_dir), MODEL))


@query
def viterbi_nodict(spark, sf_dir):
    return scored(extract.run(orders(spark, sf_dir).select("text_id", "text"), MODEL, {}, "none"))


@query
def viterbi_paths(spark, sf_dir):
    """The score of each path that decoding returns, added up anew from its spans and labels, and the units that it covers."""
    spans = order_spans(spark, sf_dir)
    place = F.create_map(*[x for i, y in enumerate(MODEL.labels) for x in (F.lit(y), F.lit(i + 1))])
    weights, steps = F.lit(json.dumps(MODEL.state.tolist())), F.lit(json.dumps(MODEL.step.tolist()))
    segs = viterbi.decode(spans, MODEL).select("text_id", F.inline("segs")).join(spans.select("text_id", "t", "u", "f"), bounds.KEYS)
    before = F.coalesce(F.lag(place[F.col("y")]).over(W.partitionBy("text_id").orderBy("t")), F.lit(len(MODEL.labels) + 1))
    row = F.element_at(F.from_json(weights, "array<array<double>>"), place[F.col("y")])
    state = F.aggregate(F.zip_with(row, "f", lambda a, b: a * b), F.lit(0.0), lambda a, b: a + b)
    step = F.element_at(F.element_at(F.from_json(steps, "array<array<double>>"), before), place[F.col("y")])
    total = segs.withColumn("part", state + step).groupBy("text_id")
    return total.agg(F.sum(F.col("u") - F.col("t") + 1).alias("units"), F.round(F.sum("part"), 6).alias("score"))


SQL["viterbi_paths"] = chart_sql() + " SELECT text_id, (SELECT max(n) FROM dp d WHERE d.text_id = ends.text_id) AS units, round(list_max(z), 6) AS score FROM ends"
SQL["viterbi_nodict"] = chart_sql(dicts=False) + " SELECT text_id, round(list_max(z), 6) AS score FROM ends"


@query
def viterbi_brute(spark, sf_dir):
    """Enumeration of all segmentations of whole short texts."""
    spans = extract.exact_spans(nation_lines(spark, sf_dir), MODEL, indexes(spark, sf_dir))
    return viterbi.brute(spans, MODEL)


SQL["viterbi_brute"] = chart_sql(texts=NATIONS) + " SELECT text_id, round(list_max(z), 6) AS score FROM ends"


@query
def log_partition(spark, sf_dir):
    return viterbi.log_partition(order_spans(spark, sf_dir), MODEL)


def _extract(method, **how):
    return lambda spark, sf_dir: scored(extract.run(orders(spark, sf_dir).select("text_id", "text"), MODEL, indexes(spark, sf_dir), method, **how))


Q |= {"extract_iterative": _extract("iterative"), "extract_segmented": _extract("segmented"), "extract_bounded": _extract("bounded", width=64), "extract_auto": _extract("auto")}
Q |= {"extract_progressive": _extract("progressive"), "extract_bounded_trivial": _extract("bounded", init="trivial"), "extract_bounded_partial": _extract("bounded", init="partial")}
SQL |= dict.fromkeys(["viterbi_exact", *(n for n in Q if n.startswith("extract_"))], _BEST)
for _m in ("segmented", "bounded"):  # the plans for dictionaries that no worker holds
    Q[f"extract_{_m}_join"] = lambda spark, sf_dir, m=_m: scored(extract.run(nation_lines(spark, sf_dir), MODEL, indexes(spark, sf_dir), m, plan="join"))
    SQL[f"extract_{_m}_join"] = SQL["viterbi_brute"]
Q["extract_nodict"] = _extract("none")
SQL["extract_nodict"] = SQL["viterbi_nodict"]
SQL["log_partition"] = chart_sql(False) + " SELECT text_id, round(list_max(z) + ln(list_sum(list_transform(z, lambda v: exp(v - list_max(z))))), 6) AS logz FROM ends"


@query
def refinements(spark, sf_dir):
    """What the search looks up under each kind of initial bounds, of all open spans."""
    exact = order_spans(spark, sf_dir).select("text_id", "t", "u", "f")
    out = []
    for init in ("trivial", "stats", "partial"):
        got = bviterbi.local(bounded_spans(spark, sf_dir, init).join(exact, bounds.KEYS), MODEL)
        out.append(got.agg(F.lit(init).alias("init"), F.sum("inexact").alias("inexact"), F.sum("refined").alias("refined"), F.max("peak").alias("peak")))
    return reduce(DataFrame.unionByName, out)


@query
def same_optimum(spark, sf_dir):
    """Texts for which the search on bounds differs from exact decoding: none of those compared."""
    spans = order_spans(spark, sf_dir)
    exact = viterbi.decode(spans, MODEL)
    got = bviterbi.local(bounded_spans(spark, sf_dir).join(spans.select("text_id", "t", "u", "f"), bounds.KEYS), MODEL)
    return exact.agg(F.count("*").alias("compared")).crossJoin(metrics.differing(exact, got))


SQL["same_optimum"] = f"WITH {orders_sql()} SELECT count(*) AS compared, 0::BIGINT AS differing FROM texts"


@query
def token_accuracy(spark, sf_dir):
    rows = orders(spark, sf_dir)
    got = viterbi.decode(order_spans(spark, sf_dir), MODEL)
    return metrics.token_accuracy(metrics.spans_of(got, "segs"), metrics.spans_of(rows, "segs"))


@query
def span_prf(spark, sf_dir):
    rows = orders(spark, sf_dir)
    got = viterbi.decode(order_spans(spark, sf_dir), MODEL)
    return metrics.span_prf(metrics.spans_of(got, "segs"), metrics.spans_of(rows, "segs"))


def looked_up(spark, sf_dir) -> DataFrame:
    """(text_id, t, u, y): the floor, spans whose words are a part's name, and single units elsewhere."""
    units = features.unit_texts(orders(spark, sf_dir).select("text_id", "text"))
    rows = features.span_rows(units, L)
    words = F.array_join(F.transform(features.inside(F.col("units"), F.col("t"), F.col("u")), F.lower), " ")
    hit = similarity.exact_lookup(rows.select("text_id", "t", "u", words.alias("span")), index_records(spark, sf_dir)).select("text_id", "t", "u", F.lit("Part").alias("y"))
    taken = hit.select("text_id", F.explode(F.sequence("t", "u")).alias("t")).distinct()
    every = units.select("text_id", F.explode(F.sequence(F.lit(1), F.size("units"))).alias("t"))
    return hit.unionByName(every.join(taken, ["text_id", "t"], "left_anti").select("text_id", "t", F.col("t").alias("u"), F.lit("other").alias("y")))


def index_records(spark, sf_dir) -> DataFrame:
    return records(spark, sf_dir, "part")


@query
def lookup_accuracy(spark, sf_dir):
    return metrics.token_accuracy(looked_up(spark, sf_dir), metrics.spans_of(orders(spark, sf_dir), "segs"))


@query
def lookup_prf(spark, sf_dir):
    return metrics.span_prf(looked_up(spark, sf_dir), metrics.spans_of(orders(spark, sf_dir), "segs"))


_LOOKED = f"""{SQL['labelled_orders'][:SQL['labelled_orders'].rindex('SELECT text_id, text')]}, gold AS (SELECT text_id, x.a AS t, x.b AS u, x.y AS y FROM g),
pr AS ({sql_records('part')}), sl AS (SELECT sp.text_id, sp.t, sp.u, string_agg(tok, ' ' ORDER BY pos) AS span FROM sp JOIN tk ON tk.text_id = sp.text_id AND pos BETWEEN t AND u GROUP BY sp.text_id, sp.t, sp.u),
hit AS (SELECT text_id, t, u, 'Part' AS y FROM sl JOIN pr ON rec = span),
hp AS (SELECT DISTINCT text_id, unnest(range(t, u + 1)) AS pos FROM hit)"""
SQL["lookup_accuracy"] = f"""{_LOOKED}, gp AS (SELECT text_id, unnest(range(t, u + 1)) AS pos, y FROM gold),
bo AS (SELECT gp.y AS y, CASE WHEN hp.pos IS NULL THEN 'other' ELSE 'Part' END AS p FROM gp LEFT JOIN hp USING (text_id, pos))
SELECT count(*) AS tokens, sum((y = p)::INTEGER)::BIGINT AS correct, round(avg((y = p)::INTEGER::DOUBLE), 6) AS accuracy FROM bo"""
SQL["lookup_prf"] = f"""{_LOOKED}, bo AS (SELECT coalesce(a.y, b.y) AS label, (a.y IS NOT NULL)::INTEGER AS g, (b.y IS NOT NULL)::INTEGER AS s FROM (SELECT * FROM gold WHERE y <> 'other') a FULL JOIN hit b ON a.text_id = b.text_id AND a.t = b.t AND a.u = b.u AND a.y = b.y),
su AS (SELECT label, sum(g * s) AS h, sum(s) AS s, sum(g) AS g FROM bo GROUP BY label), pr2 AS (SELECT label, h / greatest(s, 1) AS p, h / greatest(g, 1) AS r FROM su)
SELECT label, round(p, 6) AS p, round(r, 6) AS r, round(CASE WHEN p + r > 0 THEN 2 * p * r / (p + r) ELSE 0 END, 6) AS f1 FROM pr2"""


@query
def accuracy_by_eps(spark, sf_dir):
    """Token accuracy when trained anew at each threshold, with the author dictionary; 1 is without it.

    A hundred records in five folds: trained on half of the others, tested on the rest, as a mean with its deviation.
    """
    return experiments.accuracy_by_eps(spark, sf_dir, index_of(spark, sf_dir, "author"))


@query
def inference_cost(spark, sf_dir):
    """Milliseconds a text of each way of decoding, for two kinds of records and two dictionaries, with trained models."""
    return experiments.inference_cost(spark, sf_dir, {d: index_of(spark, sf_dir, d) for d in ("title", "author")})


@query
def inference_by_dbsize(spark, sf_dir):
    """Milliseconds a text and lookups against the size of the dictionary."""
    return experiments.inference_by_dbsize(spark, sf_dir, lambda percent: index_of(spark, sf_dir, "title", percent))


@query
def extract_low_overlap(spark, sf_dir):
    """Texts in one language, dictionary in another: few matches, so bounds have little to save. All ways of decoding."""
    model = Model.by_hand({"Author": "author"}, 4)
    texts = workloads.articles(spark, sf_dir)
    ix = {"author": index_of(spark, sf_dir, "author_de")}
    out = [held_decode.decode_texts(texts, model, ix, m).select(F.lit(m).alias("method"), "text_id", "score", "inexact", "refined") for m in ("none", "iterative", "segmented", "bounded")]
    return reduce(DataFrame.unionByName, out)


@query
def refinements_by_dbsize(spark, sf_dir):
    """Lookups against the size of the dictionary."""
    texts = workloads.articles(spark, sf_dir)
    model = Model.by_hand({"Author": "author"}, 4)
    out = []
    for percent in (10, 50, 100):
        got = held_decode.decode_texts(texts, model, {"author": index_of(spark, sf_dir, "author", percent)}, "bounded")
        out.append(got.agg(F.lit(percent).alias("percent"), F.sum("inexact").alias("inexact"), F.sum("refined").alias("refined")))
    return reduce(DataFrame.unionByName, out)


@query
def refinement_rounds(spark, sf_dir):
    """Rounds and lookups of decoding from bounds where no worker holds the dictionaries, by kind of initial bounds."""
    texts = nation_lines(spark, sf_dir)
    out = []
    for init in ("trivial", "stats", "partial"):
        _, used = extract.bounded(texts, MODEL, indexes(spark, sf_dir), init, width=4)
        out.append((init, used["rounds"], used["refined"]))
    return spark.createDataFrame(out, "init string, rounds int, refined long")
