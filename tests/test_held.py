"""Searches by workers that hold the dictionary, against the join plans and plain Python; passages, streams and the data source."""

from __future__ import annotations

import random
from collections import defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from segmatch.operators import batch, cost, held, lowerbound, passages, topk
from segmatch.plans import index
from tests.test_search import TEXT, toy, tokens

WORDS = "red gear bolt hot box the rod cold steel".split()


def random_records(seed, n=120):
    rng = random.Random(seed)
    return [(i, " ".join(rng.choice(WORDS + ["zz"] * (i % 3 == 0)) for _ in range(rng.randrange(1, 6)))) for i in range(n)]


def rows(df):
    return sorted(map(tuple, df.collect()))


@pytest.mark.parametrize("how", [{}, {"norm": "sumsq"}, {"idf_kind": "smooth"}])
def test_held_plans_equal_exact(spark, how):
    ix = toy(spark, random_records(1), **how)
    rng = random.Random(2)
    toks = tokens(spark, *[" ".join(rng.choice([*WORDS, "unknown", "other"]) for _ in range(rng.randrange(1, 14))) for _ in range(12)])
    for k, eps, strict, oov in ((10, 0.5, False, "rare"), (1, 0.3, True, "rare"), (3, 0.8, False, "zero"), (10, 0.0, False, "rare"), (5, 0.95, True, "zero")):
        want = rows(batch.exact(toks, ix, k, eps, 5, oov, strict))
        for method, more in (("iterative", {}), ("iterative", {"order": "idf"}), ("progressive", {}), ("segmented", {}), ("segmented", {"short": None}), ("segmented", {"short": 2}), ("segmented", {"short": 5})):
            got = rows(batch.METHODS[method](toks, ix, k, eps, 5, oov, strict=strict, plan="held", **more))
            assert got == want, (method, more, k, eps, strict, oov)


def test_shards_of_a_larger_dictionary(spark, monkeypatch):
    ix, again = toy(spark, random_records(3)), toy(spark, random_records(3))
    toks = tokens(spark, "the red gear box bolt hot rod", TEXT)
    want = rows(batch.exact(toks, ix, 4, 0.4, 4))
    monkeypatch.setattr(held, "HELD_POSTINGS", again.size() // 3)
    assert 3 <= held.shards_of(again) <= held.MOST_SHARDS
    for method in ("iterative", "progressive", "segmented"):
        assert rows(batch.METHODS[method](toks, again, 4, 0.4, 4)) == want
    monkeypatch.setattr(held, "HELD_POSTINGS", 2)
    huge = toy(spark, random_records(3))
    assert held.shards_of(huge) == 0 and batch.joins(huge, "auto") and rows(batch.segmented(toks, huge, 4, 0.4, 4)) == want


def test_long_texts_are_searched_in_pieces(spark, monkeypatch):
    ix = toy(spark, random_records(4))
    rng = random.Random(5)
    toks = tokens(spark, " ".join(rng.choice([*WORDS, "unknown"]) for _ in range(90)), "red", "")
    want = rows(batch.exact(toks, ix, 2, 0.5, 4))
    monkeypatch.setattr(held, "PIECE", 7)
    for method in ("iterative", "progressive", "segmented"):
        assert rows(batch.METHODS[method](toks, ix, 2, 0.5, 4)) == want


def test_early_stop_reads_less_and_finds_the_same(spark, monkeypatch):
    monkeypatch.setattr(held, "FIRST_ROWS", 2)
    ix = toy(spark, random_records(6, 400))
    rng = random.Random(7)
    queries = [(q, rng.choice([*WORDS, "unknown"])) for q in range(40) for _ in range(rng.randrange(1, 6))]
    df = spark.createDataFrame(queries, "qid long, tok string")
    from segmatch.operators import bounds

    for k in (1, 3):
        want = defaultdict(list)
        for r in topk.simple(bounds.known_tokens(df, ix), ix, ["qid"], k, 0.5, split=False).orderBy("qid", "rank").collect():
            want[r["qid"]].append((r["rid"], r["score"]))
        reads = {}
        for tighter in (True, False):
            got = held.search_queries(df, ix, k, 0.5, tighter=tighter).collect()
            assert {r["qid"]: [(x["rid"], round(x["score"], 6)) for x in r["found"]] for r in got if r["found"]} == dict(want)
            reads[tighter] = (sum(r["postings"] for r in got), sum(r["points"] for r in got))
        whole = sum(r["df"] for q in {q for q, _ in queries} for r in ix.stats.where(F.col("tok").isin(*{t for p, t in queries if p == q})).collect())
        assert reads[True][0] == reads[False][0] < whole and reads[True][1] <= reads[False][1]


def test_lower_bound_and_work(spark):
    ix = toy(spark, random_records(8))
    toks = tokens(spark, "the red gear box bolt hot rod cold", "steel rod unknown gear")
    got = {(r["method"], r["text_id"]): r for r in held.measure(toks, ix, ["iterative", "segmented", "by_rule", "progressive", "naive", "lower_bound"], 5, 0.5, 4).collect()}
    assert len(got) == 12
    for text in (1, 2):
        assert got["lower_bound", text]["searches"] <= got["iterative", text]["searches"] and got["lower_bound", text]["merged"] <= got["iterative", text]["merged"]
        assert got["naive", text]["merged"] == got["iterative", text]["merged"] and got["iterative", text]["lists"] <= got["iterative", text]["fetches"]
        assert got["progressive", text]["points"] == 0
    units = {r["method"]: r["units"] for r in cost.work(toks, ix, ["iterative", "lower_bound"], 4, 0.5, 5).collect()}
    assert 0 < units["lower_bound"] <= units["iterative"]
    costs = lowerbound.span_costs(toks, ix, 4, 5, 0.5)
    greedy, best = ({r["text_id"]: r["lb"] for r in f(costs).collect()} for f in (lowerbound.greedy, lowerbound.optimal))
    assert all(0 < greedy[t] <= best[t] for t in best)


@pytest.mark.parametrize("most", [10**6, 0])
def test_passages_by_either_plan(spark, monkeypatch, most):
    monkeypatch.setattr(passages, "HELD_WORDS", most)
    rng = random.Random(9)
    texts = [(i, [rng.choice("abcd") for _ in range(rng.randrange(0, 40))]) for i in range(30)] + [(30, None), (0, list("abcabc"))]
    given = [(i, [rng.choice("abcd") for _ in range(rng.randrange(3, 7))]) for i in range(20)] + [(20, list("abc")), (21, list("abc"))]
    got = passages.find(spark.createDataFrame(texts, "id long, toks array<string>"), "id", spark.createDataFrame(given, "item long, toks array<string>"))
    want = []
    for i, toks in texts:
        for item, p in given:
            at = [t for t in range(len(toks or []) - len(p) + 1) if toks[t : t + len(p)] == p]
            if at:
                want.append((i, item, at[0] + 1, at[0] + len(p)))
    assert rows(got) == sorted(want)


def test_updates_of_several_batches(spark):
    from segmatch.sources.tables import scratch
    from segmatch.streaming import streams

    path = scratch(spark, "turns")
    turns = [(1, 1, "a b"), (2, 1, "c"), (1, 2, "d e f"), (3, 1, "g"), (1, 3, "h")]
    for part in (turns[:2], turns[2:4], turns[4:]):
        spark.createDataFrame(part, "conv_id long, turn long, text string").coalesce(1).write.mode("append").parquet(path)
    source = spark.read.parquet(path)
    stream = spark.readStream.schema(source.schema).option("maxFilesPerTrigger", 1).parquet(path)
    got = streams.drained(streams.running_tokens(stream), "state", "update", ["conv_id"])
    assert rows(got.select("conv_id", "turns", "tokens")) == [(1, 3, 6), (2, 1, 1), (3, 1, 1)]


def test_templates_source(spark):
    from segmatch.sources.labelled import templates

    got = rows(templates(spark, 23, {"title": 100, "author": 70, "venue": 9}, 4))
    assert got == [(k, k * 7919 % 100 + 1, k * 104729 % 70 + 1, k * 31 % 9 + 1, k % 2 == 0, k % 5) for k in range(23)]


def test_refreshed_statistics(spark):
    from segmatch.streaming.streams import refreshed

    d = spark.createDataFrame(random_records(10), "rid long, rec string").withColumn("toks", F.split("rec", " "))
    merged, n = refreshed(index.term_counts(d.where("rid % 2 = 0")), d.where("rid % 2 = 1"))
    stats = {r["tok"]: (r["df"], round(r["idf"], 9)) for r in index.token_stats(index.weigh_counts(merged, n())).collect()}
    assert stats == {r["tok"]: (r["df"], round(r["idf"], 9)) for r in index.build(d).stats.collect()} and n() == 120


def test_early_stop_of_the_cursor_and_of_blocks_agree():
    """The step-by-step cursor is the model of the block-wise search: equal answers on lists with long tails."""
    rng = np.random.default_rng(11)
    lists = {t: sorted(((int(r), float(v)) for r, v in zip(rng.permutation(60)[:40], rng.random(40), strict=True)), key=lambda x: (-x[1], x[0])) for t in "abc"}
    records: dict[int, dict[str, float]] = defaultdict(dict)
    for t, rows_ in lists.items():
        for r, v in rows_:
            records[r][t] = v
    query = {"a": 0.7, "b": 0.5, "c": 0.3}
    best, n = topk.cursor(lists, query, {t: lists[t][0][1] for t in lists}, records, 3, 0.5)
    full = sorted(((r, sum(query[t] * v for t, v in x.items())) for r, x in records.items()), key=lambda x: (-round(x[1], 9), x[0]))
    assert [r for r, _ in best] == [r for r, s in full if round(s, 9) >= 0.5][:3] and n["postings"] <= 120


def test_costs_in_a_dictionary_that_no_worker_holds(spark, monkeypatch):
    """Groups of texts with the lists of their tokens count the same work as a worker with the whole dictionary."""
    rng = random.Random(31)
    toks = tokens(spark, "unknown other", *[" ".join(rng.choice([*WORDS, "unknown"]) for _ in range(rng.randrange(1, 12))) for _ in range(9)])
    methods = ["iterative", "progressive", "segmented", "by_rule", "naive"]
    counted = lambda ix: sorted(tuple(r) for r in held.measure(toks, ix, methods, 3, 0.4, 5).drop("ms").collect())
    want = counted(toy(spark, random_records(32)))
    ix = toy(spark, random_records(32))
    monkeypatch.setattr(held, "HELD_POSTINGS", ix.size() // 3)
    for most in (ix.size() // 2, 10 * ix.size()):
        monkeypatch.setattr(held, "MEASURED_POSTINGS", most)
        assert held.shards_of(ix) != 1 and counted(ix) == want
    assert held.groups_of([["a"], ["b"], ["a", "b"], ["x"], ["c"]], {"a": 3, "b": 3, "c": 9}, 6, 1) == [0, 0, 0, 0, 1]
