"""The toy dictionary, properties of the split, and agreement of all batch methods."""

from __future__ import annotations

import math

import pytest
from pyspark.sql import functions as F

from segmatch.functions.text import word_rows
from segmatch.operators import batch, bounds, cost, lowerbound, topk
from segmatch.plans import index

RECORDS = [(1, "red gear"), (2, "red bolt"), (3, "hot gear box"), (4, "the red gear"), (5, "the bolt"), (6, "the hot rod")]
TEXT = "buy the red gear now"


def toy(spark, records=RECORDS, **how):
    d = spark.createDataFrame(records, "rid long, rec string").withColumn("toks", F.split("rec", " "))
    return index.build(d, **how)


def tokens(spark, *texts):
    return word_rows(spark.createDataFrame([(i + 1, t) for i, t in enumerate(texts)], "text_id long, text string"))


@pytest.fixture(scope="module")
def ix(spark):
    return toy(spark)


def found(df):
    out = {}
    for r in df.orderBy("text_id", "t", "u", "rank").collect():
        out.setdefault((r["t"], r["u"]), []).append((r["rid"], round(r["score"], 4)))
    return out


EXPECTED = {
    (2, 2): [(4, 0.5774), (5, 0.5336)],
    (2, 3): [(4, 0.8165), (1, 0.5)],
    (2, 4): [(4, 1.0), (1, 0.8165)],
    (3, 3): [(1, 0.7071), (4, 0.5774)],
    (3, 4): [(1, 1.0), (4, 0.8165)],
    (4, 4): [(1, 0.7071), (4, 0.5774)],
}


@pytest.mark.parametrize("method", batch.METHODS)
def test_worked_example(spark, ix, method):
    assert found(batch.METHODS[method](tokens(spark, TEXT), ix, k=2, eps=0.5, longest=3)) == EXPECTED


def test_statistics_and_variants(spark, ix):
    stats = {r["tok"]: r for r in ix.stats.collect()}
    assert stats["red"]["df"] == 3 and math.isclose(stats["red"]["idf"], math.log(2)) and math.isclose(stats["box"]["max_v"], 0.809616, abs_tol=1e-6)
    sumsq = {(r["rid"], r["tok"]): r["v"] for r in toy(spark, norm="sumsq").postings.collect()}
    assert math.isclose(sumsq[1, "red"], 1.040684, abs_tol=1e-6)
    smooth = {r["tok"]: r["idf"] for r in toy(spark, idf_kind="smooth").stats.collect()}
    assert math.isclose(smooth["red"], math.log(3))


def test_split_and_global_strong(spark, ix):
    parted = cost.split_spans(tokens(spark, TEXT), ix, 3, 0.5)
    strong = {}
    for r in parted.where("strong").collect():
        strong.setdefault((r["t"], r["u"]), set()).add(r["tok"])
    assert strong == {(2, 2): {"the"}, (2, 3): {"red"}, (2, 4): {"gear", "red"}, (3, 3): {"red"}, (3, 4): {"gear", "red"}, (4, 4): {"gear"}}
    assert {r["tok"] for r in bounds.global_strong(parted).collect()} == {"the", "red", "gear"}
    hi = {(r["t"], r["u"]): (round(r["lo"], 4), round(r["hi"], 4)) for r in bounds.match_bounds(parted, 0.5).collect()}
    assert hi[2, 3] == (0.5, 0.9082) and hi[3, 5] == (0.0, 0.0) and hi[2, 4][1] == 1.0


@pytest.mark.parametrize("eps", [0.0, 0.3, 0.5, 0.7, 0.9, 1.0])
@pytest.mark.parametrize("k", [1, 10])
def test_methods_agree(spark, ix, eps, k):
    toks = tokens(spark, "red red gear box the the rod", "bolt hot unknown the", "the", "gear gear gear gear")
    want = batch.exact(toks, ix, k, eps, 4).collect()
    for method in ("iterative", "progressive", "segmented"):
        got = batch.METHODS[method](toks, ix, k, eps, 4).collect()
        assert sorted(map(tuple, got)) == sorted(map(tuple, want)), method
    assert bool(want) == (eps < 1)


def test_empty_inputs(spark, ix):
    nothing = tokens(spark, "").where("tok <> ''")
    for method in batch.METHODS.values():
        assert method(nothing, ix).count() == 0
    none = toy(spark, [])
    assert batch.segmented(tokens(spark, TEXT), none).count() == 0


def test_merge_counts_of_small_pictures(spark):
    five = toy(spark, [(i, w) for i, w in enumerate("a b c d e".split(), 1)])
    n = {r["method"]: r["n"] for r in cost.list_merges(tokens(spark, "a b c d e"), five, 4, 0.1).collect()}
    assert n["progressive"] == 9 and n["iterative"] == 16
    pairs = [(i, j) for i in (2, 3, 5, 6) for j in (2, 3, 5, 6) if i < j]
    assert len(pairs) == 6


def test_cursor_reads_less_and_agrees():
    lists = {"a": [(i, 1 - i / 100) for i in range(50)], "b": [(i, 0.9 - i / 100) for i in range(50)]}
    records = {i: {"a": 1 - i / 100, "b": 0.9 - i / 100} for i in range(50)}
    query = {"a": 0.8, "b": 0.6}
    for tighter in (False, True):
        best, n = topk.cursor(lists, query, {"a": 1.0, "b": 0.9}, records, 2, 0.5, tighter=tighter)
        assert [r for r, _ in best] == [0, 1] and n["rows"] < 50
    best, n = topk.cursor(lists, {"a": 0.3}, {"a": 1.0}, records, 2, 0.5)
    assert best == [] and n["postings"] == 0


def test_lower_bound():
    spans = [(1, 1, 5.0), (1, 2, 9.0), (2, 2, 6.0), (3, 3, 1.0), (2, 3, 4.0)]
    picked = lowerbound.pick_greedy(spans)
    assert picked == [(1, 2, 9.0), (3, 3, 1.0)]
    assert lowerbound.pick_optimal(spans) == 12.0 >= sum(c for *_, c in picked)
    assert lowerbound.pick_greedy([]) == [] and lowerbound.pick_optimal([]) == 0.0
