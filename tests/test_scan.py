"""Few texts that go to the records of a larger dictionary, against the plans that join; weights made in place."""

from __future__ import annotations

import random

import pytest
from pyspark.sql import functions as F

from segmatch.operators import batch, held, scan, topk
from segmatch.operators.bounds import known_tokens
from segmatch.plans import index
from tests.test_held import WORDS, random_records, rows
from tests.test_search import toy, tokens


def some(spark):
    rng = random.Random(12)
    return tokens(spark, *[" ".join(rng.choice([*WORDS, "unknown", "other"]) for _ in range(rng.randrange(1, 14))) for _ in range(12)])


@pytest.mark.parametrize("how", [{}, {"norm": "sumsq"}, {"idf_kind": "smooth"}])
def test_scan_equals_joins(spark, monkeypatch, how):
    toks, ix = some(spark), toy(spark, random_records(11), **how)
    for k, eps, strict, oov in ((10, 0.5, False, "rare"), (1, 0.3, True, "rare"), (3, 0.8, False, "zero"), (10, 0.0, False, "rare")):
        want = rows(batch.exact(toks, ix, k, eps, 5, oov, strict, plan="join"))
        for method in batch.METHODS:
            assert rows(batch.METHODS[method](toks, ix, k, eps, 5, oov, strict=strict, plan="scan")) == want, (method, k, eps)


def test_sizes_choose_the_plan(spark, monkeypatch):
    toks, ix = some(spark), toy(spark, random_records(13))
    assert batch.chosen(toks, ix, "auto") == "held"
    monkeypatch.setattr(held, "HELD_POSTINGS", ix.size() // 3)
    assert batch.chosen(toks, ix, "auto") == "scan" and batch.chosen(toks, ix, "join") == "join"
    monkeypatch.setattr(scan, "EXACT_FROM", 1)
    assert "MapInArrow" in batch.exact(toks, ix, 2, 0.5, 4)._jdf.queryExecution().toString()
    monkeypatch.setattr(scan, "FEW_TOKENS", 3)
    assert batch.chosen(toks, ix, "auto") == "held"
    monkeypatch.setattr(held, "HELD_POSTINGS", 2)
    assert batch.chosen(toks, ix, "auto") == "join"


def test_all_lists_of_queries(spark, monkeypatch):
    ix = toy(spark, random_records(14))
    query = known_tokens(some(spark).select(F.col("text_id").alias("qid"), "tok"), ix)
    want = rows(topk.simple(query, ix, ["qid"], 3, 0.4, split=False))
    monkeypatch.setattr(scan, "EXACT_FROM", 1)
    assert rows(topk.simple(query, ix, ["qid"], 3, 0.4, split=False)) == want


@pytest.mark.parametrize("how", [{}, {"norm": "sumsq"}, {"idf_kind": "smooth"}])
def test_weights_in_place(spark, monkeypatch, how):
    d = spark.createDataFrame([*random_records(15), (998, "zz"), (999, "hot hot hot")], "rid long, rec string").withColumn("toks", F.split("rec", " "))
    flat = lambda ix: [sorted((x[0], *(round(v, 9) for v in x[1:])) for x in df.collect()) for df in (ix.postings, ix.stats.select("tok", "df", "idf", "max_v"))]
    got = index.build(d, **how)
    monkeypatch.setattr(index, "BROADCAST_TOKENS", 0)
    old = index.build(d, **how)
    assert got.rows is not None and old.rows is None and flat(got) == flat(old)
