"""Joins of few tokens, which are broadcast to the records, and counts made there, against the joins that shuffle postings."""

from __future__ import annotations

import random

import pytest

from segmatch.operators import batch, cost, held, scan
from tests.test_held import WORDS, random_records, rows
from tests.test_scan import some
from tests.test_search import toy, tokens

HOWS = [{}, {"norm": "sumsq"}]


def texts_and_records(spark, seed, **how):
    """Records that all have a word, which weighs nothing, and words of one record, which weigh like unknown ones."""
    rng = random.Random(seed)
    records = [(i, f"all {r}" + f" lone{i}" * (i % 10 == 0)) for i, r in random_records(seed)] + [(500, "all")]
    texts = [" ".join(rng.choice([*WORDS, "all", "unknown", "aaa", "lone10", "lone20"]) for _ in range(rng.randrange(1, 18))) for _ in range(14)]
    return tokens(spark, *texts), toy(spark, records, **how)


def joined_both_ways(spark, monkeypatch, method):
    toks, ix = some(spark), toy(spark, random_records(21))
    for k, eps, strict, oov in ((10, 0.5, False, "rare"), (1, 0.3, True, "rare"), (3, 0.8, False, "zero")):
        with monkeypatch.context() as m:
            m.setattr(scan, "FEW_TOKENS", 0)
            want = rows(batch.METHODS[method](toks, ix, k, eps, 5, oov, strict=strict, plan="join"))
        got = batch.METHODS[method](toks, ix, k, eps, 5, oov, strict=strict, plan="join")
        assert rows(got) == want == rows(batch.exact(toks, ix, k, eps, 5, oov, strict, plan="join"))
        # Postings and numerators stay in the tasks that read the records.
        plan = got._jdf.queryExecution().toString()
        assert "MapInArrow" in plan and "Join" not in plan


def test_progressive_join_moves_no_posting(spark, monkeypatch):
    joined_both_ways(spark, monkeypatch, "progressive")


def test_segmented_join_moves_no_posting(spark, monkeypatch):
    joined_both_ways(spark, monkeypatch, "segmented")


def test_iterative_join_moves_no_posting(spark, monkeypatch):
    joined_both_ways(spark, monkeypatch, "iterative")


def numerators(df):
    return sorted((*r[:4], round(r[4], 6)) for r in df.select("text_id", "t", "u", "records", "num").collect())


@pytest.mark.parametrize("how", HOWS)
def test_running_numerators(spark, monkeypatch, how):
    toks, ix = texts_and_records(spark, 22, **how)
    with monkeypatch.context() as m:
        m.setattr(scan, "FEW_TOKENS", 0)
        want = numerators(batch.running(toks, ix, 5))
    assert want and numerators(batch.running(toks, ix, 5)) == want
    assert "Join" not in batch.running(toks, ix, 5)._jdf.queryExecution().toString()
    monkeypatch.setattr(held, "PIECE", 3)
    assert numerators(batch.running(toks, ix, 5)) == want


def counted_both_ways(spark, monkeypatch, count):
    toks, ix = texts_and_records(spark, 23)
    for k, eps in ((10, 0.5), (2, 0.3)):
        with monkeypatch.context() as m:
            m.setattr(scan, "FEW_TOKENS", 0)
            want = rows(count(toks, ix, 5, eps, k))
        # Without the plans that join postings.
        with monkeypatch.context() as m:
            m.setattr(cost, "candidates", None)
            m.setattr(cost, "segmented_parts", None)
            assert rows(count(toks, ix, 5, eps, k)) == want, (k, eps)
            m.setattr(held, "PIECE", 3)  # texts in several pieces
            assert rows(count(toks, ix, 5, eps, k)) == want, (k, eps)


def test_candidates_counted_at_the_records(spark, monkeypatch):
    counted_both_ways(spark, monkeypatch, cost.candidate_counts)


def test_point_queries_counted_at_the_records(spark, monkeypatch):
    counted_both_ways(spark, monkeypatch, cost.point_queries)
