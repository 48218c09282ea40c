"""Many texts in a dictionary that no worker holds whole, by pairs of tokens, against the plan that reads every list."""

from __future__ import annotations

import random

import pytest

from segmatch.operators import batch, held, paired, scan
from tests.test_held import WORDS, random_records, rows
from tests.test_search import toy, tokens


def some(spark, seed=22):
    rng = random.Random(seed)
    return tokens(spark, *[" ".join(rng.choice([*WORDS, "unknown", "other"]) for _ in range(rng.randrange(1, 14))) for _ in range(12)])


@pytest.mark.parametrize("how", [{}, {"idf_kind": "smooth"}])
def test_paired_equals_exact(spark, monkeypatch, how):
    toks, ix = some(spark), toy(spark, random_records(21), **how)
    for k, eps, strict, oov in ((10, 0.5, False, "rare"), (1, 0.3, True, "rare"), (3, 0.8, False, "zero"), (10, 0.1, False, "rare"), (5, 0.95, True, "zero")):
        want = rows(batch.exact(toks, ix, k, eps, 5, oov, strict))
        for most, each in ((10**9, 10**9), (10**9, 2000), (4000, 2000)):  # one shard; several, held together; not all of them
            monkeypatch.setattr(paired, "PAIRED_BYTES", most)
            monkeypatch.setattr(paired, "SHARD_BYTES", each)
            assert rows(batch.segmented(toks, ix, k, eps, 5, oov, strict, plan="paired")) == want, (k, eps, strict, oov, most, each)


def test_small_chunks_and_long_texts(spark, monkeypatch):
    rng = random.Random(23)
    toks, ix = tokens(spark, " ".join(rng.choice([*WORDS, "unknown"]) for _ in range(90)), "red", "", "unknown", "hot hot hot red"), toy(spark, random_records(24))
    want = rows(batch.exact(toks, ix, 2, 0.5, 4))
    monkeypatch.setattr(held, "PIECE", 7)
    monkeypatch.setattr(paired, "CHUNK", 5)
    monkeypatch.setattr(paired, "BLOCK", 3)
    assert rows(batch.segmented(toks, ix, 2, 0.5, 4, plan="paired")) == want
    assert rows(batch.segmented(tokens(spark, "other unknown"), ix, 2, 0.5, 4, plan="paired")) == []


def test_many_texts_of_a_dictionary_in_shards(spark, monkeypatch):
    """No list is read whole, where several shards of the dictionary would have been searched list by list."""
    toks, ix = some(spark), toy(spark, random_records(25))
    want = rows(batch.exact(toks, ix, 4, 0.4, 4))
    monkeypatch.setattr(held, "HELD_POSTINGS", ix.size() // 3)
    monkeypatch.setattr(scan, "FEW_TOKENS", 3)
    monkeypatch.setattr(held, "search_texts", None)
    assert rows(batch.segmented(toks, ix, 4, 0.4, 4)) == want
    monkeypatch.setattr(held, "HELD_POSTINGS", 2)
    assert rows(batch.segmented(toks, ix, 4, 0.4, 4)) == want
