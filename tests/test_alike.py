"""Answers shared by texts that are alike, against the plans that join and against decoding each text."""

from __future__ import annotations

import random

import pytest
from pyspark.sql import functions as F

from segmatch.functions.text import unit_rows
from segmatch.operators import batch, bounds, extract, held, held_decode
from segmatch.operators.model import Model
from tests.test_search import toy

RECORDS = [(i, f"customer {i:03d}") for i in range(40)] + [(40 + i, f"{a} {b}") for i, (a, b) in enumerate((a, b) for a in ("red", "hot", "cold") for b in ("gear", "bolt", "rod"))] + [(60, "red red gear")]


def made(spark):
    rng = random.Random(7)
    words = ["Customer", "#", "red", "Hot", "cold", "gear", "bolt", ",", ".", "unknown", "other", "001", "017", "038", "zz"]
    texts = [(i, " ".join(rng.choice(words) for _ in range(rng.randrange(0, 10)))) for i in range(150)]
    texts += [(200 + i, f"Customer#{i % 60:03d} , {'red gear' if i % 2 else 'Cold bolt'} . Customer#{i * 7 % 45:03d}") for i in range(150)]
    return spark.createDataFrame([*texts, (999, None)], "text_id long, text string"), toy(spark, RECORDS)


def rows(df, *cols):
    return sorted(tuple(round(x, 6) if isinstance(x, float) else x for x in r) for r in df.select(*cols).collect())


@pytest.mark.parametrize("init", ["stats", "partial"])
def test_bounds_in_workers_equal_those_by_joins(spark, monkeypatch, init):
    texts, ix = made(spark)
    cols = (*bounds.KEYS, "lo", "hi", "exact")
    got = rows(held_decode.span_bounds(texts, ix, 4, init), *cols)
    assert rows(extract.initial_bounds(texts, ix, 4, init), *cols) == got
    assert "MapInArrow" in extract.initial_bounds(texts, ix, 4, init)._jdf.queryExecution().toString()  # no span is joined or grouped
    monkeypatch.setattr(held, "HELD_POSTINGS", 1)
    assert rows(extract.initial_bounds(texts, ix, 4, init), *cols) == got


def test_outside_bounds(spark, monkeypatch):
    texts, ix = made(spark)
    matched = batch.exact(unit_rows(texts), ix, 1, 0.5, 4).count()
    assert rows(held_decode.outside_bounds(texts, ix, 4), "init", "matched", "outside") == [(i, matched, 0) for i in sorted(held_decode.INITS)]


@pytest.mark.parametrize("method,init", [("iterative", "stats"), ("segmented", "stats"), ("bounded", "stats"), ("bounded", "trivial"), ("bounded", "partial")])
def test_alike_texts_have_their_own_answers(spark, method, init):
    texts, ix = made(spark)
    model = Model.by_hand({"Entity": "d"}, 4)
    want = rows(held_decode.decode_texts(texts, model, {"d": ix}, method, init=init), "text_id", "score", "segs", "n")
    assert rows(held_decode.decode_texts(texts, model, {"d": ix}, method, init=init, alike=True), "text_id", "score", "segs", "n") == want


def test_few_of_many_texts_are_decoded(spark):
    texts, _ = made(spark)
    same = held_decode.Alike([held.pack(toy(spark, RECORDS[:40])), held.pack(toy(spark, RECORDS[40:]))])
    made_for = []
    (b,) = held_decode.unit_arrays(texts.where("text_id between 200 and 998").coalesce(1)).toArrow().combine_chunks().to_batches()
    _, at = same.answers(b, lambda *x: made_for.append(x) or len(made_for))
    assert len(at) == 150 and len(made_for) < 40


def test_strong_load(spark, monkeypatch):
    texts, ix = made(spark)
    parted = bounds.split_strong_weak(bounds.span_vectors(unit_rows(texts), ix, 4), bounds.KEYS, 0.5)
    load = parted.where("strong").join(ix.stats, "tok").groupBy(*bounds.KEYS).agg(F.sum("df").alias("n"))
    assert abs(held_decode.strong_load(texts, ix, 4) - load.agg(F.avg("n")).first()[0]) < 1e-6


def test_no_shard_answers_alone(spark, monkeypatch):
    texts, ix = made(spark)
    monkeypatch.setattr(held, "HELD_POSTINGS", ix.size() // 3)
    assert held.shards_of(ix) > 1
    with pytest.raises(ValueError, match="whole"):
        held_decode.decode_texts(texts, Model.by_hand({"Entity": "d"}, 4), {"d": ix})
