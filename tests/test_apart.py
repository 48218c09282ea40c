"""Few texts decoded with dictionaries that no worker holds whole: groups of texts with the lists of their tokens."""

from __future__ import annotations

import random

import pytest

from segmatch.catalog import experiments
from segmatch.operators import held, held_decode
from segmatch.operators.model import Model
from segmatch.plans import workloads
from tests.test_held import WORDS, random_records
from tests.test_search import toy


def some(spark):
    rng = random.Random(41)
    texts = [(i, " ".join(rng.choice([*WORDS, ",", "Unknown", "other"]) for _ in range(rng.randrange(0, 9)))) for i in range(30)]
    return spark.createDataFrame([*texts, (98, "Unknown other"), (99, None)], "text_id long, text string")


def rows(df, *cols):
    return sorted(map(str, df.select(*cols).collect()))


@pytest.mark.parametrize("most", [1, 60, 10**6])
def test_groups_decode_as_the_whole_dictionary(spark, monkeypatch, most):
    texts, model = some(spark), Model.by_hand({"Entity": "d", "Other": "e"}, 4)
    made = lambda: {"d": toy(spark, random_records(42)), "e": toy(spark, random_records(43, 40))}
    cols = ("method", "text_id", "score", "segs", "n", "inexact", "refined", "peak")
    whole, parted = made(), made()
    want = rows(held_decode.decode_each(texts, model, whole, list(experiments.METHODS)), *cols)
    features = rows(held_decode.packed_features(texts, model, whole), "text_id", "n", "t", "u", "f")
    monkeypatch.setattr(held, "HELD_POSTINGS", 60)
    monkeypatch.setattr(held, "MEASURED_POSTINGS", most)
    assert not held_decode.fits(parted) and len(want) == 4 * 32
    assert rows(held_decode.decode_each(texts, model, parted, list(experiments.METHODS)), *cols) == want
    assert rows(held_decode.packed_features(texts, model, parted), "text_id", "n", "t", "u", "f") == features


def test_postings_without_whole_records(spark, monkeypatch):
    texts, model, ix, bare = some(spark), Model.by_hand({"Entity": "d"}, 4), toy(spark, random_records(44)), toy(spark, random_records(44))
    want = rows(held_decode.decode_each(texts, model, {"d": ix}, ["segmented"]), "text_id", "score", "segs")
    monkeypatch.setattr(held, "HELD_POSTINGS", 2)
    bare.rows = None
    assert rows(held_decode.decode_each(texts, model, {"d": bare}, ["segmented"]), "text_id", "score", "segs") == want


def test_inference_on_a_dictionary_in_shards(spark, monkeypatch):
    """Both queries of the experiments ended with an error beyond what one worker holds."""
    rng = random.Random(45)
    segs = [{"t": 1, "u": 1, "y": "Title"}]
    made = [(i, " ".join(rng.choice([*WORDS, "Unknown"]) for _ in range(rng.randrange(1, 7))), segs) for i in range(170)]
    data = spark.createDataFrame(made, "text_id long, text string, segs array<struct<t:int,u:int,y:string>>")
    monkeypatch.setattr(workloads, "labelled_citations", lambda spark_, sf_dir, most=500, **_: data.where(f"text_id < {most}"))
    cols = ("method", "texts", "inexact", "refined", "total")
    both = lambda ix: (rows(experiments.inference_cost(spark, "", {"title": ix}), "dataset", "dictionary", *cols), rows(experiments.inference_by_dbsize(spark, "", lambda percent: ix), "percent", *cols))
    want, ix = both(toy(spark, random_records(46))), toy(spark, random_records(46))
    monkeypatch.setattr(held, "HELD_POSTINGS", ix.size() // 3)
    assert held.shards_of(ix) > 1 and both(ix) == want and [len(x) for x in want] == [8, 9]
