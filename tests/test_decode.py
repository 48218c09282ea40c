"""Decoders against enumeration, on random bounds and weights; formats of models."""

from __future__ import annotations

import numpy as np
import pytest

from segmatch.operators import bviterbi, held_decode, viterbi
from segmatch.operators.features import CHEAP
from segmatch.operators.model import Model


def case(rng, n, m, top):
    model = Model.zero([f"y{i}" for i in range(m)], ["d"], {f"y{i}": int(rng.integers(1, top + 1)) for i in range(m)})
    model.longest[0] = 1
    model.state[:] = rng.normal(size=model.state.shape).round(1)
    model.state[:, -1] = rng.choice([-2.0, -0.5, 0.0, 1.0, 2.0], m)
    model.step[:] = rng.normal(size=model.step.shape).round(1)
    t, u = (np.array(x) for x in zip(*[(a, b) for a in range(1, n + 1) for b in range(a, min(n, a + model.top - 1) + 1)], strict=True))
    f = rng.integers(0, 2, (len(t), len(CHEAP) + 1)).astype(float)
    f[:, -1] = rng.choice([0.0, 0.5, 0.75, 1.0], len(t))
    lo, hi = f.copy(), f.copy()
    loose = rng.random(len(t)) < 0.6
    lo[loose, -1] = np.minimum(lo[loose, -1], rng.random(loose.sum()))
    hi[loose, -1] = np.maximum(hi[loose, -1], rng.random(loose.sum()))
    return model, t, u, f, lo, hi


@pytest.mark.parametrize("seed", range(60))
def test_search_finds_the_optimum(seed):
    rng = np.random.default_rng(seed)
    n, m, top = int(rng.integers(1, 7)), int(rng.integers(1, 4)), int(rng.integers(1, 5))
    model, t, u, f, lo, hi = case(rng, n, m, top)
    table = viterbi.scores(model, n, t, u, f.copy())
    best, path = viterbi.best_path(model, table)
    assert abs(best - viterbi.brute_force(model, table)) < 1e-9
    assert [a for a, *_ in path] == [1, *[b + 1 for _, b, _ in path[:-1]]] and path[-1][1] == n
    c = bviterbi.chart(model, n, t, u, lo, hi)
    assert (c.rest_low <= c.rest_high + 1e-9).all() and c.rest_low[0, m] <= best + 1e-9 <= c.rest_high[0, m] + 2e-9
    open_ = bviterbi.inexact_spans(model, n, t, u, lo, hi)
    some = int((bviterbi.open_features(lo, hi) & (model.state != 0).any(axis=0)).sum())
    bounds = bviterbi.Bounds(model, t, u, lo, hi, None)
    bounds.ask = lambda a, b, k: f[bounds.place[a, b], k]
    got = bviterbi.search(model, n, c, open_, bounds.refine)
    assert abs(got.score - best) < 1e-9 and bounds.lookups <= some and got.peak <= n * model.top * m
    assert sum(table[b, b - a + 1, y] for a, b, y in got.path) + sum(model.step[p, y] for p, (*_, y) in zip([m, *[y for *_, y in got.path]], got.path, strict=False)) == pytest.approx(best)


@pytest.mark.parametrize("seed", range(30))
def test_lookups_are_of_single_features(seed):
    """Two dictionaries of different labels: only features that a label weighs are looked up, each once."""
    rng = np.random.default_rng(100 + seed)
    n, top = int(rng.integers(2, 8)), 3
    model = Model.zero(["A", "B", "other"], ["a", "b"], {"A": top, "B": top, "other": 1})
    model.state[:] = rng.normal(size=model.state.shape).round(1)
    model.state[:, -2:] = [[2.0, 0.0], [0.0, -1.5], [0.0, 0.0]]
    t, u = held_decode.span_ends(n, top)
    f = rng.random((len(t), len(CHEAP) + 2)).round(2)
    lo, hi = f.copy(), f.copy()
    lo[:, -2:], hi[:, -2:] = 0.0, 1.0
    asked = []
    bounds = bviterbi.Bounds(model, t, u, lo, hi, None)
    bounds.ask = lambda a, b, k: (asked.append((a, b, k)), f[bounds.place[a, b], k])[1]
    c = bviterbi.chart(model, n, t, u, lo, hi)
    got = bviterbi.search(model, n, c, bviterbi.inexact_spans(model, n, t, u, lo, hi), bounds.refine)
    best, _ = viterbi.best_path(model, viterbi.scores(model, n, t, u, f))
    assert abs(got.score - best) < 1e-9 and len(asked) == len(set(asked)) == bounds.lookups <= 2 * len(t)
    assert got.peak <= n * top * 3


def test_all_path_sum():
    rng = np.random.default_rng(1)
    model, t, u, f, *_ = case(rng, 5, 2, 3)
    table = viterbi.scores(model, 5, t, u, f)

    def every(i, before):
        if i == 5:
            return [0.0]
        return [table[e, e - i, y] + model.step[before, y] + r for e in range(i + 1, min(5, i + model.top) + 1) for y in range(2) if table[e, e - i, y] > viterbi.NEVER / 2 for r in every(e, y)]

    assert abs(viterbi.log_total(model, table) - np.logaddexp.reduce(every(0, 2))) < 1e-9


def test_empty_text_and_model_file():
    model = Model.by_hand({"A": "a"})
    assert viterbi.best_path(model, np.zeros((1, model.top + 1, 2))) == (0.0, [])
    again = Model.from_json(model.to_json())
    assert (again.state == model.state).all() and again.labels == model.labels


def test_rounds_equal_exact_decoding(spark, sf):
    from segmatch.operators import extract, metrics
    from segmatch.plans import index, workloads

    rows = workloads.labelled_orders(spark, sf, 6)
    texts = rows.select("text_id", "text")
    model = Model.by_hand({"Nation": "nation", "Part": "part"})
    ixs = {d: index.build(workloads.order_indexes(spark, sf)[d]) for d in model.dicts}
    texts = texts.unionByName(spark.createDataFrame([(-1, ""), (-2, None), (-3, " ")], "text_id long, text string"))
    exact = extract.run(texts, model, ixs, "segmented", plan="join")
    got, used = extract.bounded(texts, model, ixs, width=64)
    assert metrics.differing(exact, got).first()["differing"] == 0 and used["rounds"] >= 1 and got.count() == 9
    assert {r["text_id"]: (r["score"], len(r["segs"])) for r in got.where("text_id < 0").collect()} == {-1: (0.0, 0), -2: (0.0, 0), -3: (0.0, 0)}
    for method, init in (("none", "stats"), ("iterative", "stats"), ("progressive", "stats"), ("segmented", "stats"), ("bounded", "stats"), ("bounded", "trivial"), ("bounded", "partial"), ("auto", "stats")):
        held = extract.run(texts, model, ixs, method, init=init)
        want = extract.run(texts, model, ixs, "none", plan="join") if method == "none" else exact
        assert metrics.differing(want, held).first()["differing"] == 0, (method, init)


def test_rounds_answer_long_texts(spark, sf):
    """Few spans asked for in the first round, trivial bounds: no text is lost."""
    from segmatch.operators import extract
    from segmatch.plans import index, workloads

    d = workloads.order_indexes(spark, sf)["part"]
    ixs = {"part": index.build(d)}
    words = [w for r in d.orderBy("rid").limit(40).collect() for w in [*r["toks"], ","]]
    texts = spark.createDataFrame([(1, " ".join(words[:30])), (2, " ".join(words[:3]))], "text_id long, text string")
    model = Model.by_hand({"Part": "part"}, 3)
    got, used = extract.bounded(texts, model, ixs, "trivial", width=8)
    want = {r["text_id"]: r["score"] for r in extract.run(texts, model, ixs, "segmented").collect()}
    assert {r["text_id"]: r["score"] for r in got.collect()} == want and len(want) == 2 and used["rounds"] > 2


def toy_case(part_bias):
    """The toy dictionary's matches for five tokens: exact values and bounds by token statistics."""
    model = Model.zero(["Part", "other"], ["d"], {"Part": 3, "other": 1})
    model.state[0, [0, -1]] = part_bias, 2.0
    model.state[1, CHEAP.index("single")] = 0.4
    model.step[0, 0] = -1.0
    exact = {(2, 2): 0.577350, (2, 3): 0.816497, (2, 4): 1.0, (3, 3): 0.707107, (3, 4): 1.0, (4, 4): 0.707107}
    loose = {(2, 3): (0.5, 0.908248), (2, 4): (0.0, 1.0), (3, 4): (0.5, 1.0)}
    spans = [(t, u) for t in range(1, 6) for u in range(t, min(5, t + 2) + 1)]
    f = np.zeros((len(spans), len(CHEAP) + 1))
    f[:, 0] = 1
    f[:, CHEAP.index("single")] = [float(t == u) for t, u in spans]
    f[:, -1] = [exact.get(s, 0.0) for s in spans]
    lo, hi = f.copy(), f.copy()
    for i, s in enumerate(spans):
        lo[i, -1], hi[i, -1] = loose.get(s, (f[i, -1], f[i, -1]))
    return model, spans, f, lo, hi


@pytest.mark.parametrize(("bias", "best", "init", "inexact", "refined"), [(-1.0, 2.2, "trivial", 12, 10), (-1.0, 2.2, "stats", 3, 1), (-0.5, 2.768914, "stats", 3, 0)])
def test_worked_decoding(bias, best, init, inexact, refined):
    model, spans, f, lo, hi = toy_case(bias)
    if init == "trivial":
        lo[:, -1], hi[:, -1] = 0.0, 1.0
    t, u = (np.array(x) for x in zip(*spans, strict=True))
    open_ = bviterbi.inexact_spans(model, 5, t, u, lo, hi)
    assert int(open_.any(axis=2).sum()) == inexact
    chart = bviterbi.chart(model, 5, t, u, lo, hi)
    bounds = bviterbi.Bounds(model, t, u, lo, hi, None)
    bounds.ask = lambda a, b, k: f[bounds.place[a, b], k]
    got = bviterbi.search(model, 5, chart, open_, bounds.refine)
    assert abs(got.score - best) < 1e-6 and got.refined == refined == bounds.lookups
    if bias == -1.0:
        assert got.path == [(1, 1, 1), (2, 2, 1), (3, 4, 0), (5, 5, 1)]
