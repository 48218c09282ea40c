"""Extraction in workers that hold the dictionaries: features, searches and decoding of a text in one place, in one pass over the texts."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterable, Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from segmatch.functions.text import capitalised, is_word, units
from segmatch.operators import bviterbi, viterbi
from segmatch.operators.features import CHEAP
from segmatch.operators.held import Packed, Searcher, Span, by_groups, held, shards_of
from segmatch.operators.model import Model
from segmatch.plans.index import DictIndex

SEGMENTS = pa.list_(pa.struct([("t", pa.int32()), ("u", pa.int32()), ("y", pa.string())]))
RESULT = "text_id {}, score double, segs array<struct<t:int,u:int,y:string>>, n int, ms double, inexact long, refined long, peak long"


def fits(indexes: dict[str, DictIndex]) -> bool:
    return all(shards_of(ix) == 1 for ix in indexes.values())


def whole(ix: DictIndex):
    """The broadcast dictionary, if one worker holds all of it: a shard alone would give other answers."""
    if shards_of(ix) != 1:
        raise ValueError("texts are decoded with dictionaries that one worker holds whole")
    return held(ix)[0]


def unit_arrays(texts: DataFrame) -> DataFrame:
    """(text_id, toks, words, caps): units in lower case, and whether each is a word and begins with a capital; none for a null text."""
    u = F.coalesce(units(F.col("text")), F.array().cast("array<string>"))
    rows = texts.select("text_id", u.alias("w"))
    return rows.select("text_id", F.transform("w", F.lower).alias("toks"), F.transform("w", is_word).alias("words"), F.transform("w", capitalised).alias("caps"))


class Alike:
    """Texts that no search of best scores can tell apart, so that one answer serves all of them.

    A token is nameless in a dictionary if it's unknown there, or if each of its records weighs no other token: such a record meets a
    span in this token alone. Nameless tokens of equal weights and equal lists are exchangeable; others stand for themselves.
    Texts are alike if their units agree in this, in being words and capitals, and in the order of their tokens, equal ones too.
    """

    #: Tokens and answers kept; beyond that they are made anew.
    MOST = 200_000

    def __init__(self, parts: list[Packed]):
        self.parts, self.free = parts, []
        for p in parts:
            weighs = np.bincount(np.repeat(np.arange(len(p.ids)), np.diff(p.row)), p.row_v != 0, len(p.ids))
            others = np.concatenate([[0], np.cumsum(weighs[p.rec] > 1)])
            self.free.append(others[p.at[1:]] == others[p.at[:-1]])
        self.clear()

    def clear(self) -> None:
        self.kinds: dict[tuple, int] = {}
        self.of: dict[str, int] = {}
        self.known: dict[bytes, object] = {}

    def kind(self, tok: str) -> int:
        """A number that exchangeable tokens share."""
        got = self.of.get(tok)
        if got is None:
            key = []
            for p, free in zip(self.parts, self.free, strict=True):
                c = p.tokens.get(tok)
                if c is None:
                    key.append(None)
                elif free[c] and p.at[c + 1] - p.at[c] <= 8:
                    key.append((p.idf[c], p.max_v[c], p.v[p.at[c] : p.at[c + 1]].tobytes()))
                else:
                    key.append(tok)
            got = self.of[tok] = self.kinds.setdefault(tuple(key), len(self.kinds))
        return got

    def answers(self, b: pa.RecordBatch, make: Callable) -> tuple[list, np.ndarray]:
        """Different answers of a batch (text_id, toks, words, caps), and the place among them of each text's."""
        if max(len(self.of), len(self.known)) > self.MOST:
            self.clear()
        lists = [b.column(i) for i in (1, 2, 3)]
        sizes = lists[0].value_lengths().to_numpy().astype(np.int64)
        ends = np.cumsum(sizes)
        units = lists[0].flatten().dictionary_encode()
        codes = units.indices.to_numpy().astype(np.int64)
        kinds = np.array([self.kind(t) for t in units.dictionary.to_pylist()], np.int64)
        order = pc.rank(units.dictionary, tiebreaker="dense").to_numpy().astype(np.int64)
        # The place of a token among its text's different tokens in their order.
        rows = np.repeat(np.arange(len(sizes)), sizes)
        pairs, inverse = np.unique(rows * (len(kinds) + 1) + order[codes] if len(codes) else codes, return_inverse=True)
        starts = np.searchsorted(pairs, np.arange(len(sizes)) * (len(kinds) + 1))
        flags = [x.flatten().to_numpy(zero_copy_only=False).astype(np.int64) for x in lists[1:]]
        key = np.stack([kinds[codes] if len(codes) else codes, inverse - starts[rows], 2 * flags[0] + flags[1]], axis=1).tobytes()
        found, place, at = [], {}, np.zeros(len(sizes), np.int64)
        for i, (lo, hi) in enumerate(zip((24 * (ends - sizes)).tolist(), (24 * ends).tolist(), strict=True)):
            k = key[lo:hi]
            j = place.get(k)
            if j is None:
                if k not in self.known:
                    self.known[k] = make(*(x[i].as_py() for x in lists))
                j = place[k] = len(found)
                found.append(self.known[k])
            at[i] = j
        return found, at


def span_ends(n: int, top: int) -> tuple[np.ndarray, np.ndarray]:
    """(t, u), from 1, of all spans of at most ``top`` units."""
    t = np.repeat(np.arange(1, n + 1), np.minimum(top, n - np.arange(n)))
    first = np.flatnonzero(np.diff(t, prepend=0))
    return t, t + np.arange(len(t)) - np.repeat(first, np.diff(np.append(first, len(t))))


def cheap_rows(t: np.ndarray, u: np.ndarray, words: list[bool], caps: list[bool]) -> np.ndarray:
    """The cheap features of each span, in the order of ``CHEAP``."""
    word, cap = np.array(words, bool), np.array(caps, bool)
    marks = np.concatenate([[0], np.cumsum(~word)])
    after = np.append(~word, False)
    return np.stack([np.ones(len(t)), cap[t - 1], after[u], t == u, marks[u] > marks[t - 1]], axis=1).astype(float)


def stats_bounds(s: Span, top: np.ndarray, eps: float, unit: bool) -> tuple[float, float]:
    """Least and greatest similarity of a span's best match by token statistics."""
    parts = [x / s.size * float(top[c]) for c, x in s.raw.items() if c >= 0]
    hi, lo = sum(parts), max(parts, default=0.0)
    hi = min(hi, 1.0) if unit else hi
    if round(hi, 9) < eps:
        return 0.0, 0.0
    return min(lo, hi) if round(lo, 9) >= eps else 0.0, hi


def partial_bounds(search: Searcher, spans: dict[tuple[int, int], Span], codes, idf, longest: int, eps: float) -> dict[tuple[int, int], tuple[float, float]]:
    """Bounds from merged strong lists: the best partial sum, and that with what the weak tokens may add."""
    for s in spans.values():
        search.split(s, eps)
    glob = set().union(*(s.strong for s in spans.values()))
    out = {}
    for t in range(len(codes)):
        best = 0.0
        for u in search.grow(codes, idf, t, min(len(codes), t + longest), glob):
            if codes[u] in glob:
                best = float(search.merge.sums[search.merge.records].max(initial=0.0))
            if s := spans.get((t, u)):
                slack = sum(x / s.size * float(search.p.max_v[c]) for c, x in s.raw.items() if c >= 0 and c not in glob)
                low, hi = best / s.size, best / s.size + slack
                hi = min(hi, 1.0) if search.p.norm == "l2" else hi
                out[t, u] = (0.0, 0.0) if best <= 0 or round(hi, 9) < eps else (min(low, hi) if round(low, 9) >= eps else 0.0, hi)
    return out


def longest_spans(model: Model) -> dict[str, int]:
    """The longest span for which a label weighs each dictionary; for a model without weights, of any label."""
    at, sizes = len(CHEAP), model.longest.tolist()
    return {d: max([n for y, n in enumerate(sizes) if model.state[y, at + j] or not model.state.any()], default=1) for j, d in enumerate(model.dicts)}


def own_features(model: Model, toks: list[str], words: list[bool], caps: list[bool]) -> tuple[np.ndarray, np.ndarray, np.ndarray, dict]:
    """(t, u, features, row by (t, u) from 0) of a text's spans, the dictionaries' features at 0."""
    t, u = span_ends(len(toks), model.top)
    f = np.concatenate([cheap_rows(t, u, words, caps), np.zeros((len(t), len(model.dicts)))], axis=1)
    return t, u, f, {(a, b): i for i, (a, b) in enumerate(zip((t - 1).tolist(), (u - 1).tolist(), strict=True))}


def exact_features(model: Model, search: dict[str, Searcher], method: str, eps: float, longest: dict[str, int], toks: list[str], words: list[bool], caps: list[bool]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(t, u, features) of a text's spans, with the best match of each in each dictionary."""
    t, u, f, place = own_features(model, toks, words, caps)
    for d, s in search.items():
        j = len(CHEAP) + model.dicts.index(d)
        codes = s.numbers(toks)
        for span, recs, scores in s.all_spans(method, codes, s.weights(codes, words), longest[d], None, 1, eps):
            if len(recs):
                f[place[span.t, span.u], j] = round(float(scores[0]), 6)
    return t, u, f


FEATURES = "text_id {}, n int, t array<int>, u array<int>, f array<array<double>>"


def feature_rows(parts: dict[str, Packed], batches: Iterable[pa.RecordBatch], model: Model, method: str, eps: float) -> Iterator[pa.RecordBatch]:
    """Rows of ``packed_features`` of batches of ``unit_arrays``."""
    search, longest = {d: Searcher(x) for d, x in parts.items()}, longest_spans(model)
    for b in batches:
        rows = [exact_features(model, search, method, eps, longest, *x) for x in zip(*(b.column(i).to_pylist() for i in (1, 2, 3)), strict=True) if x[0]]
        if rows:
            some = b.column(0).filter(pa.array([len(x) > 0 for x in b.column(1).to_pylist()]))
            n = pa.array([int(u.max()) for _, u, _ in rows], pa.int32())
            cols = [pa.array([x[i] for x in rows], pa.list_(pa.int32())) for i in (0, 1)]
            yield pa.RecordBatch.from_arrays([some, n, *cols, pa.array([list(f) for _, _, f in rows], pa.list_(pa.list_(pa.float64())))], names=["text_id", "n", "t", "u", "f"])


def packed_features(texts: DataFrame, model: Model, indexes: dict[str, DictIndex], method: str = "segmented", eps: float = 0.5) -> DataFrame:
    """(text_id, n, t, u, f): arrays of a text's spans and their features, for training; a threshold of 1 leaves dictionaries out.

    Where a worker can't hold the dictionaries, few texts go in groups, each with the lists of its tokens.
    """
    used = {d: indexes[d] for d in model.dicts} if eps < 1 else {}
    schema = FEATURES.format(dict(texts.dtypes)["text_id"])
    if not fits(used):
        return by_groups(unit_arrays(texts), used, lambda parts, given: feature_rows(parts, given, model, method, eps), schema)
    parts = {d: whole(ix) for d, ix in used.items()}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from feature_rows({d: x.value for d, x in parts.items()}, batches, model, method, eps)

    return unit_arrays(texts).mapInArrow(run, schema)


def decoded_rows(parts: dict[str, Packed], batches: Iterable[pa.RecordBatch], model: Model, method: str, eps: float, init: str = "stats", repeats: int = 1, alike: bool = False) -> Iterator[pa.RecordBatch]:
    """Rows of ``decode_texts`` of batches of ``unit_arrays``."""
    first = len(CHEAP)
    longest = longest_spans(model)

    def one(search: dict[str, Searcher], toks: list[str], words: list[bool], caps: list[bool]) -> tuple:
        n = len(toks)
        if not n:
            return 0.0, [], 0, 0, 0
        if method != "bounded":
            t, u, f = exact_features(model, search, method, eps, longest, toks, words, caps)
            score, path = viterbi.best_path(model, viterbi.scores(model, n, t, u, f))
            return score, path, 0, 0, 0
        t, u, f, place = own_features(model, toks, words, caps)
        codes = {d: s.numbers(toks) for d, s in search.items()}
        idf = {d: s.weights(codes[d], words) for d, s in search.items()}
        lo, hi = f.copy(), f
        spans: dict[str, dict[tuple[int, int], Span]] = {}
        for d, s in search.items():
            j = first + model.dicts.index(d)
            spans[d] = {(x.t, x.u): x for x in s.spans(codes[d], idf[d], longest[d])}
            merged = partial_bounds(s, spans[d], codes[d], idf[d], longest[d], eps) if init == "partial" else {}
            for at, x in spans[d].items():
                i = place[at]
                lo[i, j], hi[i, j] = (0.0, 1.0) if init == "trivial" else merged[at] if init == "partial" else stats_bounds(x, s.p.max_v, eps, s.p.norm == "l2")

        def ask(a: int, b: int, k: int) -> float:
            d = model.dicts[k - first]
            x = spans[d].get((a - 1, b - 1))
            if x is None:
                return 0.0
            search[d].split(x, eps)
            found = search[d].simple(x, 1, eps)[1]
            return round(float(found[0]), 6) if len(found) else 0.0

        c = bviterbi.chart(model, n, t, u, lo, hi)
        open_ = bviterbi.inexact_spans(model, n, t, u, lo, hi)
        some = int((bviterbi.open_features(lo, hi) & (model.state != 0).any(axis=0)).sum())
        bounds = bviterbi.Bounds(model, t, u, lo, hi, ask)
        got = bviterbi.search(model, n, c, open_, bounds.refine)
        return got.score, got.path, some, bounds.lookups, got.peak

    search = {d: Searcher(x) for d, x in parts.items()}
    same = Alike(list(parts.values())) if alike else None

    def answer(toks: list[str], words: list[bool], caps: list[bool]) -> tuple:
        best = float("inf")
        for _ in range(repeats):
            began = time.perf_counter()
            score, path, *counts = one(search, toks, words, caps)
            best = min(best, (time.perf_counter() - began) * 1e3)
        segs = [{"t": int(t), "u": int(u), "y": model.labels[y]} for t, u, y in path]
        return (round(score, 6), segs, len(toks), best, *counts)

    for b in batches:
        if same:
            rows, at = same.answers(b, answer)
        else:
            rows, at = [answer(*x) for x in zip(*(b.column(i).to_pylist() for i in (1, 2, 3)), strict=True)], None
        if rows:
            score, segs, n, ms, inexact, refined, peak = zip(*rows, strict=True)
            cols = [pa.array(score, pa.float64()), pa.array(segs, SEGMENTS), pa.array(n, pa.int32()), pa.array(ms, pa.float64()), *(pa.array(x, pa.int64()) for x in (inexact, refined, peak))]
            cols = cols if at is None else [c.take(pa.array(at)) for c in cols]
            yield pa.RecordBatch.from_arrays([b.column(0), *cols], names=["text_id", "score", "segs", "n", "ms", "inexact", "refined", "peak"])


def decode_texts(texts: DataFrame, model: Model, indexes: dict[str, DictIndex], method: str = "segmented", eps: float = 0.5, init: str = "stats", repeats: int = 1, alike: bool = False) -> DataFrame:
    """(text_id, score, segs, n, ms, inexact, refined, peak) of texts (text_id, text).

    ``method``: ``none``, a batch method, or ``bounded``; then ``inexact`` features were bounded only, and ``refined`` of them were
    looked up, one (span, dictionary) at a time. A text without units has the score 0 and no spans. ``ms`` is the least of
    ``repeats`` runs. ``alike``: of texts that are ``Alike``, a worker decodes one; all have its row.
    """
    parts = {d: whole(indexes[d]) for d in used_by(model, method, eps)}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from decoded_rows({d: x.value for d, x in parts.items()}, batches, model, method, eps, init, repeats, alike)

    return unit_arrays(texts).mapInArrow(run, RESULT.format(dict(texts.dtypes)["text_id"]))


def used_by(model: Model, method: str, eps: float) -> list[str]:
    """The dictionaries that a way of decoding searches."""
    return [] if method == "none" or eps >= 1 else model.dicts


def decode_each(texts: DataFrame, model: Model, indexes: dict[str, DictIndex], methods: list[str], eps: float = 0.5, repeats: int = 1) -> DataFrame:
    """(method, ..) as ``decode_texts`` gives them, by several methods.

    Where a worker can't hold the dictionaries, few texts go in groups, each with the lists of its tokens, which serve all methods.
    """
    apart = [m for m in methods if not fits({d: indexes[d] for d in used_by(model, m, eps)})]
    out = [decode_texts(texts, model, indexes, m, eps, repeats=repeats).select(F.lit(m).alias("method"), "*") for m in methods if m not in apart]
    if apart:

        def run(parts: dict[str, Packed], given: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for m in apart:
                for b in decoded_rows(parts, given, model, m, eps, repeats=repeats):
                    yield b.add_column(0, "method", pa.array([m] * b.num_rows))

        schema = "method string, " + RESULT.format(dict(texts.dtypes)["text_id"])
        out.append(by_groups(unit_arrays(texts), {d: indexes[d] for d in model.dicts}, run, schema))
    return reduce(DataFrame.unionByName, out)


INITS = ("trivial", "stats", "partial")


def all_bounds(s: Searcher, toks: list[str], words: list[bool], longest: int, eps: float, inits: tuple[str, ...] = INITS) -> tuple[list[Span], dict[str, list[tuple[float, float, bool]]]]:
    """Spans of a text but for zero vectors, and for each kind of bounds their (lo, hi, exact), as the plan that joins has them."""
    codes = s.numbers(toks)
    idf = s.weights(codes, words)
    spans = list(s.spans(codes, idf, longest))
    names, top = dict(zip(codes, toks, strict=True)), s.p.max_v
    place = {t: i for i, t in enumerate(sorted(set(toks), reverse=True))}
    rank = {c: place[t] for c, t in names.items()}
    out: dict[str, list[tuple[float, float, bool]]] = {i: [] for i in inits}
    if "trivial" in out:
        out["trivial"] = [(0.0, 1.0, False)] * len(spans)
    unit = s.p.norm == "l2"
    parts = [{c: x / z.size * float(top[c]) if c >= 0 else 0.0 for c, x in z.raw.items()} for z in spans]
    if "stats" in out:
        for part in parts:
            hi, low = sum(part.values()), max(part.values())
            hi = min(hi, 1.0) if unit else hi
            none, low = round(hi, 9) < eps, low if round(low, 9) >= eps else 0.0
            out["stats"].append((0.0, 0.0, True) if none else (min(low, hi), hi, round(low, 9) == round(hi, 9)))
    if "partial" in out:
        glob: set[int] = set()
        for z, part in zip(spans, parts, strict=True):
            cum = 0.0
            for c in sorted(z.raw, key=lambda c: (z.raw[c], rank[c])):
                cum += part[c]
                if round(cum, 9) >= eps:
                    glob.add(c)
        best: dict[tuple[int, int], float] = {}
        for t in range(len(codes)):
            most = 0.0
            for u in s.grow(codes, idf, t, min(len(codes), t + longest), glob):
                if codes[u] in glob:
                    most = float(s.merge.sums[s.merge.records].max(initial=0.0))
                best[t, u] = most
        for z, part in zip(spans, parts, strict=True):
            weak = [c for c in z.raw if c not in glob]
            most = best[z.t, z.u] / z.size
            hi = min(most + sum(part[c] for c in weak), 1.0)
            none, low = most <= 0 or round(hi, 9) < eps, most if round(most, 9) >= eps else 0.0
            out["partial"].append((0.0, 0.0, True) if none else (min(low, hi), hi, not weak))
    return spans, out


def span_bounds(texts: DataFrame, ix: DictIndex, longest: int, init: str, eps: float = 0.5) -> DataFrame:
    """(text_id, t, u, lo, hi, exact) of all spans but zero vectors, from ``stats`` or ``partial``; texts alike are bounded once."""
    part = whole(ix)
    kind = dict(texts.dtypes)["text_id"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        s, same = Searcher(part.value), Alike([part.value])

        def answer(toks: list[str], words: list[bool], caps: list[bool]) -> tuple:
            spans, got = all_bounds(s, toks, words, longest, eps, (init,))
            lo, hi, exact = zip(*got[init], strict=True) if spans else ((), (), ())
            return np.array([z.t + 1 for z in spans], np.int32), np.array([z.u + 1 for z in spans], np.int32), np.array(lo, float), np.array(hi, float), np.array(exact, bool)

        for b in batches:
            found, at = same.answers(b, answer)
            if not found:
                continue
            sizes = np.array([len(x[0]) for x in found], np.int64)
            n = sizes[at]
            rows = np.repeat(np.arange(len(at)), n)
            first = np.cumsum(sizes) - sizes
            where = np.repeat(first[at] - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
            cols = [np.concatenate([x[i] for x in found])[where] for i in range(5)]
            yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(rows)), *map(pa.array, cols)], names=["text_id", "t", "u", "lo", "hi", "exact"])

    return unit_arrays(texts).mapInArrow(run, f"text_id {kind}, t int, u int, lo double, hi double, exact boolean")


def outside_bounds(texts: DataFrame, ix: DictIndex, longest: int, eps: float = 0.5) -> DataFrame:
    """(init, matched, outside) over all texts: spans with a match, and those whose best match by every list lies outside the bounds."""
    part = whole(ix)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        s, same = Searcher(part.value), Alike([part.value])

        def answer(toks: list[str], words: list[bool], caps: list[bool]) -> tuple:
            spans, got = all_bounds(s, toks, words, longest, eps)
            best = [float(x[0]) if len(x := s.every_list(z, 1, eps)[1]) else None for z in spans]
            wrong = []
            for i in INITS:
                wrong.append(sum(not lo - 1e-6 <= round(x or 0.0, 6) <= hi + 1e-6 for x, (lo, hi, _) in zip(best, got[i], strict=True)))
            return (sum(x is not None for x in best), *wrong)

        total = np.zeros(1 + len(INITS), np.int64)
        for b in batches:
            found, at = same.answers(b, answer)
            if found:
                total += np.bincount(at, minlength=len(found)) @ np.array(found, np.int64)
        yield pa.RecordBatch.from_arrays([pa.array(INITS), pa.array([total[0]] * len(INITS), pa.int64()), pa.array(total[1:])], names=["init", "matched", "outside"])

    each = unit_arrays(texts).mapInArrow(run, "init string, matched long, outside long")
    return each.groupBy("init").agg(F.sum("matched").alias("matched"), F.sum("outside").alias("outside"))


def strong_load(texts: DataFrame, ix: DictIndex, longest: int, eps: float = 0.5) -> float:
    """Postings of strong tokens for each span that has one, on average over all texts."""
    part = whole(ix)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        s, same = Searcher(part.value), Alike([part.value])
        df = np.diff(part.value.at)

        def answer(toks: list[str], words: list[bool], caps: list[bool]) -> tuple:
            codes = s.numbers(toks)
            spans = total = 0
            for z in s.spans(codes, s.weights(codes, words), longest):
                s.split(z, eps)
                spans += bool(z.strong)
                total += int(sum(df[c] for c in z.strong))
            return spans, total

        total = np.zeros(2, np.int64)
        for b in batches:
            found, at = same.answers(b, answer)
            if found:
                total += np.bincount(at, minlength=len(found)) @ np.array(found, np.int64)
        yield pa.RecordBatch.from_arrays([pa.array([x]) for x in total], names=["spans", "postings"])

    spans, postings = unit_arrays(texts).mapInArrow(run, "spans long, postings long").agg(F.sum("spans"), F.sum("postings")).first()
    return (postings or 0) / (spans or 1)
