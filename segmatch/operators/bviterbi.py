"""Decoding from bounds: a backward pass over lower and upper scores, then best-first search that asks only for the spans it needs."""

from __future__ import annotations

import heapq
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from segmatch.operators.features import CHEAP
from segmatch.operators.model import Model
from segmatch.operators.viterbi import NEVER, arrays, each_text, span_table


def segment_bounds(model: Model, lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Least and greatest state scores of span rows: a negative weight takes the other end."""
    up, down = np.maximum(model.state, 0), np.minimum(model.state, 0)
    return lo @ up.T + hi @ down.T, hi @ up.T + lo @ down.T


def bound_column(weight: float, lo: Column, hi: Column, upper: bool) -> Column:
    return F.lit(weight) * (hi if (weight >= 0) == upper else lo)


@dataclass
class Chart:
    """Bounds of one text: [u, length, label] and the best totals to the end after (position, label)."""

    low: np.ndarray
    high: np.ndarray
    rest_low: np.ndarray
    rest_high: np.ndarray


def backward(model: Model, low: np.ndarray, high: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """[position, label before] of the best totals over all ways from position + 1 to the end; 0 at the end."""
    n, m = len(low) - 1, len(model.labels)
    out = []
    for table in (low, high):
        rest = np.full((n + 1, m + 1), NEVER)
        rest[n] = 0
        for i in range(n - 1, -1, -1):
            for k in range(1, min(model.top, n - i) + 1):
                rest[i] = np.maximum(rest[i], (table[i + k, k] + rest[i + k, :m] + model.step).max(axis=1))
        out.append(rest)
    return out[0], out[1]


def chart(model: Model, n: int, t: np.ndarray, u: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> Chart:
    low, high = segment_bounds(model, lo, hi)
    wrong = (u - t + 1)[:, None] > model.longest[None, :]
    low[wrong] = high[wrong] = NEVER
    low, high = span_table(n, t, u, low, model.top), span_table(n, t, u, high, model.top)
    return Chart(low, high, *backward(model, low, high))


@dataclass
class Found:
    """Either an answer or spans to look up; and what the search cost."""

    score: float = 0.0
    path: list[tuple[int, int, int]] = field(default_factory=list)
    asked: list[tuple[int, int, int]] = field(default_factory=list)
    refined: int = 0
    peak: int = 0


class Queue:
    """Spans by falling total, one live entry for each (u, length, label); entries that were replaced are skipped, and swept out in time."""

    def __init__(self) -> None:
        self.heap: list[tuple] = []
        self.live: dict[tuple[int, int, int], int] = {}
        self.number = self.peak = 0

    def push(self, total: float, u: int, k: int, y: int, final: bool = False) -> None:
        self.number += 1
        self.live[u, k, y] = self.number
        heapq.heappush(self.heap, (-total, u - k + 1, u, y, final, self.number))
        self.peak = max(self.peak, len(self.live))
        if len(self.heap) > 2 * len(self.live) + 64:
            self.heap = [x for x in self.heap if self.current(x)]
            heapq.heapify(self.heap)

    def current(self, x: tuple) -> bool:
        return self.live.get((x[2], x[2] - x[1] + 1, x[3])) == x[5]

    def pop(self) -> tuple[float, int, int, int, bool] | None:
        while self.heap:
            x = heapq.heappop(self.heap)
            if self.current(x):
                del self.live[x[2], x[2] - x[1] + 1, x[3]]
                return -x[0], x[1], x[2], x[3], x[4]
        return None

    def next_spans(self, n: int) -> list[tuple[int, int, int]]:
        """(t, u, label) of the best ``n`` entries that aren't ends."""
        return [(x[1], x[2], x[3]) for x in heapq.nsmallest(2 * n, self.heap) if not x[4] and self.current(x)][:n]


def search(model: Model, n: int, c: Chart, inexact: np.ndarray, refine, width: int = 1) -> Found:
    """Best-first over spans by the greatest total of a path through them.

    ``inexact[u, length, y]`` says which spans still have bounds; ``refine(t, u, y)`` makes those features exact that label y
    needs and gives (low, high, inexact) of the span for all labels, or None to have it asked for: then up to ``width`` promising
    inexact spans are returned. A span whose greatest total is below the best guaranteed one is dropped. Ends go back to the
    queue once exact, and the first of them to be taken is the answer.
    """
    m = len(model.labels)
    out = Found()
    if n == 0:
        return out
    prefix = np.full((n + 2, model.top + 1, m), NEVER)
    came: dict[tuple[int, int, int], tuple[int, int, int] | None] = {}
    floor = float(c.rest_low[0, m])
    queue = Queue()

    def total_of(u: int, k: int, y: int) -> float:
        return float(prefix[u, k, y] + c.high[u, k, y] + c.rest_high[u, y])

    def push(u: int, k: int, y: int) -> None:
        total = total_of(u, k, y)
        if total >= floor - 1e-9:
            queue.push(total, u, k, y)
            out.peak = queue.peak

    for k in range(1, min(model.top, n) + 1):
        for y in range(m):
            if c.high[k, k, y] > NEVER / 2:
                prefix[k, k, y] = model.step[m, y]
                came[k, k, y] = None
                push(k, k, y)
    while got := queue.pop():
        total, t, u, y, final = got
        k = u - t + 1
        if final:
            at: tuple[int, int, int] | None = (u, k, y)
            out.score = total
            while at:
                out.path.append((at[0] - at[1] + 1, at[0], at[2]))
                at = came[at]
            out.path.reverse()
            return out
        if total < floor - 1e-9:
            continue
        now = total_of(u, k, y)
        if now < total - 1e-9:  # another label's lookup has lowered it
            push(u, k, y)
            continue
        if inexact[u, k, y]:
            exact = refine(t, u, y)
            if exact is None:
                out.asked = [(t, u, y), *(x for x in queue.next_spans(4 * width) if inexact[x[1], x[1] - x[0] + 1, x[2]])][:width]
                return out
            out.refined += 1
            ok = c.high[u, k] > NEVER / 2
            c.low[u, k][ok], c.high[u, k][ok], inexact[u, k] = exact[0][ok], exact[1][ok], exact[2]
        here = prefix[u, k, y] + c.low[u, k, y]
        floor = max(floor, here + float(c.rest_low[u, y]))
        if u == n:
            queue.push(here, u, k, y, True)
            out.peak = queue.peak
            continue
        for j in range(1, min(model.top, n - u) + 1):
            for z in range(m):
                if c.high[u + j, j, z] <= NEVER / 2:
                    continue
                through = here + model.step[y, z]
                if through > prefix[u + j, j, z]:
                    prefix[u + j, j, z] = through
                    came[u + j, j, z] = (u, k, y)
                    push(u + j, j, z)
    return out


def open_features(lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    """Which features of which rows are bounded only."""
    return np.round(hi, 9) > np.round(lo, 9)


def inexact_spans(model: Model, n: int, t: np.ndarray, u: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    """Which (span, label) have a dictionary feature that is bounded only and has a weight."""
    some = (open_features(lo, hi).astype(float) @ (model.state != 0).T.astype(float)) > 0
    table = span_table(n, t, u, some.astype(float), model.top)
    return table > 0.5


class Bounds:
    """Bounds of one text's spans (rows of features), and lookups of single features: ``ask(t, u, feature)`` is its exact value."""

    def __init__(self, model: Model, t: np.ndarray, u: np.ndarray, lo: np.ndarray, hi: np.ndarray, ask):
        self.model, self.lo, self.hi, self.ask = model, lo, hi, ask
        self.place = {(a, b): i for i, (a, b) in enumerate(zip(t.tolist(), u.tolist(), strict=True))}
        self.lookups = 0

    def refine(self, t: int, u: int, y: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        i = self.place[t, u]
        lo, hi = self.lo[i], self.hi[i]
        for f in np.flatnonzero(open_features(lo, hi) & (self.model.state[y] != 0)):
            lo[f] = hi[f] = self.ask(t, u, int(f))
            self.lookups += 1
        low, high = segment_bounds(self.model, lo[None], hi[None])
        return low[0], high[0], ((self.model.state != 0) & open_features(lo, hi)).any(axis=1)


def step(spans: DataFrame, model: Model, width: int) -> DataFrame:
    """One round over spans (text_id, n, t, u, lo, hi): answers (score, segs) or requests (t, u, dict)."""

    def one(row):
        t, u, lo, hi = arrays(row, "lo", "hi")
        c = chart(model, row.n, t, u, lo, hi)
        got = search(model, row.n, c, inexact_spans(model, row.n, t, u, lo, hi), lambda a, b, y: None, width)
        if got.asked:
            place = {(a, b): i for i, (a, b) in enumerate(zip(t.tolist(), u.tolist(), strict=True))}
            open_ = open_features(lo, hi)
            asked = {(a, b, model.features[f]) for a, b, y in got.asked for f in np.flatnonzero(open_[place[a, b]] & (model.state[y] != 0))}
            return [(row.text_id, a, b, d, None, None, got.peak) for a, b, d in sorted(asked)]
        return [(row.text_id, None, None, None, round(got.score, 6), [{"t": a, "u": b, "y": model.labels[y]} for a, b, y in got.path], got.peak)]

    return each_text(spans, ["lo", "hi"], one, "text_id long, t int, u int, dict string, score double, segs array<struct<t:int,u:int,y:string>>, peak int")


def local(spans: DataFrame, model: Model) -> DataFrame:
    """(text_id, score, segs, inexact, refined, peak) with exact values at hand: spans (text_id, n, t, u, lo, hi, f).

    This counts the features that a search with a lookup in the worker makes exact; exact values are read only for these.
    """

    def one(row):
        t, u, lo, hi, f = arrays(row, "lo", "hi", "f")
        c = chart(model, row.n, t, u, lo, hi)
        open_ = inexact_spans(model, row.n, t, u, lo, hi)
        some = int((open_features(lo, hi) & (model.state != 0).any(axis=0)).sum())
        bounds = Bounds(model, t, u, lo, hi, None)
        bounds.ask = lambda a, b, k: f[bounds.place[a, b], k]
        got = search(model, row.n, c, open_, bounds.refine)
        return [(row.text_id, round(got.score, 6), [{"t": a, "u": b, "y": model.labels[y]} for a, b, y in got.path], some, bounds.lookups, got.peak)]

    return each_text(spans, ["lo", "hi", "f"], one, "text_id long, score double, segs array<struct<t:int,u:int,y:string>>, inexact int, refined int, peak int")


def suffix_bounds(spans: DataFrame, model: Model) -> DataFrame:
    """(text_id, i, y, ub, lb) for positions 0..n-1 and the label before."""

    def one(row):
        t, u, lo, hi = arrays(row, "lo", "hi")
        c = chart(model, row.n, t, u, lo, hi)
        return [(row.text_id, i, model.labels[y], round(float(c.rest_high[i, y]), 6), round(float(c.rest_low[i, y]), 6)) for i in range(row.n) for y in range(len(model.labels))]

    return each_text(spans, ["lo", "hi"], one, "text_id long, i int, y string, ub double, lb double")


__all__ = ["CHEAP", "backward", "bound_column", "chart", "local", "search", "segment_bounds", "step", "suffix_bounds"]
