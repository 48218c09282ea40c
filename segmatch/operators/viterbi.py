"""Exact decoding of semi-Markov segmentations, all-path sums and brute force."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from segmatch.operators.model import Model

SEGMENTS = "array<struct<t:int,u:int,y:string>>"
NEVER = -1e18


def span_table(n: int, t: np.ndarray, u: np.ndarray, values: np.ndarray, top: int) -> np.ndarray:
    """[u, length, ...] of span rows, for u in 1..n; missing spans are impossible."""
    out = np.full((n + 1, top + 1, *values.shape[1:]), NEVER)
    out[u, u - t + 1] = values
    return out


def scores(model: Model, n: int, t: np.ndarray, u: np.ndarray, f: np.ndarray) -> np.ndarray:
    """[u, length, label] state scores; spans longer than a label allows are impossible."""
    s = f @ model.state.T
    s[(u - t + 1)[:, None] > model.longest[None, :]] = NEVER
    return span_table(n, t, u, s, model.top)


def best_path(model: Model, table: np.ndarray) -> tuple[float, list[tuple[int, int, int]]]:
    """Score and (t, u, label) spans of the best segmentation; ties go to shorter last spans, then to earlier labels."""
    n, m = len(table) - 1, len(model.labels)
    best = np.full((n + 1, m + 1), NEVER)
    best[0, m] = 0
    back = np.zeros((n + 1, m, 2), np.int64)
    for i in range(1, n + 1):
        for length in range(1, min(model.top, i) + 1):
            way = best[i - length][:, None] + model.step
            came = way.argmax(axis=0)
            total = way[came, np.arange(m)] + table[i, length]
            better = total > best[i, :m] + 1e-12
            best[i, :m][better] = total[better]
            back[i, better, 0], back[i, better, 1] = length, came[better]
    if not n:
        return 0.0, []
    y, i, out = int(best[n, :m].argmax()), n, []
    score = float(best[n, y])
    while i > 0:
        length, came = back[i, y]
        out.append((i - int(length) + 1, i, y))
        i, y = i - int(length), int(came)
    return score, out[::-1]


def brute_force(model: Model, table: np.ndarray) -> float:
    """The best score over all segmentations, one by one; for tests."""
    n, m = len(table) - 1, len(model.labels)

    def rest(i: int, before: int) -> float:
        if i == n:
            return 0.0
        return max((table[u, u - i, y] + model.step[before, y] + rest(u, y) for u in range(i + 1, min(n, i + model.top) + 1) for y in range(m) if table[u, u - i, y] > NEVER / 2), default=NEVER)

    return rest(0, m)


def log_total(model: Model, table: np.ndarray) -> float:
    """Log of the sum over all segmentations of exp(score)."""
    n, m = len(table) - 1, len(model.labels)
    total = np.full((n + 1, m + 1), NEVER)
    total[0, m] = 0
    for i in range(1, n + 1):
        ways = [np.logaddexp.reduce(total[i - k][:, None] + model.step, axis=0) + table[i, k] for k in range(1, min(model.top, i) + 1)]
        total[i, :m] = np.logaddexp.reduce(np.array(ways), axis=0)
    return float(np.logaddexp.reduce(total[n, :m])) if n else 0.0


def packed(spans: DataFrame, *columns: str) -> DataFrame:
    """One row for each text: n and arrays t, u and the columns; a text is the unit of decoding."""
    rows = F.collect_list(F.struct("t", "u", *columns))
    return spans.groupBy("text_id").agg(F.max("n").alias("n"), rows.alias("rows")).select("text_id", "n", *[F.col(f"rows.{c}").alias(c) for c in ("t", "u", *columns)])


def arrays(row, *columns: str) -> list[np.ndarray]:
    return [np.array(getattr(row, "t"), np.int64), np.array(getattr(row, "u"), np.int64), *(np.array([list(x) for x in getattr(row, c)], float) for c in columns)]


def each_text(spans: DataFrame, columns: list[str], one: Callable, schema: str) -> DataFrame:
    """Run ``one(row)`` -> list of tuples for every text."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        names = [c.split(" ")[0] for c in _columns(schema)]
        for frame in frames:
            yield pd.DataFrame([x for row in frame.itertuples() for x in one(row)], columns=names)

    return packed(spans, *columns).mapInPandas(run, schema)


def _columns(schema: str) -> list[str]:
    out, depth, at = [], 0, 0
    for i, c in enumerate(schema):
        depth += (c == "<") - (c == ">")
        if c == "," and not depth:
            out.append(schema[at:i].strip())
            at = i + 1
    return [*out, schema[at:].strip()]


def decode(spans: DataFrame, model: Model) -> DataFrame:
    """(text_id, score, segs) of spans (text_id, n, t, u, f)."""

    def one(row):
        t, u, f = arrays(row, "f")
        score, path = best_path(model, scores(model, row.n, t, u, f))
        return [(row.text_id, round(score, 6), [{"t": a, "u": b, "y": model.labels[y]} for a, b, y in path])]

    return each_text(spans, ["f"], one, f"text_id long, score double, segs {SEGMENTS}")


def brute(spans: DataFrame, model: Model, most: int = 9) -> DataFrame:
    """(text_id, score) by enumeration over the first ``most`` units of each text: exponential, a check for small cases."""

    def one(row):
        t, u, f = arrays(row, "f")
        keep = u <= most
        return [(row.text_id, round(brute_force(model, scores(model, min(row.n, most), t[keep], u[keep], f[keep])), 6))]

    return each_text(spans, ["f"], one, "text_id long, score double")


def log_partition(spans: DataFrame, model: Model) -> DataFrame:
    """(text_id, logz)."""

    def one(row):
        t, u, f = arrays(row, "f")
        return [(row.text_id, round(log_total(model, scores(model, row.n, t, u, f)), 6))]

    return each_text(spans, ["f"], one, "text_id long, logz double")
