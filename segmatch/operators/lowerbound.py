"""A lower bound on the cost of any batch search: the sum over disjoint spans, the costliest first."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from segmatch.operators.bounds import KEYS, span_vectors, split_strong_weak
from segmatch.operators.topk import candidates
from segmatch.plans.index import DictIndex

#: One point query costs as much as so many postings.
POINT = 10.0


def span_costs(tokens: DataFrame, ix: DictIndex, longest: int, k: int = 10, eps: float = 0.5) -> DataFrame:
    """(text_id, t, u, postings, point_queries, units) of an independent search on each span."""
    parted = split_strong_weak(span_vectors(tokens, ix, longest), KEYS, eps)
    read = parted.where("strong").join(ix.lookup().select("tok", "df"), "tok", "left").groupBy(*KEYS).agg(F.sum(F.coalesce("df", F.lit(0))).alias("postings"))
    asked = candidates(parted, ix, KEYS, k, eps).where("slack > 0").groupBy(*KEYS).agg(F.count("*").alias("point_queries"))
    both = parted.select(*KEYS).distinct().join(read, KEYS, "left").join(asked, KEYS, "left").na.fill(0)
    return both.select(*KEYS, "postings", "point_queries", (F.col("postings") + F.lit(POINT) * F.col("point_queries")).alias("units"))


def pick_greedy(spans: list[tuple[int, int, float]]) -> list[tuple[int, int, float]]:
    """Repeatedly the costliest span that overlaps none chosen; equal costs: the earlier, then the shorter."""
    out: list[tuple[int, int, float]] = []
    for t, u, c in sorted(spans, key=lambda s: (-s[2], s[0], s[1])):
        if all(u < a or b < t for a, b, _ in out):
            out.append((t, u, c))
    return out


def pick_optimal(spans: list[tuple[int, int, float]]) -> float:
    """The greatest sum over disjoint spans."""
    best = {0: 0.0}
    top = max((u for _, u, _ in spans), default=0)
    by_end: dict[int, list[tuple[int, float]]] = {}
    for t, u, c in spans:
        by_end.setdefault(u, []).append((t, c))
    for i in range(1, top + 1):
        best[i] = max([best[i - 1], *(best[t - 1] + c for t, c in by_end.get(i, ()))])
    return best[top]


def _by_text(costs: DataFrame, one: Callable, schema: str) -> DataFrame:
    def run(frame: pd.DataFrame) -> pd.DataFrame:
        spans = list(zip(frame["t"].tolist(), frame["u"].tolist(), frame["units"].tolist(), strict=True))
        return pd.DataFrame([(int(frame["text_id"].iloc[0]), *one(spans))], columns=[c.split()[0] for c in schema.split(", ")])

    return costs.select("text_id", "t", "u", "units").groupBy("text_id").applyInPandas(run, schema)


def greedy(costs: DataFrame) -> DataFrame:
    """(text_id, lb, picked)."""

    def one(spans):
        got = pick_greedy(spans)
        return float(sum(c for *_, c in got)), len(got)

    return _by_text(costs, one, "text_id long, lb double, picked long")


def optimal(costs: DataFrame) -> DataFrame:
    """(text_id, lb)."""
    return _by_text(costs, lambda spans: (float(pick_optimal(spans)),), "text_id long, lb double")
