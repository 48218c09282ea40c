"""Toxicity as an ordinal grade: cumulative-link regression over sparse text features.

P(grade <= k) = sigmoid(cut_k - w.x), with one weight vector for all thresholds and ordered cuts, fitted by maximum likelihood
of the grades; the expected severity is the sum of P(grade > k) over k. Features are words and word beginnings, damped by a
logarithm of their number; a document's score needs only the words that have weights. Labels are grades from 0 up. Where they
say no more than 0 and 1, toxic documents whose marked words (whose share among toxic labels exceeds that among others by
far) stand at least ``severe`` times get the grade 2 in training, so that the severity tells them apart.
"""

from __future__ import annotations

import re
import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from segmatch.llm.common import bounded_sample, keep_rows, map_arrow, stored, texts_of

WORD = re.compile(r"[^\W\d_]+")
BUCKETS = 1 << 20
START = 4


@dataclass
class Severity:
    """Weights by feature, and cuts; ``features`` maps a hashed feature to its column."""

    features: dict[int, int]
    weights: np.ndarray
    cuts: np.ndarray

    def expected(self, margin: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Expected severity, and P(grade > 0)."""
        over = 1 / (1 + np.exp(-(margin[:, None] - self.cuts[None, :])))
        return over.sum(axis=1), over[:, 0]


def word_features(word: str) -> tuple[int, ...]:
    """The word itself and, for longer ones, its beginning."""
    w = zlib.crc32(word.encode("utf-8", "surrogatepass")) % BUCKETS
    return (w, BUCKETS + zlib.crc32(word[:START].encode("utf-8", "surrogatepass")) % BUCKETS) if len(word) > START else (w,)


def features_of(text: str) -> Counter:
    """How often each hashed feature occurs in the whole text."""
    out: Counter = Counter()
    for word, n in Counter(WORD.findall(text.lower())).items():
        for f in word_features(word):
            out[f] += n
    return out


NOTHING_TOXIC = Severity({}, np.zeros(0), np.array([20.0, 21.0]))


def choose(seen: list[tuple[int, int, int]], nt: int, nc: int, n_features: int) -> tuple[list[int], set[int]]:
    """The features to weigh, and the marked words, from (feature, toxic documents, other documents) counts.

    Signed strength of a feature's presence, as in a chi-square test; features of fewer than three toxic documents prove nothing.
    """
    strength = {f: (a / nt - c / nc) / np.sqrt((a + c + 1) / (nt + nc)) for f, a, c in seen if a >= 3}
    chosen = sorted(strength, key=lambda f: (-strength[f], f))[:n_features]
    kept = set(chosen)
    return chosen, {f for f, a, c in seen if f in kept and f < BUCKETS and a * nc > 8 * (c + 0.5) * nt}


def likelihood(weights: np.ndarray, cuts: np.ndarray, row: np.ndarray, col: np.ndarray, val: np.ndarray, grade: np.ndarray, l2: float) -> tuple[float, np.ndarray]:
    """Mean negative log likelihood of the grades with a penalty on the weights, and its gradient by (weights, cuts).

    ``val[i]`` is the value of feature ``col[i]`` in document ``row[i]``.
    """
    n = len(grade)
    margin = np.bincount(row, weights[col] * val, minlength=n)
    below = 1 / (1 + np.exp(np.clip(margin[:, None] - cuts[None, :], -500, 500)))
    below = np.concatenate([np.zeros((n, 1)), below, np.ones((n, 1))], axis=1)
    at = np.arange(n)
    low, high = below[at, grade], below[at, grade + 1]
    p = np.maximum(high - low, 1e-12)
    by_margin = (1 - high - low) / n
    by_cut = np.zeros(len(cuts) + 2)
    np.add.at(by_cut, grade + 1, -high * (1 - high) / p)
    np.add.at(by_cut, grade, low * (1 - low) / p)
    gradient = np.concatenate([np.bincount(col, by_margin[row] * val, minlength=len(weights)) + l2 * weights, by_cut[1:-1] / n])
    return float(-np.log(p).mean() + l2 / 2 * (weights**2).sum()), gradient


def fit_ordinal(row: np.ndarray, col: np.ndarray, val: np.ndarray, grade: np.ndarray, n_features: int, steps: int = 400, l2: float = 2e-5) -> tuple[np.ndarray, np.ndarray]:
    """Weights and rising cuts for grades 0..max, by Adam from zero weights; cuts keep a small distance."""
    w, cuts = np.zeros(n_features), 2.0 * np.arange(1, grade.max() + 1)
    m1, m2 = np.zeros(len(w) + len(cuts)), np.zeros(len(w) + len(cuts))
    for step in range(1, steps + 1):
        _, g = likelihood(w, cuts, row, col, val, grade, l2)
        m1, m2 = 0.9 * m1 + 0.1 * g, 0.99 * m2 + 0.01 * g * g
        move = 0.1 * (m1 / (1 - 0.9**step)) / (np.sqrt(m2 / (1 - 0.99**step)) + 1e-9)
        w, cuts = w - move[: len(w)], cuts - move[len(w) :]
        cuts = np.maximum.accumulate(cuts - 0.05 * np.arange(len(cuts))) + 0.05 * np.arange(len(cuts))
    return w, cuts


def fit_counts(chosen: list[int], marked: set[int], row: np.ndarray, feature: np.ndarray, times: np.ndarray, grade: np.ndarray, severe: int = 3) -> Severity:
    """Fit on sparse counts: ``feature[i]`` stands ``times[i]`` times in document ``row[i]``; only chosen features are used."""
    codes = np.array(sorted(chosen), np.int64)
    at = np.minimum(np.searchsorted(codes, feature), len(codes) - 1)
    good = codes[at] == feature
    row, col, times = row[good], at[good], times[good]
    if grade.max() == 1:
        hits = np.bincount(row, times * np.isin(codes[col], list(marked)), minlength=len(grade))
        grade = grade + ((grade > 0) & (hits >= severe))
    w, cuts = fit_ordinal(row, col, np.log1p(times), grade, len(codes))
    return Severity({int(f): i for i, f in enumerate(codes)}, w, cuts)


def fit_labels(docs: DataFrame, labels: DataFrame, most: int = 16_000, n_features: int = 1500) -> Severity:
    """Fit on at most ``most`` labelled documents, chosen by a hash of doc_id; null and negative labels don't count.

    Features are counted and chosen on the executors; the driver gets the counts of features of three toxic documents or
    more, then the chosen features of each document. Without toxic or without other labels, nothing is toxic.
    """
    given = labels.where((labels["toxic"] >= 0) & labels["doc_id"].isNotNull()).select("doc_id", F.col("toxic").cast("int").alias("toxic"))
    sample = F.broadcast(bounded_sample(given, F.col("doc_id"), most, given.count()))  # at most ``most`` rows

    def run(b: pa.RecordBatch) -> pa.RecordBatch:
        x = [features_of(t) for t in texts_of(b.column(0))]
        return pa.RecordBatch.from_arrays([pa.array([list(c.keys()) for c in x], pa.list_(pa.int32())), pa.array([list(c.values()) for c in x], pa.list_(pa.int32())), b.column(1)], names=["f", "n", "toxic"])

    known = stored(map_arrow(docs.select("doc_id", "text").join(sample, "doc_id").select("text", "toxic"), run, "f array<int>, n array<int>, toxic int"), "features")
    size = {r["toxic"]: r["count"] for r in known.groupBy("toxic").count().collect()}
    nc = size.get(0, 0)
    nt = sum(size.values()) - nc
    if not nt or not nc:
        return NOTHING_TOXIC
    per = known.select("toxic", F.explode("f").alias("f")).groupBy("f").agg(F.sum(F.least("toxic", F.lit(1))).alias("a"), F.count("*").alias("n")).where("a >= 3")
    chosen, marked = choose([(r["f"], r["a"], r["n"] - r["a"]) for r in per.collect()], nt, nc, n_features)
    if not chosen:
        return NOTHING_TOXIC
    good = set(chosen)

    def slim(b: pa.RecordBatch) -> pa.RecordBatch:
        x = [[(f, n) for f, n in zip(*r, strict=True) if f in good] for r in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True)]
        return pa.RecordBatch.from_arrays([pa.array([[f for f, _ in r] for r in x], pa.list_(pa.int32())), pa.array([[n for _, n in r] for r in x], pa.list_(pa.int32())), b.column(2)], names=["f", "n", "toxic"])

    rows = map_arrow(known, slim, "f array<int>, n array<int>, toxic int").toPandas()
    width = rows["f"].map(len).to_numpy()
    flat = lambda c: np.fromiter((x for r in rows[c] for x in r), np.int64, int(width.sum()))
    return fit_counts(chosen, marked, np.repeat(np.arange(len(rows)), width), flat("f"), flat("n"), rows["toxic"].to_numpy().astype(np.int64))


class Scorer:
    """Margins of texts; looks up only words that this worker hasn't seen."""

    def __init__(self, model: Severity, most: int = 300_000):
        self.model, self.most, self.known = model, most, {}

    def _columns(self, word: str) -> tuple[int, ...] | None:
        return tuple(c for f in word_features(word) if (c := self.model.features.get(f)) is not None) or None

    def margins(self, texts: list[str]) -> np.ndarray:
        out = np.zeros(len(texts))
        for i, t in enumerate(texts):
            words = WORD.findall(t.lower())
            if new := set(words).difference(self.known):
                if len(self.known) + len(new) > self.most:
                    self.known.clear()
                    new = set(words)
                self.known.update((w, self._columns(w)) for w in new)
            hits = Counter(c for cs in filter(None, map(self.known.__getitem__, words)) for c in cs)
            out[i] = sum(self.model.weights[c] * np.log1p(n) for c, n in hits.items())
        return out


def severity(docs: DataFrame, model: Severity, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, severity, p_toxic, grade, toxic) of each row: severity is in 0..the greatest grade, toxic means P(grade > 0) of a half or more.

    A null or empty text has no features, so the severity of the cuts alone. Whole texts are read; repeated rows stay.
    """
    held = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer = Scorer(held.value)
        for b in batches:
            s, p = held.value.expected(scorer.margins(texts_of(b.column(1))))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(s), pa.array(p), pa.array(np.rint(s).astype(np.int32)), pa.array(p >= 0.5)], names=["id", "severity", "p_toxic", "grade", "toxic"])

    kind = dict(docs.dtypes)[id_col]
    out = docs.select(docs[id_col].alias("id"), docs[text_col].alias("text")).mapInArrow(run, f"id {kind}, severity double, p_toxic double, grade int, toxic boolean")
    return out.withColumnRenamed("id", id_col)


def drop_toxic(docs: DataFrame, model: Severity, text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` that aren't toxic (P(grade > 0) under a half), with all their columns, in one pass.

    A null or empty text is as toxic as the cuts alone say, which is not where most labels are 0; repeated rows each stay.
    """
    held = docs.sparkSession.sparkContext.broadcast(model)

    def scorer():
        scores = Scorer(held.value)
        return lambda texts: held.value.expected(scores.margins(texts))[1] < 0.5

    return keep_rows(docs, text_col, scorer)
