"""Quality rules over labelled lines.

A linear-chain conditional random field labels each line of a document as content or boilerplate; Viterbi decoding finds
the best labels of the whole sequence, and the share of characters in content lines decides whether the document stays.
Simple counts of words, symbols and repetition come first.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from segmatch.llm.common import bounded_sample, map_arrow, stored, texts_of

# White space that parts words, and symbols.
WORD = re.compile(r"[^\x20\x09-\x0D]+")
SYMBOLS = "#*$%&|<>"
CONTENT, BOILERPLATE = 0, 1
N_FEATURES = 20
#: Lines of one training sequence, and of the whole sample but for its last document: 80 bytes a line reach the driver.
MOST_LINES = 4096
SAMPLE_LINES = 600_000


def repeat_words(words: list[str]) -> int:
    """Words that lie in a 3-word window found at least twice in the text, first finds included."""
    n = len(words)
    if n < 4:
        return 0
    grams = list(zip(words, words[1:], words[2:], strict=False))
    if len(set(grams)) == len(grams):
        return 0
    times = Counter(grams)
    again = np.fromiter((times[g] > 1 for g in grams), bool, n - 2)
    inside = np.zeros(n, bool)
    for k in range(3):
        inside[k : n - 2 + k] |= again
    return int(inside.sum())


def base_counts(text: str) -> tuple[int, int, int, int, int]:
    """n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words."""
    words = WORD.findall(text)
    seen: set[str] = set()
    dup = 0
    for line in text.split("\n"):
        if line in seen:
            dup += WORD.search(line) is not None
        else:
            seen.add(line)
    return len(words), sum(map(len, words)), sum(map(text.count, SYMBOLS)), dup, repeat_words(words)


def line_features(lines: list[str]) -> np.ndarray:
    """One row of N_FEATURES numbers in 0..1 for each line."""
    out = np.zeros((len(lines), N_FEATURES), np.float32)
    seen: set[str] = set()
    last = len(lines) - 1
    for i, line in enumerate(lines):
        row = out[i]
        row[0] = 1
        words = line.split()
        n = len(words)
        if not n:
            row[1] = 1
            continue
        chars = sum(map(len, words))
        upper = sum(w.isupper() for w in words)
        alpha = sum(w.isalpha() or w[:-1].isalpha() for w in words)
        marks = sum(map(line.count, SYMBOLS))
        distinct = len(set(words))
        again = sum(a == b for a, b in zip(words, words[1:], strict=False))
        row[2] = n < 4
        row[3] = 4 <= n < 10
        row[4] = n >= 30
        row[5] = line[-1] in ".!?…。"
        row[6] = alpha / n
        row[7] = upper / n
        row[8] = upper * 2 > n
        row[9] = min(1.0, marks / n)
        row[10] = marks * 3 > n
        row[11] = sum(c.isdigit() for c in line) / len(line)
        row[12] = distinct / n
        row[13] = again / n
        row[14] = again * 4 > n
        row[15] = line in seen
        row[16] = "http" in line or "www." in line or "@" in line
        row[17] = i == 0 or i == last
        row[18] = min(1.0, chars / n / 12)
        row[19] = "|" in line
        seen.add(line)
    return out


@dataclass
class Crf:
    """Weights of features for each label, and of label after label."""

    state: np.ndarray
    step: np.ndarray

    def viterbi(self, docs: list[np.ndarray]) -> list[np.ndarray]:
        """Best labels of each document; documents advance line by line together, the long ones alone in the end."""
        order = sorted(range(len(docs)), key=lambda i: -len(docs[i]))
        sizes = np.array([len(docs[i]) for i in order])
        if not len(sizes) or not sizes[0]:
            return [np.zeros(0, np.int8) for _ in docs]
        flat = np.concatenate([docs[i] for i in order]) @ self.state.T
        first = np.cumsum(sizes) - sizes
        back = np.zeros((len(flat), 2), np.int8)
        best = np.zeros((len(docs), 2))
        for t in range(int(sizes[0])):
            n = int(np.searchsorted(-sizes, -t, "left"))
            here = flat[first[:n] + t]
            if t:
                ways = best[:n, :, None] + self.step[None]
                back[first[:n] + t] = ways.argmax(axis=1)
                here = here + ways.max(axis=1)
            best[:n] = here
        out: list[np.ndarray] = [np.zeros(0, np.int8)] * len(docs)
        labels = np.zeros(len(flat), np.int8)
        now = best.argmax(axis=1)
        for t in range(int(sizes[0]) - 1, -1, -1):
            n = int(np.searchsorted(-sizes, -t, "left"))
            labels[first[:n] + t] = now[:n]
            now[:n] = back[first[:n] + t, now[:n]]
        for k, i in enumerate(order):
            out[i] = labels[first[k] : first[k] + sizes[k]]
        return out


def fit_crf(docs: list[tuple[np.ndarray, np.ndarray]], steps: int = 150, l2: float = 1e-3) -> Crf:
    """Maximum likelihood by forward-backward over (features, labels) sequences, all sequences of a length class at once."""
    docs = sorted((d for d in docs if len(d[0])), key=lambda d: -len(d[0]))
    model = Crf(np.zeros((2, N_FEATURES)), np.zeros((2, 2)))
    if not docs:
        return model
    sizes = np.array([len(x) for x, _ in docs])
    x, y = np.concatenate([x for x, _ in docs]).astype(float), np.concatenate([y for _, y in docs])
    first = np.cumsum(sizes) - sizes
    gold = np.zeros((len(y), 2))
    gold[np.arange(len(y)), y] = 1
    inner = np.ones(len(y), bool)
    inner[first] = False
    at = np.flatnonzero(inner)
    gold_step = np.zeros((2, 2))
    np.add.at(gold_step, (y[at - 1], y[at]), 1)
    live = [int(np.searchsorted(-sizes, -t, "left")) for t in range(int(sizes[0]))]
    m = [np.zeros(N_FEATURES * 2 + 4), np.zeros(N_FEATURES * 2 + 4)]
    for k in range(1, steps + 1):
        score = x @ model.state.T
        fwd, bwd = np.zeros_like(score), np.zeros_like(score)
        for t, n in enumerate(live):
            i = first[:n] + t
            fwd[i] = score[i] if not t else score[i] + np.logaddexp(*(fwd[i - 1, a, None] + model.step[a] for a in (0, 1)))
        for t in range(len(live) - 2, -1, -1):
            i = first[: live[t + 1]] + t
            ahead = bwd[i + 1] + score[i + 1]
            bwd[i] = np.logaddexp(*(ahead[:, b, None] + model.step[:, b] for b in (0, 1)))
        z = np.logaddexp(*(fwd[first + sizes - 1].T))
        zs = np.repeat(z, sizes)
        p = np.exp(fwd + bwd - zs[:, None])
        pair = np.exp(fwd[at - 1][:, :, None] + model.step[None] + (score[at] + bwd[at])[:, None, :] - zs[at][:, None, None]).sum(axis=0)
        g = np.concatenate([((p - gold).T @ x).ravel(), (pair - gold_step).ravel()]) / len(y)
        g += l2 * np.concatenate([model.state.ravel(), model.step.ravel()])
        m = [0.9 * m[0] + 0.1 * g, 0.99 * m[1] + 0.01 * g * g]
        move = 0.15 * (m[0] / (1 - 0.9**k)) / (np.sqrt(m[1] / (1 - 0.99**k)) + 1e-9)
        model = Crf(model.state - move[:-4].reshape(2, -1), model.step - move[-4:].reshape(2, 2))
    return model


def fit(docs: DataFrame, labels: DataFrame, most: int = 4000, repeated: int = 20, most_lines: int = SAMPLE_LINES) -> Crf:
    """Fit on at most ``most`` labelled documents of either quality, chosen by a hash of doc_id, and of about ``most_lines`` lines.

    Lines have no labels of their own. In a document of low quality all lines count as boilerplate, in others all as
    content, but for lines that stand in at least ``repeated`` documents of the sample. A document of more than MOST_LINES
    lines counts as several sequences, which together have all its lines.
    """
    given = labels.where(labels["quality"].isNotNull() & labels["doc_id"].isNotNull()).select("doc_id", F.col("quality").cast("int").alias("quality"))
    counts = {r["quality"]: r["count"] for r in given.groupBy("quality").count().collect()}
    parts = [bounded_sample(given.where(F.col("quality") == q), F.col("doc_id"), most, counts.get(q, 0)) for q in (0, 1)]
    sample = F.broadcast(parts[0].union(parts[1]))  # at most 2 * most rows
    rows = stored(docs.select("doc_id", "text").join(sample, "doc_id").select("doc_id", F.split(F.coalesce("text", F.lit("")), "\n").alias("lines"), "quality"), "lines")
    lines = rows.agg(F.sum(F.size("lines"))).first()[0] or 0
    if lines > most_lines:
        cut = int((1 << 31) * most_lines / lines)
        rows = rows.where(F.pmod(F.xxhash64("doc_id", F.lit(19)), F.lit(1 << 31)) < cut)
    often = rows.select("doc_id", F.explode(F.array_distinct("lines")).alias("line")).where("trim(line) <> ''").groupBy("line").count().where(F.col("count") >= repeated)
    common = {r["line"] for r in often.collect()}  # at most the sample's lines / repeated

    def featured(b: pa.RecordBatch) -> pa.RecordBatch:
        x, y = [], []
        for lines, q in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
            features = line_features(lines)
            for lo in range(0, len(lines), MOST_LINES):
                x.append(features[lo : lo + MOST_LINES].ravel())
                y.append([int(q == 0 or s in common) for s in lines[lo : lo + MOST_LINES]])
        return pa.RecordBatch.from_arrays([pa.array(x, pa.list_(pa.float32())), pa.array(y, pa.list_(pa.int8()))], names=["x", "y"])

    got = map_arrow(rows.select("lines", "quality"), featured, "x array<float>, y array<byte>").toPandas()
    seqs = [(np.asarray(x, np.float32).reshape(-1, N_FEATURES), np.asarray(y, np.int64)) for x, y in zip(got["x"], got["y"], strict=True)]
    seqs.sort(key=lambda s: (len(s[0]), s[0].tobytes(), s[1].tobytes()))
    return fit_crf(seqs)


def content_share(lines: list[list[str]], model: Crf) -> np.ndarray:
    """Share of characters in content lines; 0 for a text without any."""
    out = np.zeros(len(lines))
    for i, (own, labels) in enumerate(zip(lines, model.viterbi([line_features(x) for x in lines]), strict=True)):
        size = np.array([len(x.strip()) for x in own])
        out[i] = size[labels == CONTENT].sum() / max(1, size.sum())
    return out


def rules(docs: DataFrame, model: Crf, least: float = 0.5) -> DataFrame:
    """doc_id, the base counts, base_failed, content_share and kept of each row; a null text counts as empty.

    base_failed: under 50 words, or over half the words in repeated 3-word windows. Whole texts are read; repeated rows
    get a row each; other columns of ``docs`` aren't read.
    """
    held = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo in range(0, b.num_rows, 1000):
                part = b.slice(lo, 1000)
                texts = texts_of(part.column(1))
                counts = np.array([base_counts(t) for t in texts], np.int64).reshape(-1, 5)
                share = content_share([t.split("\n") for t in texts], held.value)
                failed = (counts[:, 0] < 50) | (100 * counts[:, 4] > 50 * counts[:, 0])
                yield pa.RecordBatch.from_arrays([part.column(0), *map(pa.array, counts.T.copy()), pa.array(failed), pa.array(~failed & (share >= least)), pa.array(share)], names=NAMES)

    return docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"].alias("text")).mapInArrow(run, "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, content_share double")


NAMES = ["doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "content_share"]
