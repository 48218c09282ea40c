"""Profiles and counts over spans and records, made where the records are.

As in ``scan``, few texts go to all parts of the records. A record lies in one part, so its numerators are complete there and
counts of parts add up; only a row for each span or text leaves a part. A bar that asks all records, the k-th score of a span, is
found in a pass of its own.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from segmatch.operators import held, scan
from segmatch.plans.index import DictIndex


@dataclass
class Text:
    """A text's pieces: number of its first position, starts of its own, token numbers, and weights of one occurrence."""

    id: pa.Scalar
    pieces: list[tuple[int, int, list[int], list[float]]]
    places: dict[int, int]  # of token numbers in falling order of names


def texts_of(s: held.Searcher, given: list[pa.RecordBatch]) -> Iterator[Text]:
    """Whole texts of ``held.pieces``; an unknown token has one negative number in all pieces of a text."""
    if not given:
        return
    table = pa.Table.from_batches(given).sort_by("text_id")
    rows = list(zip(table.column(0), *(table.column(c).to_pylist() for c in range(1, 5)), strict=True))
    lo = 0
    while lo < len(rows):
        hi = lo
        while hi < len(rows) and rows[hi][0] == rows[lo][0]:
            hi += 1
        new: dict[str, int] = {}
        names: dict[int, str] = {}
        pieces = []
        for _, before, own, toks, words in rows[lo:hi]:
            codes = [s.p.tokens.get(t) if t in s.p.tokens else new.setdefault(t, -1 - len(new)) for t in toks]
            names.update(zip(codes, toks, strict=True))
            pieces.append((before, own, codes, s.weights(codes, words)))
        yield Text(rows[lo][0], pieces, {c: i for i, c in enumerate(sorted(names, key=names.get, reverse=True))})
        lo = hi


def split(s: held.Searcher, span: held.Span, places: dict[int, int], eps: float) -> None:
    """As ``bounds.split_strong_weak``: all strong tokens, unknown and weightless ones too. Equal weights go by falling names."""
    cum, span.strong, span.slack = 0.0, [], 0.0
    for c in sorted(span.raw, key=lambda c: (round(span.raw[c], 12), places[c])):
        part = span.raw[c] / span.size * float(s.p.max_v[c]) if c >= 0 else 0.0
        cum += part
        if round(cum, 9) >= eps:
            span.strong.append(c)
        else:
            span.slack += part


def merged(s: held.Searcher, span: held.Span) -> tuple[np.ndarray, np.ndarray]:
    """Records of the span's strong lists, and their partial scores."""
    for c in span.strong:
        if c >= 0:
            rec, v = s.list_of(c)
            s.merge.add(rec, v * (span.raw[c] / span.size))
    recs = s.merge.records.copy()
    sums = s.merge.sums[recs]
    s.merge.clear()
    return recs, sums


def starts(s: held.Searcher, codes: list[int], idf: list[float], own: int, longest: int, among: set[int] | None) -> Iterator[tuple[int, int]]:
    """Every (t, u) from the first ``own`` starts, while the merge has the numerators of tokens in ``among``, weightless ones too."""
    for t in range(own):
        copies: dict[int, int] = {}
        for u in range(t, min(len(codes), t + longest)):
            c = codes[u]
            if c >= 0 and (among is None or c in among):
                n = copies[c] = copies.get(c, 0) + 1
                rec, v = s.list_of(c)
                s.merge.add(rec, v * ((math.log1p(n) - math.log1p(n - 1)) * idf[u]))
            yield t, u
        s.merge.clear()


def batch_of(rows: list[tuple], kind: pa.DataType, names: list[str], kinds: list[pa.DataType]) -> Iterator[pa.RecordBatch]:
    if rows:
        ids, *cols = zip(*rows, strict=True)
        yield pa.RecordBatch.from_arrays([pa.array([x.as_py() for x in ids], kind), *(pa.array(c, k) for c, k in zip(cols, kinds, strict=True))], names=names)


def running(tokens: DataFrame, ix: DictIndex, longest: int) -> DataFrame:
    """(text_id, t, u, records, num): of each span with a hit, the records with a token of it, and the greatest numerator."""
    kind = dict(tokens.dtypes)["text_id"]

    def run(p: held.Packed, given: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        s = held.Searcher(p)
        for text in texts_of(s, given):
            rows = []
            for before, own, codes, idf in text.pieces:
                at, best = 0, 0.0
                for t, u in starts(s, codes, idf, own, longest, None):
                    n = s.merge.n
                    if not n:
                        continue
                    if t == u or codes[u] >= 0 or at != t:
                        at, best = t, float(s.merge.sums[s.merge.records].max())
                    rows.append((text.id, before + t + 1, before + u + 1, n, best))
            yield from batch_of(rows, given[0].schema.field(0).type, ["text_id", "t", "u", "records", "num"], [pa.int32(), pa.int32(), pa.int64(), pa.float64()])

    found = scan.over_records(held.pieces(tokens, longest), "toks", ix, f"text_id {kind}, t int, u int, records long, num double", run)
    return found.groupBy("text_id", "t", "u").agg(F.sum("records").alias("records"), F.max("num").alias("num"))


def partials(tokens: DataFrame, ix: DictIndex, longest: int, eps: float, k: int) -> DataFrame:
    """(text_id, t, u, n, bar): of each span, the records with a strong hit, and the k-th partial score where it passes ``eps``, else ``eps``."""
    kind = dict(tokens.dtypes)["text_id"]

    def run(p: held.Packed, given: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        s = held.Searcher(p)
        for text in texts_of(s, given):
            rows = []
            for before, own, codes, idf in text.pieces:
                for span in s.spans(codes, idf, longest, own):
                    split(s, span, text.places, eps)
                    recs, sums = merged(s, span)
                    if len(recs):
                        high = sums[sums >= eps]
                        high = np.partition(high, len(high) - k)[len(high) - k :] if len(high) > k else high
                        rows.append((text.id, before + span.t + 1, before + span.u + 1, len(recs), high.tolist()))
            yield from batch_of(rows, given[0].schema.field(0).type, ["text_id", "t", "u", "n", "high"], [pa.int32(), pa.int32(), pa.int64(), pa.list_(pa.float64())])

    found = scan.over_records(held.pieces(tokens, longest), "toks", ix, f"text_id {kind}, t int, u int, n long, high array<double>", run)
    got = found.groupBy("text_id", "t", "u").agg(F.sum("n").alias("n"), F.sort_array(F.flatten(F.collect_list("high")), asc=False).alias("high"))
    return got.select("text_id", "t", "u", "n", F.when(F.size("high") >= k, F.greatest(F.lit(eps), F.col("high")[k - 1])).otherwise(F.lit(eps)).alias("bar"))


def asked(tokens: DataFrame, ix: DictIndex, longest: int, eps: float, bars: DataFrame, mixed: bool) -> DataFrame:
    """(text_id, kept, points, records, mixed) of each text and part of the records, by ``bars(text_id, t, u, n, bar)``.

    ``kept`` are records of a span that its bound keeps, ``points`` those of spans with weak tokens, ``records`` the different
    ones of these. ``mixed``: different records that Segmented asks for, as it shares merges of globally strong lists.
    """
    kind = dict(tokens.dtypes)["text_id"]
    got = bars.select("text_id", "t", "u", "bar").toArrow()
    known = tokens.sparkSession.sparkContext.broadcast(dict(zip(zip(*(got[c].to_pylist() for c in ("text_id", "t", "u")), strict=True), got["bar"].to_pylist(), strict=True)))

    def run(p: held.Packed, given: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        s, bar_of = held.Searcher(p), known.value
        seen, shared = np.zeros(len(p.ids), bool), np.zeros(len(p.ids), bool)
        rows = []
        for text in texts_of(s, given):
            kept = points = 0
            seen[:] = False
            shared[:] = False
            glob: set[int] = set()
            spans: list[dict[tuple[int, int], held.Span]] = []
            for before, own, codes, idf in text.pieces:
                spans.append({})
                for span in s.spans(codes, idf, longest, own):
                    split(s, span, text.places, eps)
                    glob.update(span.strong)
                    spans[-1][span.t, span.u] = span
                    bar = bar_of.get((text.id.as_py(), before + span.t + 1, before + span.u + 1))
                    if bar is None:
                        continue
                    recs, sums = merged(s, span)
                    recs = recs[sums + span.slack >= bar - 1e-9]
                    kept += len(recs)
                    if span.slack > 0:
                        points += len(recs)
                        seen[recs] = True
            for (_, own, codes, idf), by in zip(text.pieces, spans, strict=True):
                most, sums, recs = 0.0, None, None
                for t, u in starts(s, codes, idf, own, longest, glob) if mixed else ():
                    if t == u or codes[u] in glob:
                        recs = s.merge.records
                        sums = s.merge.sums[recs]
                        most = float(sums.max()) if len(sums) else 0.0
                    span = by.get((t, u))
                    weak = [c for c in span.raw if c not in glob] if span is not None and len(recs) else []
                    if weak:
                        slack = sum(span.raw[c] / span.size * float(p.max_v[c]) for c in weak if c >= 0)
                        if most / span.size + slack >= eps - 1e-9:
                            shared[recs[sums / span.size + slack >= eps - 1e-9]] = True
            rows.append((text.id, kept, points, int(seen.sum()), int(shared.sum())))
        yield from batch_of(rows, given[0].schema.field(0).type, ["text_id", "kept", "points", "records", "mixed"], [pa.int64()] * 4)

    return scan.over_records(held.pieces(tokens, longest), "toks", ix, f"text_id {kind}, kept long, points long, records long, mixed long", run)
