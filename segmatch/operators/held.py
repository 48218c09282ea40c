"""Searches over a dictionary that a worker holds whole, one text at a time.

A dictionary of bounded size goes to the workers once; texts stay where they are, but for one grouping of their own tokens, so
the cost grows with the texts and no posting is ever shuffled. Larger dictionaries are dealt into shards of records, each
searched alone, and beyond that the plans of ``batch`` that join are used.

Costs are counted as the methods cause them: lists fetched, postings merged, merged rows looked through, and records asked for.
"""

from __future__ import annotations

import math
import time
from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from segmatch.plans.index import DictIndex

#: Postings that a worker may hold: about 40 bytes each. Up to MOST_SHARDS times as many go in shards.
HELD_POSTINGS = 4_000_000
MOST_SHARDS = 8
#: Starts of spans in one piece of a long text.
PIECE = 512
#: Rows of each sorted list that a search reads before it asks whether it may stop; then twice as many.
FIRST_ROWS = 64


@dataclass
class Packed:
    """Lists by falling weight (9 digits), then record; records by number in the order of their rids; and both by tokens' numbers."""

    tokens: dict[str, int]
    idf: np.ndarray
    max_v: np.ndarray
    at: np.ndarray  # bounds of token i's list in rec and v
    rec: np.ndarray
    v: np.ndarray
    ids: np.ndarray  # rid of each record
    row: np.ndarray  # bounds of record i's vector in row_tok and row_v
    row_tok: np.ndarray
    row_v: np.ndarray
    n: int
    norm: str
    idf_kind: str
    records: int = 0  # of the whole dictionary, where these are those of some tokens only


def pack(ix: DictIndex, shard: int = 0, shards: int = 1) -> Packed:
    """Bring one shard of the records to the driver: at most HELD_POSTINGS postings of it, as ``shards_of`` sees to."""
    stats = ix.stats.select("tok", "idf", "max_v").toArrow()
    stats = stats.take(pc.sort_indices(stats["tok"]))
    rows = ix.postings if shards == 1 else ix.postings.where(F.pmod(F.xxhash64("rid"), F.lit(shards)) == shard)
    posted = rows.select("tok", "rid", "v").toArrow()
    names = stats["tok"].combine_chunks()
    code = pc.index_in(posted["tok"], value_set=names).to_numpy().astype(np.int64)
    return packed(names.to_pylist(), stats["idf"].to_numpy(), stats["max_v"].to_numpy(), posted["rid"].to_numpy(), code, posted["v"].to_numpy(), ix.n, ix.norm, ix.idf_kind)


def packed(names: list[str], idf: np.ndarray, max_v: np.ndarray, rid: np.ndarray, code: np.ndarray, v: np.ndarray, n: int, norm: str, idf_kind: str) -> Packed:
    """Postings (rid, code, v) of the tokens ``names``, sorted both ways."""
    ids, rec = np.unique(rid, return_inverse=True)
    by_weight, by_record = np.lexsort((rec, -np.round(v, 9), code)), np.lexsort((code, rec))
    return Packed(
        {t: i for i, t in enumerate(names)}, idf, max_v,
        np.searchsorted(code[by_weight], np.arange(len(names) + 1)), rec[by_weight].astype(np.int32), v[by_weight],
        ids, np.searchsorted(rec[by_record], np.arange(len(ids) + 1)), code[by_record].astype(np.int32), v[by_record],
        n, norm, idf_kind,
    )


def shards_of(ix: DictIndex) -> int:
    """How many shards the dictionary is held in; 0 if it's too large to be held."""
    shards = max(1, -(-ix.size() // HELD_POSTINGS * 5 // 4)) if ix.size() > HELD_POSTINGS else 1
    return shards if shards <= MOST_SHARDS else 0


def held(ix: DictIndex) -> list:
    """The dictionary's shards as broadcasts, made once for an index."""
    if ix.shards is None:
        n = shards_of(ix)
        sc = ix.postings.sparkSession.sparkContext
        ix.shards = [sc.broadcast(pack(ix, i, n)) for i in range(n)]
    return ix.shards


@dataclass
class Work:
    """What searches have cost. ``points`` are records asked for; ``asked`` those that a text hadn't asked for yet."""

    searches: int = 0
    merged: int = 0
    scanned: int = 0
    points: int = 0
    fetches: int = 0
    lists: set[int] = field(default_factory=set)
    records: set[int] = field(default_factory=set)


@dataclass
class Span:
    """Positions from 0, both ends included; raw weights by token number (negative: unknown), and what divides them."""

    t: int
    u: int
    raw: dict[int, float]
    size: float
    strong: list[int] = field(default_factory=list)
    slack: float = 0.0


class Merge:
    """Sums by record, with the records touched."""

    def __init__(self, records: int):
        self.sums, self.seen, self.list, self.n = np.zeros(records), np.zeros(records, bool), np.empty(records, np.int32), 0

    def add(self, rec: np.ndarray, values: np.ndarray) -> None:
        """A list, which has each record once."""
        self.sums[rec] += values
        new = rec[~self.seen[rec]]
        self.seen[new] = True
        self.list[self.n : self.n + len(new)] = new
        self.n += len(new)

    @property
    def records(self) -> np.ndarray:
        return self.list[: self.n]

    def clear(self) -> None:
        self.sums[self.records] = 0
        self.seen[self.records] = False
        self.n = 0


NONE = (np.zeros(0, np.int32), np.zeros(0))


class Searcher:
    """Searches of one worker in one shard of a dictionary."""

    def __init__(self, p: Packed, oov: str = "rare", strict: bool = False, order: str = "weight", cache: bool = True, tighter: bool = True):
        self.p, self.strict, self.order, self.cache, self.tighter = p, strict, order, cache, tighter
        self.merge = Merge(len(p.ids))
        self.weight = np.zeros(len(p.idf))
        unknown = float(max(p.n, 1)) if oov == "rare" else 1.0
        self.unknown = math.log(unknown) if p.idf_kind == "plain" or oov != "rare" else math.log1p(unknown)
        self.work = Work()

    # A text's spans.

    def numbers(self, toks: list[str]) -> list[int]:
        """Token numbers; unknown tokens have negative ones."""
        new: dict[str, int] = {}
        return [self.p.tokens.get(t) if t in self.p.tokens else new.setdefault(t, -1 - len(new)) for t in toks]

    def weights(self, codes: list[int], words: list[bool] | None) -> list[float]:
        """Weight of one occurrence's token, without its number of copies; delimiters weigh nothing."""
        idf = [float(self.p.idf[c]) if c >= 0 else self.unknown for c in codes]
        return idf if words is None else [x if w else 0.0 for x, w in zip(idf, words, strict=True)]

    def spans(self, codes: list[int], idf: list[float], longest: int, own: int | None = None) -> Iterator[Span]:
        """Spans of at most ``longest`` tokens from the first ``own`` starts, but for zero vectors."""
        for t in range(len(codes) if own is None else own):
            tf: dict[int, int] = {}
            raw: dict[int, float] = {}
            squares = 0.0
            for u in range(t, min(len(codes), t + longest)):
                c = codes[u]
                n = tf[c] = tf.get(c, 0) + 1
                now = math.log1p(n) * idf[u]
                squares += now * now - raw.get(c, 0.0) ** 2
                raw[c] = now
                if squares > 0:
                    yield Span(t, u, dict(raw), math.sqrt(squares) if self.p.norm == "l2" else squares)

    def split(self, s: Span, eps: float) -> None:
        """Mark the strong tokens: from the light end, tokens are weak while their greatest contributions stay under ``eps``."""
        top, cum = self.p.max_v, 0.0
        light = (lambda c: (float(self.p.idf[c]) if c >= 0 else self.unknown, -c)) if self.order == "idf" else (lambda c: (s.raw[c], -c))
        s.strong, s.slack = [], 0.0
        for c in sorted(s.raw, key=light):
            part = s.raw[c] / s.size * float(top[c]) if c >= 0 else 0.0
            cum += part
            if round(cum, 9) >= eps:
                if c >= 0 and s.raw[c]:
                    s.strong.append(c)
            else:
                s.slack += part

    # Parts of searches.

    def list_of(self, c: int, lo: int = 0, hi: int | None = None) -> tuple[np.ndarray, np.ndarray]:
        a, b = int(self.p.at[c]), int(self.p.at[c + 1])
        a, b = a + lo, b if hi is None else min(b, a + hi)
        self.work.merged += max(0, b - a)
        rec, v = self.p.rec[a:b], self.p.v[a:b]
        return (rec, v) if self.cache else (rec.copy(), v.copy())

    def fetch(self, codes: list[int]) -> None:
        self.work.fetches += len(codes)
        self.work.lists.update(codes)

    def length(self, c: int) -> int:
        return int(self.p.at[c + 1] - self.p.at[c])

    def exact(self, recs: np.ndarray, s: Span) -> np.ndarray:
        """Similarities of records by their own vectors: point queries."""
        if not len(recs):
            return np.zeros(0)
        p = self.p
        codes = [c for c in s.raw if c >= 0]
        self.weight[codes] = [s.raw[c] / s.size for c in codes]
        sizes = p.row[recs + 1] - p.row[recs]
        first = np.cumsum(sizes) - sizes
        at = np.repeat(p.row[recs] - first, sizes) + np.arange(int(sizes.sum()))
        out = np.add.reduceat(self.weight[p.row_tok[at]] * p.row_v[at], first)
        self.weight[codes] = 0
        self.work.points += len(recs)
        self.work.records.update(recs.tolist())
        return out

    def top(self, recs: np.ndarray, scores: np.ndarray, k: int, eps: float) -> tuple[np.ndarray, np.ndarray]:
        """The ``k`` best by score at 9 digits, then record, of those that reach the threshold."""
        s9 = np.round(scores, 9)
        good = s9 > eps if self.strict or eps <= 0 else s9 >= eps
        recs, scores, s9 = recs[good], scores[good], s9[good]
        if len(recs) > 4 * k:
            good = s9 >= np.partition(s9, len(s9) - k)[len(s9) - k]
            recs, scores, s9 = recs[good], scores[good], s9[good]
        best = np.lexsort((recs, -s9))[:k]
        return recs[best], scores[best]

    def head(self, c: int, w: float, k: int, eps: float) -> tuple[np.ndarray, np.ndarray]:
        """Answers of one list: its first rows, and those that may tie with the last of them."""
        a, b = int(self.p.at[c]), int(self.p.at[c + 1])
        to = min(b, a + k)
        if to < b:
            to = a + int(np.searchsorted(-self.p.v[a:b], -(self.p.v[to - 1] - 4e-9 / w), "right"))
        self.work.merged += to - a
        return self.top(self.p.rec[a:to], self.p.v[a:to] * w, k, eps)

    def simple(self, s: Span, k: int, eps: float) -> tuple[np.ndarray, np.ndarray]:
        """One independent search. Strong lists are read side by side in falling order of weight, in blocks of rows.

        What isn't read yet bounds the records not seen; once that falls below the threshold and the k-th score, reading stops,
        and records that may still do are asked for.
        """
        self.work.searches += 1
        if not s.strong:
            return NONE
        self.fetch(s.strong)
        if s.slack == 0 and len(s.strong) == 1 and sum(c >= 0 and x > 0 for c, x in s.raw.items()) == 1:
            return self.head(s.strong[0], s.raw[s.strong[0]] / s.size, k, eps)
        m = self.merge
        w = {c: s.raw[c] / s.size for c in s.strong}
        row, step, ahead, kth = 0, FIRST_ROWS, 0.0, 0.0
        left = list(s.strong)
        next_v: dict[int, float] = {}
        while left:
            for c in left:
                rec, v = self.list_of(c, row, row + step)
                m.add(rec, v * w[c])
            row, step = row + step, 2 * step
            left = [c for c in left if self.length(c) > row]
            next_v = {c: float(self.p.v[self.p.at[c] + row]) * w[c] for c in left}
            ahead = sum(next_v.values())
            if m.n >= k:
                x = m.sums[m.records]
                kth = float(np.partition(x, len(x) - k)[len(x) - k])
            if ahead + s.slack < max(eps, kth) - 1e-9:
                break
        recs = m.records.copy()
        sums = m.sums[recs]
        m.clear()
        self.work.scanned += len(recs)
        if left or s.slack > 0:
            rest = ahead
            if left and self.tighter:
                # What a record may still get is what the lists have ahead in which it hasn't been seen: at least the least of them less.
                rest = ahead - (min(next_v.values()) if len(left) == len(s.strong) else 0.0)
            recs = recs[sums + rest + s.slack >= max(eps, kth) - 1e-9]
            sums = self.exact(recs, s)
        return self.top(recs, sums, k, eps)

    def every_list(self, s: Span, k: int, eps: float) -> tuple[np.ndarray, np.ndarray]:
        """One search that reads the lists of all tokens whole and asks no bound."""
        m, lists = self.merge, [(c, x / s.size) for c, x in s.raw.items() if c >= 0 and x]
        if eps > 0 and 4 * sum(self.length(c) for c, _ in lists) > len(m.sums):  # long lists: all records are looked through at once
            for c, w in lists:
                rec, v = self.list_of(c)
                m.sums[rec] += v * w
            recs = np.flatnonzero(m.sums >= eps - 1e-8)
            sums = m.sums[recs]
            self.work.scanned += len(m.sums)
            m.sums.fill(0)
            return self.top(recs, sums, k, eps)
        for c, w in lists:
            rec, v = self.list_of(c)
            m.add(rec, v * w)
        recs = m.records.copy()
        sums = m.sums[recs]
        m.clear()
        self.work.scanned += len(recs)
        return self.top(recs, sums, k, eps)

    # All spans of a text: (span, records, scores).

    def iterative(self, codes, idf, longest, own, k, eps):
        for s in self.spans(codes, idf, longest, own):
            self.split(s, eps)
            yield s, *self.simple(s, k, eps)

    def grow(self, codes: list[int], idf: list[float], t: int, to: int, among: set[int] | None) -> Iterator[int]:
        """Add the lists of positions t..to-1 (of tokens in ``among``) to the merge one by one, and give each position."""
        copies: dict[int, int] = {}
        self.merge.clear()
        for u in range(t, to):
            c = codes[u]
            if c >= 0 and idf[u] and (among is None or c in among):
                n = copies[c] = copies.get(c, 0) + 1
                rec, v = self.list_of(c)
                self.merge.add(rec, v * ((math.log1p(n) - math.log1p(n - 1)) * idf[u]))
            yield u
        self.merge.clear()

    def progressive(self, codes, idf, longest, own, k, eps):
        by: dict[int, list[Span]] = {}
        for s in self.spans(codes, idf, longest, own):
            by.setdefault(s.t, []).append(s)
        self.fetch(sorted({c for c in codes if c >= 0}))
        for t, spans in by.items():
            end = {s.u: s for s in spans}
            for u in self.grow(codes, idf, t, spans[-1].u + 1, None):
                if s := end.get(u):
                    recs = self.merge.records
                    sums = self.merge.sums[recs]
                    self.work.scanned += len(recs)
                    good = sums >= (max(eps, 0.0) - 1e-8) * s.size
                    yield s, *self.top(recs[good], sums[good] / s.size, k, eps)

    def best_short(self, spans: list[Span], codes: list[int], longest: int) -> int:
        """The span length up to which independent searches cost less than merges that are shared, by rows read."""
        by_length: dict[int, list[Span]] = {}
        for s in spans:
            by_length.setdefault(s.u - s.t + 1, []).append(s)
        strong: set[int] = set()
        unions = {longest: frozenset()}
        for n in range(longest, 0, -1):
            strong = strong.union(*(s.strong for s in by_length.get(n, ())))
            unions[n - 1] = frozenset(strong)
        alone, costs = 0.0, {}
        for short in range(longest + 1):
            for s in by_length.get(short, ()):
                size = [self.length(c) for c in s.strong]
                alone += OVERHEAD + (sum(size) if len(size) > 1 or s.slack else 0)
            if short in (0, 1, 2, 3, 4, 6, 9, 13, longest):
                shared, at = 0.0, [i for i, c in enumerate(codes) if c in unions[short]]
                for i, a in enumerate(at):
                    merged = 0
                    gap = a - (at[i - 1] if i else -1)
                    for j, b in enumerate(at[i:], i):
                        if b - a >= longest:
                            break
                        merged += self.length(codes[b])
                        ends = min(at[j + 1] if j + 1 < len(at) else len(codes), a + longest) - b
                        shared += self.length(codes[b]) + min(merged, self.p.records or len(self.p.ids)) * LOOK * max(0, ends) * gap
                costs[short] = alone + shared
        return min(costs, key=lambda n: (costs[n], n))

    def segmented(self, codes, idf, longest, own, k, eps, short: int | None = 0):
        """Merges of globally strong lists, shared by all spans longer than ``short``; shorter ones are searched alone.

        A token is globally strong if it's strong in some span that shares merges. Spans whose strong tokens stand at the same
        places have one merge. ``short`` 0 is the plain method; None chooses by the rows that would be read, which itself takes time.
        """
        spans = list(self.spans(codes, idf, longest, own))
        for s in spans:
            self.split(s, eps)
        short = self.best_short(spans, codes, longest) if short is None else short
        glob: set[int] = set()
        shared: dict[tuple[int, int], Span] = {}
        for s in spans:
            if s.u - s.t < short:
                yield s, *self.simple(s, k, eps)
            else:
                shared[s.t, s.u] = s
                glob.update(s.strong)
        if not glob:
            return
        self.fetch(sorted(glob))
        top = self.p.max_v
        before = -1
        for a in [i for i, c in enumerate(codes) if c in glob]:
            starts = range(before + 1, min(a, own - 1 if own is not None else a) + 1)
            before = a
            if not len(starts):
                continue
            sums = recs = None
            m = self.merge
            most = 0.0
            for u in self.grow(codes, idf, a, min(len(codes), a + longest), glob):
                if codes[u] in glob:
                    recs = m.records
                    sums = m.sums[recs]
                    most = float(sums.max()) if len(sums) else 0.0
                for t in starts:
                    s = shared.get((t, u))
                    if s is None:
                        continue
                    self.work.searches += 1
                    slack = sum(x / s.size * float(top[c]) for c, x in s.raw.items() if c >= 0 and c not in glob)
                    if most / s.size + slack < eps - 1e-9:
                        continue
                    self.work.scanned += len(recs)
                    good = sums >= (eps - slack - 1e-9) * s.size
                    some, part = recs[good], sums[good] / s.size
                    if slack > 0:
                        if len(part) > k:
                            kth = float(np.partition(part, len(part) - k)[len(part) - k])
                            good = part + slack >= kth - 1e-9
                            some = some[good]
                        part = self.exact(some, s)
                    yield s, *self.top(some, part, k, eps)

    def all_spans(self, method: str, codes, idf, longest: int, own: int | None, k: int, eps: float, short: int | None = 0):
        if method == "exact":
            return ((s, *self.every_list(s, k, eps)) for s in self.spans(codes, idf, longest, own))
        if method == "progressive" or eps <= 0 and method == "segmented":
            return self.progressive(codes, idf, longest, own, k, eps)
        if method == "segmented":
            return self.segmented(codes, idf, longest, own, k, eps, short)
        return self.iterative(codes, idf, longest, own, k, eps)


#: Rows that looking through a merged row, and starting a search, cost.
LOOK, OVERHEAD = 0.3, 2000.0


def pieces(tokens: DataFrame, longest: int) -> DataFrame:
    """(text_id, chunk, own, toks, words) of tokens (text_id, pos, tok), positions from 1 without gaps.

    A long text is cut into pieces of ``own`` starts, each followed by the tokens that spans from these starts reach.
    """
    size = max(PIECE, longest)
    at = F.col("pos") - 1
    mine = F.floor(at / size).cast("int")
    where = F.when((at % size < longest - 1) & (mine > 0), F.array(mine - 1, mine)).otherwise(F.array(mine))
    word = F.col("is_word") if "is_word" in tokens.columns else F.lit(True)
    rows = tokens.select("text_id", F.col("pos").cast("int").alias("p"), "tok", word.alias("w"), F.explode(where).alias("chunk"))
    got = rows.groupBy("text_id", "chunk").agg(F.sort_array(F.collect_list(F.struct("p", "tok", "w"))).alias("x"))
    own = F.least(F.size("x"), F.lit(size))
    return got.select("text_id", (F.col("chunk") * size).cast("int").alias("before"), own.cast("int").alias("own"), F.col("x.tok").alias("toks"), F.col("x.w").alias("words"))


FOUND = "text_id {}, t int, u int, rank int, rid long, score double"


def found_rows(s: Searcher, b: pa.RecordBatch, method: str, k: int, eps: float, longest: int, short: int | None) -> Iterator[pa.RecordBatch]:
    """The best ``k`` of each span of a batch of ``pieces``, by rank."""
    ids, cols = b.column(0), [[] for _ in range(6)]
    for i, (before, own, toks, words) in enumerate(zip(*(b.column(c).to_pylist() for c in range(1, 5)), strict=True)):
        codes = s.numbers(toks)
        idf = s.weights(codes, words)
        for span, recs, scores in s.all_spans(method, codes, idf, longest, own, k, eps, short):
            n = len(recs)
            if n:
                for c, x in zip(cols, (np.full(n, i), np.full(n, before + span.t + 1), np.full(n, before + span.u + 1), np.arange(1, n + 1), s.p.ids[recs], scores), strict=True):
                    c.append(x)
    if cols[0]:
        at, t, u, rank, rid, score = (np.concatenate(c) for c in cols)
        yield pa.RecordBatch.from_arrays([ids.take(pa.array(at)), *(pa.array(c.astype(np.int32)) for c in (t, u, rank)), pa.array(rid), pa.array(score)], names=["text_id", "t", "u", "rank", "rid", "score"])


def search_texts(tokens: DataFrame, ix: DictIndex, method: str, k: int, eps: float, longest: int, oov: str = "rare", strict: bool = False, order: str = "weight", short: int | None = 0) -> DataFrame:
    """(text_id, t, u, rank, rid, score): the best ``k`` of each span in each shard, by rank there."""
    schema = FOUND.format(dict(tokens.dtypes)["text_id"])
    given = pieces(tokens, longest)
    out = None
    for part in held(ix):

        def run(batches: Iterator[pa.RecordBatch], part=part) -> Iterator[pa.RecordBatch]:
            s = Searcher(part.value, oov, strict, order)
            for b in batches:
                yield from found_rows(s, b, method, k, eps, longest, short)

        found = given.mapInArrow(run, schema)
        out = found if out is None else out.unionByName(found)
    return out


def search_queries(rows: DataFrame, ix: DictIndex, k: int, eps: float, oov: str = "rare", strict: bool = False, order: str = "weight", tighter: bool = True) -> DataFrame:
    """(qid, found, strong, postings, candidates, points) of single queries given as rows (qid, tok), a row for each occurrence.

    ``found`` has the best ``k`` (rid, score) in their order. ``postings`` were read of ``strong`` lists before the search stopped,
    ``candidates`` seen, ``points`` asked for. ``tighter``: a candidate isn't granted the row ahead of every list. One shard only.
    """
    (part,) = held(ix)
    kind = dict(rows.dtypes)["qid"]
    schema = f"qid {kind}, found array<struct<rid:long,score:double>>, strong long, postings long, candidates long, points long"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        s = Searcher(part.value, oov, strict, order, tighter=tighter)
        for b in batches:
            found, counts = [], []
            for toks in b.column(1).to_pylist():
                codes = s.numbers(sorted(toks))
                spans = list(s.spans(codes, s.weights(codes, None), len(codes), 1))
                s.work = Work()
                best = []
                if spans and eps < 1:
                    s.split(spans[-1], eps)
                    recs, scores = s.simple(spans[-1], k, eps)
                    best = [{"rid": int(r), "score": float(x)} for r, x in zip(s.p.ids[recs], scores, strict=True)]
                found.append(best)
                counts.append((len(spans[-1].strong) if spans else 0, s.work.merged, s.work.scanned, s.work.points))
            if found:
                kinds = pa.list_(pa.struct([("rid", pa.int64()), ("score", pa.float64())]))
                yield pa.RecordBatch.from_arrays([b.column(0), pa.array(found, kinds), *(pa.array(c, pa.int64()) for c in zip(*counts, strict=True))], names=["qid", "found", "strong", "postings", "candidates", "points"])

    return rows.groupBy("qid").agg(F.collect_list("tok").alias("toks")).mapInArrow(run, schema)


ALIAS = {"naive": "iterative", "by_rule": "segmented"}
MEASURED = "method string, text_id {}, ms double, searches long, fetches long, lists long, merged long, scanned long, points long, records long"


#: Postings of the tokens of texts that one worker measures or decodes, where it can't hold the dictionary; about 120 bytes each at the peak.
MEASURED_POSTINGS = 3_000_000


def costs_of(p: Packed, given: Iterable[pa.RecordBatch], methods: list[str], k: int, eps: float, longest: int, repeats: int) -> Iterator[pa.RecordBatch]:
    """Rows of ``measure`` of batches of ``pieces``."""

    def once(s: Searcher, method: str, codes, idf) -> tuple[float, Work]:
        s.work = Work()
        began = time.perf_counter()
        if method != "lower_bound":
            for _ in s.all_spans(ALIAS.get(method, method), codes, idf, longest, None, k, eps, None if method == "by_rule" else 0):
                pass
            return (time.perf_counter() - began) * 1e3, s.work
        each = []
        for span in s.spans(codes, idf, longest):
            s.work = Work()
            began = time.perf_counter()
            s.split(span, eps)
            s.simple(span, k, eps)
            each.append((span.t, span.u, (time.perf_counter() - began) * 1e3, s.work))
        total, ms, taken = Work(), 0.0, np.zeros(len(codes), bool)
        for t, u, cost, w in sorted(each, key=lambda x: (-x[2], x[0], x[1])):
            if not taken[t : u + 1].any():
                taken[t : u + 1] = True
                ms += cost
                for name in ("searches", "merged", "scanned", "points", "fetches"):
                    setattr(total, name, getattr(total, name) + getattr(w, name))
                total.lists |= w.lists
                total.records |= w.records
        return ms, total

    shared, anew = Searcher(p), Searcher(p, cache=False)
    for b in given:
        rows = []
        for i, (toks, words) in enumerate(zip(b.column(3).to_pylist(), b.column(4).to_pylist(), strict=True)):
            codes = shared.numbers(toks)
            idf = shared.weights(codes, words)
            for method in methods:
                s = anew if method == "naive" else shared
                ms, w = min((once(s, method, codes, idf) for _ in range(repeats)), key=lambda x: x[0])
                rows.append((method, i, ms, w.searches, w.fetches, len(w.lists), w.merged, w.scanned, w.points, len(w.records)))
        if rows:
            method, at, *rest = zip(*rows, strict=True)
            yield pa.RecordBatch.from_arrays([pa.array(method), b.column(0).take(pa.array(at)), *map(pa.array, rest)], names=[x.split(" ")[0] for x in MEASURED.split(", ")])


def measure(tokens: DataFrame, ix: DictIndex, methods: list[str], k: int = 10, eps: float = 0.5, longest: int = 6, repeats: int = 1) -> DataFrame:
    """What each method costs on each text: (method, text_id, ms, searches, fetches, lists, merged, scanned, points, records).

    Methods are those of ``batch``, ``by_rule`` (segmented, short spans searched alone), ``naive`` (independent searches that fetch
    anew) and ``lower_bound`` (independent searches on disjoint spans only, the costliest first). ``ms`` is the least of ``repeats`` runs in one worker, the rest is counted.
    Texts must be short enough for one piece. Where no worker holds the dictionary, few texts are measured in groups, each in a
    worker that holds the whole lists of its tokens, which are all that a search reads.
    """
    schema = MEASURED.format(dict(tokens.dtypes)["text_id"])
    if shards_of(ix) != 1:
        return measured_apart(tokens, ix, methods, k, eps, longest, repeats, schema)
    (part,) = held(ix)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from costs_of(part.value, batches, methods, k, eps, longest, repeats)

    return pieces(tokens, longest).mapInArrow(run, schema)


def groups_of(texts: list[list[str]], df: dict[str, int], most: int, least: int) -> list[int]:
    """A group of each text: of at most ``most`` postings of its tokens, but for a text alone, and ``least`` groups or so."""
    out: list[int] = []
    have: set[str] = set()
    first = 0
    for i, toks in enumerate(texts):
        both = have.union(t for t in toks if t in df)
        if i > first and (sum(df[t] for t in both) > most or i - first >= -(-len(texts) // least)):
            both, first = {t for t in toks if t in df}, i
            out.append(out[-1] + 1)
        else:
            out.append(out[-1] if out else 0)
        have = both
    return out


def listed(b: pa.RecordBatch, names: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(rid, code, v) of the postings of ``names`` in a batch (rid, toks, vs) of records, or (rid, tok, v) of postings."""
    toks, v = b.column(1), b.column(2)
    rid = b.column(0).to_numpy()
    if pa.types.is_list(toks.type):
        rid, toks, v = np.repeat(rid, toks.value_lengths().to_numpy()), toks.flatten(), v.flatten()
    flat = toks.dictionary_encode()
    code = pc.fill_null(pc.index_in(flat.dictionary, value_set=names).take(flat.indices), -1).to_numpy()
    v = v.to_numpy(zero_copy_only=False)
    good = (code >= 0) & ~np.isnan(v)
    return rid[good], code[good], v[good]


def by_groups(texts: DataFrame, indexes: dict[str, DictIndex], run: Callable[[dict[str, Packed], list[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema: str) -> DataFrame:
    """What ``run`` gives of groups of few ``texts`` (text_id, .., toks, ..), each with the whole lists of its tokens in dictionaries of any size.

    The lists are all that a search reads, and asked records are weighed by the span's tokens only, so answers and counts are those of
    the whole dictionary. A worker holds one group's lists: at most MEASURED_POSTINGS postings, but for a text alone.
    """
    from segmatch.operators import scan  # which searches by this module

    spark = texts.sparkSession
    if not scan.few(texts.select(F.explode("toks"))):
        raise ValueError("many texts need dictionaries that one worker holds whole")
    table = texts.toArrow()
    table = table.sort_by([(c, "ascending") for c in ("text_id", "before") if c in table.column_names]).combine_chunks()
    toks = table["toks"].to_pylist()
    stats = {d: scan.stats_of(ix, spark, {t for x in toks for t in x}) for d, ix in indexes.items()}
    df: dict[str, int] = {}
    for got in stats.values():
        for t, n in zip(got["tok"].to_pylist(), got["df"].to_pylist(), strict=True):
            df[t] = df.get(t, 0) + n
    group = groups_of(toks, df, MEASURED_POSTINGS, spark.sparkContext.defaultParallelism)
    groups = group[-1] + 1 if group else 0
    given = spark.sparkContext.broadcast((table, np.array(group), {d: (x["tok"].to_pylist(), x["idf"].to_numpy(), x["max_v"].to_numpy(), ix.n, ix.norm, ix.idf_kind) for (d, x), ix in zip(stats.items(), indexes.values(), strict=True)}))
    out_schema = spark.createDataFrame([], schema).toArrow().schema
    posted = spark.createDataFrame([(g, "", b"", b"", b"") for g in range(groups)], LISTS)  # a group may have no known token
    for d, ix in indexes.items():
        names = stats[d]["tok"].combine_chunks().cast(pa.string())
        code = {t: i for i, t in enumerate(names.to_pylist())}
        wanted = np.zeros((groups, len(names)), bool)
        for g, x in zip(group, toks, strict=True):
            wanted[g, [code[t] for t in x if t in code]] = True
        asked = spark.sparkContext.broadcast((names, wanted))

        def lists(batches: Iterator[pa.RecordBatch], d=d, asked=asked) -> Iterator[pa.RecordBatch]:
            names_, wanted_ = asked.value
            for b in batches:
                rid, at, v = listed(b, names_)
                rows = [(g, d, *(x[own].tobytes() for x in (rid, at.astype(np.int32), v))) for g, of in enumerate(wanted_) if (own := of[at]).any()]
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), (pa.int32(), pa.string(), *[pa.binary()] * 3), strict=True)], names=["grp", "dict", "rid", "code", "v"])

        source = ix.postings.select("rid", "tok", "v") if ix.rows is None else ix.rows.select("rid", "toks", "vs")
        posted = posted.unionByName(source.mapInArrow(lists, LISTS))

    def grouped(key: tuple, rows: pa.Table) -> pa.Table:
        all_texts, group_of, known = given.value
        parts = {}
        for d, (names_, idf, max_v, *how) in known.items():
            own = rows.filter(pc.equal(rows["dict"], d))
            rid, at, v = (np.frombuffer(b"".join(own[c].to_pylist()), t) for c, t in (("rid", np.int64), ("code", np.int32), ("v", np.float64)))
            parts[d] = packed(names_, idf, max_v, rid, at, v, *how)
        found = run(parts, all_texts.filter(pa.array(group_of == key[0].as_py())).to_batches())
        return pa.Table.from_batches([b.cast(out_schema) for b in found], out_schema)

    return posted.repartition(2 * groups or 1, "grp").groupBy("grp").applyInArrow(grouped, schema)


#: Postings of a part of the records, for one group of texts: record, number of the token and weight, as bytes.
LISTS = "grp int, dict string, rid binary, code binary, v binary"


def measured_apart(tokens: DataFrame, ix: DictIndex, methods: list[str], k: int, eps: float, longest: int, repeats: int, schema: str) -> DataFrame:
    """``measure`` of few texts in a dictionary of any size: groups of texts get the lists of their tokens."""
    records = ix.rows.where(F.exists("vs", lambda v: v.isNotNull())).count() if ix.rows is not None else ix.postings.select("rid").distinct().count()

    def run(parts: dict[str, Packed], given: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts[""].records = records
        yield from costs_of(parts[""], given, methods, k, eps, longest, repeats)

    return by_groups(pieces(tokens, longest), {"": ix}, run, schema)
