"""Best-fit decreasing packing of token sequences.

Pieces of one length are alike, so the packing is planned on the histogram of lengths: at most ``capacity`` counts reach
the driver, however many documents there are. A segment tree over remaining capacities holds the number of open bins of
each; the tightest one that fits is found in logarithmic time. Bins that were filled alike stay one group of the plan.
Executors then give each piece its rank among those of its length and look the rank up in the plan.
"""

from __future__ import annotations

import zlib
from struct import pack as pack_ids

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from segmatch.llm.common import PieceCache, map_arrow, stored, texts_of
from segmatch.llm.vocab import encoder_of, special_ids

#: Rows of one length that are ranked in one task, on average.
RANKED = 50_000
#: Words whose ids a worker remembers.
KNOWN = 700_000


class OpenBins:
    """Segment tree over remaining capacities 0..capacity: each node has the number of open bins below it."""

    def __init__(self, capacity: int):
        self.width = 1 << capacity.bit_length()
        self.tree = [0] * (2 * self.width)

    def add(self, room: int, n: int) -> None:
        at = room + self.width
        while at:
            self.tree[at] += n
            at >>= 1

    def tightest(self, need: int) -> int:
        """The least remaining capacity of at least ``need`` with an open bin, or -1."""
        tree, at = self.tree, need + self.width
        if tree[at]:
            return need
        while at > 1:
            if not at & 1 and tree[at + 1]:
                at += 1
                while at < self.width:
                    at = 2 * at if tree[2 * at] else 2 * at + 1
                return at - self.width
            at >>= 1
        return -1


def plan(counts: dict[int, int], capacity: int) -> list[tuple[int, int, int, int, int]]:
    """Best-fit decreasing over a histogram: rows (length, first rank, last rank + 1, first bin, offset).

    Ranks of a length are dealt to bins, which are numbered in order of opening. A bin that takes one piece stays the
    tightest while it has room for another of that length, so it's filled up before the next; bins filled alike are one run.
    """
    tree = OpenBins(capacity)
    runs: dict[int, list[tuple[int, int]]] = {}  # room -> (first bin, number of bins)
    rows: list[tuple[int, int, int, int, int]] = []
    bins = 0

    def leave(room: int, first: int, n: int) -> None:
        if room and n:
            runs.setdefault(room, []).append((first, n))
            tree.add(room, n)

    for length in sorted(counts, reverse=True):
        rank, left = 0, counts[length]
        while left:
            room = tree.tightest(length)
            if room < 0:
                room, first, n = capacity, bins, -(-left // (capacity // length))
                bins += n
            else:
                first, n = runs[room].pop()
                tree.add(room, -n)
            each = room // length
            full = min(n, left // each)
            some = left - full * each if full < n else 0
            for k in range(each):
                if full:
                    rows.append((length, rank, rank + full, first, capacity - room + k * length))
                    rank += full
            for k in range(some):
                rows.append((length, rank, rank + 1, first + full, capacity - room + k * length))
                rank += 1
            left -= full * each + some
            leave(room - each * length, first, full)
            if some:
                leave(room - some * length, first + full, 1)
            leave(room if room < capacity else 0, first + full + bool(some), n - full - bool(some))
    return rows


class _Ids:
    """Token ids of whole texts by a tokenizers file; one for each Python worker."""

    def __init__(self, path: str, special: bool):
        self.encode = encoder_of(path)
        self.cache = PieceCache(self._pieces, glue=True, special=special_ids(path) if special else None)

    def _pieces(self, texts: list[str]) -> list[bytes]:
        return [pack_ids(f"<{len(ids)}I", *ids) for ids in map(self.encode, texts)]


_IDS: dict[tuple[str, bool], _Ids] = {}


def _packed(path: str, special: bool, known: int, texts: list[str]) -> list[bytes]:
    if (path, special) not in _IDS:
        _IDS[path, special] = _Ids(path, special)
    _IDS[path, special].cache.most = known
    return _IDS[path, special].cache.packed(texts)


def _forget() -> None:
    for ids in _IDS.values():
        ids.cache.known.clear()


def pieces(docs: DataFrame, path: str, capacity: int = 2048, end_id: int = 0, with_ids: bool = False, special: bool = False, known: int = KNOWN) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32 and, on request, ids of each document's pieces.

    A document is its ids and one ``end_id``; a null text has the end id alone. Longer ones are cut into pieces of
    ``capacity``, of which the first takes what is over. The strings of special tokens in a text are ordinary text, unless
    ``special``; then they get their ids, as by the tokenizers library without ``encode_special_tokens``. A task remembers the
    ids of at most ``known`` words, about 200 bytes each; with fewer than KNOWN, none after its end.
    """

    def run(b: pa.RecordBatch) -> pa.RecordBatch:
        docs_, which, starts, lengths, crcs, ids = [], [], [], [], [], []
        tail = np.array([end_id], dtype="<u4").tobytes()
        for i, packed in enumerate(_packed(path, special, known, texts_of(b.column(1)))):
            packed += tail
            n = len(packed) // 4
            at, k = 0, 0
            to = n % capacity or capacity
            while at < n:
                part = packed[4 * at : 4 * to]
                docs_.append(i)
                which.append(k)
                starts.append(at)
                lengths.append(to - at)
                crcs.append(zlib.crc32(part))
                if with_ids:
                    ids.append(np.frombuffer(part, "<u4").astype(np.int32))
                at, to, k = to, to + capacity, k + 1
        cols = [b.column(0).take(pa.array(docs_, pa.int32())), pa.array(which, pa.int32()), pa.array(starts, pa.int64()), pa.array(lengths, pa.int64()), pa.array(crcs, pa.int64())]
        names = ["doc_id", "piece", "start", "length", "ids_crc32"]
        if with_ids:
            cols.append(pa.array(ids, pa.list_(pa.int32())))
            names.append("ids")
        return pa.RecordBatch.from_arrays(cols, names=names)

    schema = "doc_id long, piece int, start long, length long, ids_crc32 long" + ", ids array<int>" * with_ids
    # A worker lives on after its task; in a pipeline its known words would be held through later stages.
    return map_arrow(docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"].alias("text")), run, schema, _forget if known < KNOWN else None)


def pack(docs: DataFrame, path: str, capacity: int = 2048, end_id: int = 0, with_ids: bool = False, special: bool = False, known: int = KNOWN) -> DataFrame:
    """The pieces of ``docs`` with sequence_id and offset: sequences hold at most ``capacity`` ids, gapless from 0.

    Repeated rows are packed each; a null id is a document like others; an empty table gives no rows. Other columns of
    ``docs`` aren't read. Tokenising is done once, as a stored table.
    """
    cut = stored(pieces(docs, path, capacity, end_id, with_ids, special, known), "pieces")
    # A full piece is a sequence by itself; its number is negative, by its place in the table.
    full = cut.where(F.col("length") == capacity).withColumns({"sequence_id": -1 - F.monotonically_increasing_id(), "offset": F.lit(0).cast("long")})
    cut = cut.where(F.col("length") < capacity)
    salts = max(8, cut.count() // RANKED)
    cut = cut.withColumn("salt", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.lit(salts)).cast("int"))
    counts = stored(cut.groupBy("length", "salt").agg(F.count("*").alias("n")), "lengths")
    total = {r["length"]: r["n"] for r in counts.groupBy("length").agg(F.sum("n").alias("n")).collect()}
    rows = sorted(plan(total, capacity))
    held = cut.sparkSession.sparkContext.broadcast(np.array(rows, dtype=np.int64).reshape(-1, 5))
    before = F.coalesce(F.sum("n").over(W.partitionBy("length").orderBy("salt").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    starts = counts.select("length", "salt", before.alias("before"))
    own = F.row_number().over(W.partitionBy("length", "salt").orderBy("doc_id", "piece", "ids_crc32")) - 1
    ranked = cut.withColumn("own", own).join(starts, ["length", "salt"])
    ranked = ranked.withColumn("rank", (F.col("own") + F.col("before")).cast("long")).drop("salt", "own", "before")
    names = ["doc_id", "piece", "start", "length", "ids_crc32"] + ["ids"] * with_ids

    def place(b: pa.RecordBatch) -> pa.RecordBatch:
        t = held.value
        keys = t[:, 0] << 44 | t[:, 1]
        length, rank = b.column("length").to_numpy(), b.column("rank").to_numpy()
        at = np.searchsorted(keys, length << 44 | rank, "right") - 1
        seq = t[at, 3] + rank - t[at, 1]
        return pa.RecordBatch.from_arrays([*(b.column(n) for n in names), pa.array(seq), pa.array(t[at, 4])], names=[*names, "sequence_id", "offset"])

    schema = "doc_id long, piece int, start long, length long, ids_crc32 long" + ", ids array<int>" * with_ids + ", sequence_id long, offset long"
    return map_arrow(ranked.select(*names, "rank"), place, schema).unionByName(full)


def sequences(packed: DataFrame) -> DataFrame:
    """(sequence_id, ids): the packed sequences themselves, from pieces packed with their ids; a sequence is at most one capacity long."""
    parts = F.array_sort(F.collect_list(F.struct("offset", "ids")))
    return packed.groupBy("sequence_id").agg(F.flatten(F.transform(parts, lambda p: p["ids"])).alias("ids"))
