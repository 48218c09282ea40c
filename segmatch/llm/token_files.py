"""Token ids in files, coded by a canonical Huffman code of limited length.

Code lengths come from the counts of ids over all documents, by package-merge; codes are canonical, so the table of
lengths is all that a reader needs. A file row is one block, a document's ids: its payload is decoded by itself, and
checkpoints (bit offsets, one for every ``EVERY`` ids) let a reader start within it; the decoder uses them to decode many
stretches side by side through one lookup table.
"""

from __future__ import annotations

import uuid
import zlib
from collections.abc import Iterator
from struct import pack

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from segmatch.llm.common import PieceCache, drop_stored, map_arrow, ordered_start, shared_dir, stored, texts_of
from segmatch.llm.vocab import encoder_of, special_ids

LONGEST = 18
EVERY = 256


def code_lengths(counts: np.ndarray, longest: int = LONGEST) -> np.ndarray:
    """Optimal lengths of at most ``longest`` bits by package-merge; 0 for ids that don't occur."""
    used = np.flatnonzero(counts)
    out = np.zeros(len(counts), np.uint8)
    if len(used) < 2:
        out[used] = 1
        return out
    if len(used) > 1 << longest:
        raise ValueError("more symbols than codes of this length")
    order = used[np.argsort(counts[used], kind="stable")]
    coins = counts[order].astype(np.float64)
    levels = []
    packages = np.zeros(0)
    for _ in range(longest):
        both = np.concatenate([coins, packages])
        at = np.argsort(both, kind="stable")
        levels.append(at < len(coins))
        both = both[at]
        packages = both[: len(both) // 2 * 2].reshape(-1, 2).sum(axis=1)
    take = 2 * len(coins) - 2
    for is_coin in reversed(levels):
        n = int(is_coin[:take].sum())
        out[order[:n]] += 1
        take = 2 * (take - n)
    return out


def canonical(lengths: np.ndarray) -> np.ndarray:
    """Codes by length, then id."""
    codes = np.zeros(len(lengths), np.uint32)
    order = np.lexsort((np.arange(len(lengths)), lengths))
    order = order[lengths[order] > 0]
    if len(order):
        n = lengths[order].astype(np.int64)
        step = np.int64(1) << (n.max() - n)
        codes[order] = (np.concatenate([[0], np.cumsum(step)[:-1]]) >> (n.max() - n)).astype(np.uint32)
    return codes


def encode_block(ids: np.ndarray, codes: np.ndarray, lengths: np.ndarray) -> tuple[bytes, np.ndarray]:
    """The payload and its checkpoints."""
    n = lengths[ids].astype(np.int64)
    ends = np.cumsum(n)
    at = ends - n
    byte, bit = at >> 3, at & 7
    word = codes[ids].astype(np.int64) << (32 - n - bit)
    size = int(ends[-1] + 7 >> 3) if len(ids) else 0
    out = np.zeros(size + 4)
    for k in range(4):
        out += np.bincount(byte + k, (word >> (24 - 8 * k)) & 255, minlength=size + 4)
    return out[:size].astype(np.uint8).tobytes(), at[::EVERY].astype(np.int32)


class Decoder:
    """One table, indexed by the next ``longest`` bits: id and length."""

    def __init__(self, lengths: np.ndarray):
        self.top = int(max(lengths.max(), 1)) if len(lengths) else 1
        order = np.lexsort((np.arange(len(lengths)), lengths))
        order = order[lengths[order] > 0]
        n = lengths[order].astype(np.int64)
        spread = np.int64(1) << (self.top - n)
        size = 1 << self.top
        self.ids, self.lengths = np.zeros(size, np.int32), np.ones(size, np.int8)
        filled = int(spread.sum())
        self.ids[:filled] = np.repeat(order, spread)
        self.lengths[:filled] = np.repeat(n, spread)

    def many(self, payloads: list[bytes], checkpoints: list[np.ndarray], counts: np.ndarray) -> np.ndarray:
        """Ids of all blocks, one after the other. Every stretch between checkpoints is a lane; the lanes advance together."""
        sizes = np.array([len(p) for p in payloads], np.int64)
        base = np.concatenate([[0], np.cumsum(sizes)[:-1]]) * 8
        data = np.frombuffer(b"".join(payloads) + bytes(8), np.uint8)
        words = data[:-3].astype(np.uint32) << 24 | data[1:-2].astype(np.uint32) << 16 | data[2:-1].astype(np.uint32) << 8 | data[3:]
        lanes = np.array([len(c) for c in checkpoints], np.int64)
        at = np.concatenate([np.asarray(c, np.int64) for c in checkpoints] or [np.zeros(0, np.int64)]) + np.repeat(base, lanes)
        first = np.arange(lanes.sum()) - np.repeat(np.cumsum(lanes) - lanes, lanes)
        left = np.minimum(np.repeat(counts, lanes) - first * EVERY, EVERY)
        to = np.repeat(np.cumsum(counts) - counts, lanes) + first * EVERY
        order = np.argsort(-left, kind="stable")
        at, to, left = at[order], to[order], left[order]
        out = np.zeros(int(counts.sum()), np.int32)
        for step in range(EVERY):
            n = int(np.searchsorted(-left, -step, "left"))
            if not n:
                break
            here = at[:n]
            code = (words[here >> 3] << (here & 7).astype(np.uint32)) >> np.uint32(32 - self.top)
            out[to[:n] + step] = self.ids[code]
            at[:n] += self.lengths[code]
        return out


class _Words:
    """Ids of whole texts by a tokenizers file that drops white space; one for each Python worker."""

    def __init__(self, path: str, special: bool):
        self.encode = encoder_of(path)
        self.cache = PieceCache(self._pieces, glue=False, special=special_ids(path) if special else None)

    def _pieces(self, texts: list[str]) -> list[bytes]:
        return [pack(f"<{len(ids)}I", *ids) for ids in map(self.encode, texts)]


_WORDS: dict[tuple[str, bool], _Words] = {}


def token_rows(docs: DataFrame, path: str, end_id: int, special: bool = False) -> DataFrame:
    """(doc_id, row, n_tokens, ids as packed 16-bit or 32-bit integers); a null text has the end id alone.

    The strings of special tokens in a text are ordinary text, unless ``special``.
    """

    def run(b: pa.RecordBatch) -> pa.RecordBatch:
        if (path, special) not in _WORDS:
            _WORDS[path, special] = _Words(path, special)
        tail = np.array([end_id], dtype="<u4").tobytes()
        rows = [np.frombuffer(x + tail, "<u4") for x in _WORDS[path, special].cache.packed(texts_of(b.column(2)))]
        ids = [x.astype("<u2").tobytes() if x.max() < 1 << 16 else x.tobytes() for x in rows]
        return pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array([len(x) for x in rows], pa.int64()), pa.array(ids, pa.binary())], names=["doc_id", "row", "n_tokens", "ids"])

    given = docs.select(docs["doc_id"].cast("long").alias("doc_id"), F.monotonically_increasing_id().alias("row"), docs["text"].alias("text"))
    return map_arrow(given, run, "doc_id long, row long, n_tokens long, ids binary")


def _ids(packed: bytes, n: int) -> np.ndarray:
    return np.frombuffer(packed, "<u2" if len(packed) == 2 * n else "<u4").astype(np.int64)


def id_counts(rows: DataFrame) -> DataFrame:
    """(id, n): how often each id occurs; every task sends one row for an id at most."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(0, np.int64)
        for b in batches:
            c = np.bincount(np.concatenate([_ids(*x) for x in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True)]))
            total = np.pad(total, (0, max(0, len(c) - len(total))))
            total[: len(c)] += c
        used = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(used, pa.int32()), pa.array(total[used], pa.int64())], names=["id", "n"])

    return rows.select("ids", "n_tokens").mapInArrow(run, "id int, n long").groupBy("id").agg(F.sum("n").alias("n"))


def write_files(docs: DataFrame, path: str, out_dir: str, end_id: int = 2, special: bool = False) -> None:
    """Write the ids of all documents, in ascending doc_id order, with the code's table and an index of places.

    ``out_dir/table``: (id, bits). ``out_dir/blocks``: (doc_id, row, n_tokens, payload, checkpoints), range-partitioned by
    doc_id and sorted within, so that files in name order are in doc_id order. ``out_dir/index``: (row, start).
    A null doc_id comes first; rows with the same id keep the order in which they are read; repeated rows are written each.
    The counts, so the table, cover all documents; an empty table writes no block.
    """
    spark = docs.sparkSession
    rows = stored(token_rows(docs, path, end_id, special), "tokens")
    counts = id_counts(rows).collect()  # one row for each id of the vocabulary at most
    n = np.zeros(max([r["id"] for r in counts], default=0) + 1, np.int64)
    for r in counts:
        n[r["id"]] = r["n"]
    lengths = code_lengths(n)
    spark.createDataFrame([(int(i), int(lengths[i])) for i in np.flatnonzero(lengths)], "id int, bits int").coalesce(1).write.parquet(f"{out_dir}/table")
    held = spark.sparkContext.broadcast((canonical(lengths), lengths))

    def run(b: pa.RecordBatch) -> pa.RecordBatch:
        codes, bits = held.value
        done = [encode_block(_ids(*x), codes, bits) for x in zip(b.column(3).to_pylist(), b.column(2).to_pylist(), strict=True)]
        return pa.RecordBatch.from_arrays([*b.columns[:3], pa.array([p for p, _ in done], pa.binary()), pa.array([c for _, c in done], pa.list_(pa.int32()))], names=["doc_id", "row", "n_tokens", "payload", "checkpoints"])

    index = ordered_start(rows.select("doc_id", "row", "n_tokens"), "doc_id", "n_tokens", "row", "start")
    index.select("row", "start").write.parquet(f"{out_dir}/index")
    ordered = rows.repartitionByRange("doc_id", "row").sortWithinPartitions("doc_id", "row")
    map_arrow(ordered, run, BLOCKS).write.option("compression", "none").parquet(f"{out_dir}/blocks")
    drop_stored(rows)


BLOCKS = "doc_id long, row long, n_tokens long, payload binary, checkpoints array<int>"


def _reader(spark: SparkSession, out_dir: str):
    table = spark.read.schema("id int, bits int").parquet(f"{out_dir}/table").collect()
    lengths = np.zeros(max([r["id"] for r in table], default=0) + 1, np.uint8)
    for r in table:
        lengths[r["id"]] = r["bits"]
    return spark.read.schema(BLOCKS).parquet(f"{out_dir}/blocks"), spark.sparkContext.broadcast(Decoder(lengths))


def _decoded(b: pa.RecordBatch, decoder: Decoder) -> list[np.ndarray]:
    counts = np.asarray(b.column(2).to_numpy(zero_copy_only=False), np.int64)
    marks = b.column(4)
    flat, at = marks.flatten().to_numpy(zero_copy_only=False), np.asarray(marks.offsets) - marks.offsets[0].as_py()
    ids = decoder.many(b.column(3).to_pylist(), [flat[x:y] for x, y in zip(at[:-1], at[1:], strict=True)], counts)
    return np.split(ids, np.cumsum(counts)[:-1])


def read_files(spark: SparkSession, out_dir: str) -> DataFrame:
    """(doc_id, row, n_tokens, ids) of the files."""
    blocks, held = _reader(spark, out_dir)

    def run(b: pa.RecordBatch) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([*b.columns[:3], pa.array(_decoded(b, held.value), pa.list_(pa.int32()))], names=["doc_id", "row", "n_tokens", "ids"])

    return map_arrow(blocks, run, "doc_id long, row long, n_tokens long, ids array<int>")


def read_digests(spark: SparkSession, out_dir: str) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of every document, from the files."""
    blocks, held = _reader(spark, out_dir)

    def run(b: pa.RecordBatch) -> pa.RecordBatch:
        crc = [zlib.crc32(x.astype("<u4").tobytes()) for x in _decoded(b, held.value)]
        return pa.RecordBatch.from_arrays([*b.columns[:3], pa.array(crc, pa.int64())], names=["doc_id", "row", "n_tokens", "ids_crc32"])

    digests = map_arrow(blocks, run, "doc_id long, row long, n_tokens long, ids_crc32 long")
    index = spark.read.schema("row long, start long").parquet(f"{out_dir}/index")
    return digests.join(index, "row").select("doc_id", "start", "n_tokens", "ids_crc32")


def new_dir(spark: SparkSession) -> str:
    return f"{shared_dir(spark)}/segmatch-files-{uuid.uuid4().hex[:12]}"
