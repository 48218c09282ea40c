"""Bloom filters of 64-bit keys, built by all tasks and held by all workers; in them, or seen at least twice.

Each task sends the pages of the filter that its keys touch, at most about 8 bytes a key and probe; pages of one number are
joined, and the packed filter, ``bits / 8`` bytes, goes through the driver to the workers. A filter has 16 bits a key and at
most MOST_BITS; a fuller one lets more rows pass, never fewer.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

PROBES = 4
PAGE = 1 << 16  # bits
MOST_BITS = 1 << 30
PER_KEY = 16


def filter_bits(keys: int, most: int = MOST_BITS) -> int:
    return max(PAGE, min(most, max(1 << 20, 1 << (PER_KEY * keys).bit_length())))


def places(keys: np.ndarray, bits: int) -> np.ndarray:
    """The probed bits of each key, one row for each."""
    x = keys.astype(np.int64).view(np.uint64)
    x = (x ^ (x >> np.uint64(33))) * np.uint64(0xFF51AFD7ED558CCD)
    x = (x ^ (x >> np.uint64(33))) * np.uint64(0xC4CEB9FE1A85EC53)
    a, b = x & np.uint64(0xFFFFFFFF), (x >> np.uint64(32)) | np.uint64(1)
    return ((a[:, None] + np.arange(PROBES, dtype=np.uint64) * b[:, None]) & np.uint64(bits - 1)).astype(np.int64)


def _pages(bits: np.ndarray) -> tuple[list[int], list[bytes]]:
    """Numbers and contents of the pages that the sorted, distinct ``bits`` touch: 16-bit places, or a bitmap where that is shorter."""
    page = bits // PAGE
    first = np.flatnonzero(np.diff(page, prepend=-1))
    out = []
    for x in np.split((bits % PAGE).astype("<u2"), first[1:]):
        if len(x) < PAGE // 16:
            out.append(x.tobytes())
        else:
            full = np.zeros(PAGE, np.uint8)
            full[x] = 1
            out.append(np.packbits(full, bitorder="little").tobytes())
    return page[first].tolist(), out if len(bits) else []


def _bitmap(content: bytes | None) -> np.ndarray:
    """A page's bits as bytes 0 and 1."""
    out = np.zeros(PAGE, np.uint8)
    if content and len(content) == PAGE // 8:
        return np.unpackbits(np.frombuffer(content, np.uint8), bitorder="little")
    if content:
        out[np.frombuffer(content, "<u2")] = 1
    return out


@dataclass
class Bloom:
    packed: np.ndarray
    bits: int

    def has(self, keys: np.ndarray) -> np.ndarray:
        at = places(keys, self.bits)
        return ((self.packed[at >> 3] >> (at & 7)) & 1).all(axis=1)


def build(keys: DataFrame, n: int, repeated: bool = False, most: int = MOST_BITS):
    """Broadcast filter of the one column of ``keys``, longs of which there are about ``n``; ``repeated``: of keys that stand twice or more.

    For these, a bit counts if two tasks have set it or one task has a key with it twice: again = again1 | again2 | (seen1 & seen2).
    A task holds the distinct keys of its own partition, nothing the size of the filter.
    """
    bits = filter_bits(n, most)

    def fill(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = [b.column(0).to_numpy(zero_copy_only=False) for b in batches if b.num_rows]
        if not own:
            return
        key, times = np.unique(np.concatenate(own), return_counts=True)
        for kind, some in ((0, key), (1, key[times > 1])):
            page, content = _pages(np.unique(places(some, bits)))
            if page:
                yield pa.RecordBatch.from_arrays([pa.array(page, pa.int32()), pa.array([kind] * len(page), pa.int32()), pa.array(content, pa.binary())], names=["page", "kind", "content"])

    def merge(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        times = np.zeros(PAGE, np.uint8)
        for b in batches:
            for kind, content in zip(b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
                times = np.minimum(times + _bitmap(content) * (1 + kind), 2)
        found = np.flatnonzero(times >= (2 if repeated else 1))
        yield pa.RecordBatch.from_arrays([pa.array([key[0].as_py()], pa.int32()), pa.array([_pages(found)[1][0] if len(found) else b""], pa.binary())], names=["page", "content"])

    packed = np.zeros(bits // 8, np.uint8)
    pages = keys.mapInArrow(fill, "page int, kind int, content binary").groupBy("page").applyInArrow(merge, "page int, content binary")
    for row in pages.collect():  # bits / 8 bytes at most
        lo = row["page"] * (PAGE // 8)
        packed[lo : lo + PAGE // 8] = np.packbits(_bitmap(row["content"]), bitorder="little")
    return keys.sparkSession.sparkContext.broadcast(Bloom(packed, bits))


def may_have(held, key: Column) -> Column:
    """Whether the filter may have a key; only the key goes to the Python worker, the row stays where it is."""

    @F.pandas_udf("boolean")
    def probe(keys: pd.Series) -> pd.Series:
        return pd.Series(held.value.has(keys.to_numpy()))

    return probe(key)


def keep_outside(rows: DataFrame, key: Column, gone: DataFrame, n: int) -> DataFrame:
    """The ``rows`` whose key (never null) isn't in the one column of ``gone``, ``n`` longs.

    Rows that the filter of ``gone`` lacks pass straight through; the others, about as many as match, are joined.
    """
    if not n:
        return rows
    name = gone.columns[0]
    marked = rows.withColumns({"__key": key, "__maybe": may_have(build(gone, n), key)})
    some = marked.where("__maybe").drop("__maybe")
    kept = some.join(gone.withColumnRenamed(name, "__gone"), F.col("__key") == F.col("__gone"), "left_anti")
    return marked.where("not __maybe").drop("__key", "__maybe").unionByName(kept.drop("__key"))
