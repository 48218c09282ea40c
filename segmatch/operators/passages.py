"""Where given passages stand word for word in texts."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Words of all passages up to which workers hold them.
HELD_WORDS = 5_000_000
HEAD = 3


def find(texts: DataFrame, id_col: str, passages: DataFrame) -> DataFrame:
    """(id, item, t, u) of texts (id, toks) and passages (item, toks) of three words or more: the first place of each passage in each text.

    Workers that hold the passages go over whole texts once; texts aren't shuffled. Passages of more words than
    HELD_WORDS are joined instead, by a hash of each passage's length and words. Null and shorter texts have no rows;
    repeated texts have rows each; equal passages are found each.
    """
    size = passages.agg(F.coalesce(F.sum(F.size("toks")), F.lit(0))).first()[0]
    return _find_held(texts, id_col, passages) if size <= HELD_WORDS else _find_join(texts, id_col, passages)


def _find_held(texts: DataFrame, id_col: str, passages: DataFrame) -> DataFrame:
    heads: dict[tuple, list[tuple[int, list[str]]]] = {}
    for r in passages.collect():  # at most HELD_WORDS words
        heads.setdefault(tuple(r["toks"][:HEAD]), []).append((r["item"], list(r["toks"])))
    held = texts.sparkSession.sparkContext.broadcast(heads)
    kind = dict(texts.dtypes)[id_col]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        heads = held.value
        for b in batches:
            rows = []
            for i, toks in enumerate(b.column(1).to_pylist()):
                seen: set[int] = set()
                for t, head in enumerate(zip(*((toks or [])[k:] for k in range(HEAD)), strict=False)):
                    for item, want in heads.get(head, ()):
                        if item not in seen and toks[t : t + len(want)] == want:
                            seen.add(item)
                            rows.append((i, item, t + 1, t + len(want)))
            if rows:
                at, item, t, u = zip(*rows, strict=True)
                yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(at)), pa.array(item, pa.int64()), pa.array(t, pa.int32()), pa.array(u, pa.int32())], names=[id_col, "item", "t", "u"])

    return texts.select(id_col, "toks").mapInArrow(run, f"{id_col} {kind}, item long, t int, u int")


def _find_join(texts: DataFrame, id_col: str, passages: DataFrame) -> DataFrame:
    lengths = sorted(r[0] for r in passages.select(F.size("toks")).distinct().collect())  # few: lengths of sentences

    def windows_of(n: int):
        at = F.filter(F.sequence(F.lit(1), F.size("toks")), lambda i: i + (n - 1) <= F.size("toks"))
        return F.transform(at, lambda i: F.struct(i.cast("int").alias("t"), F.lit(n).alias("n"), F.xxhash64(F.slice("toks", i, n)).alias("h")))

    windows = [windows_of(n) for n in lengths]
    rows = texts.withColumn("row", F.monotonically_increasing_id()).where(F.size("toks") >= HEAD).select(id_col, "row", F.inline(F.concat(*windows)))
    keyed = passages.select("item", F.size("toks").alias("n"), F.xxhash64("toks").alias("h"))
    found = rows.join(keyed, ["n", "h"]).groupBy(id_col, "row", "item", "n").agg(F.min("t").alias("t"))
    return found.select(id_col, "item", "t", (F.col("t") + F.col("n") - 1).cast("int").alias("u"))
