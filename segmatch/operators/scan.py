"""Searches of few texts in a dictionary of any size: the texts go to the records.

Records stay in the files that the index keeps them in. A task packs the postings of its records that the texts' tokens have,
searches them as ``held`` does, and gives the best of each span; these are ranked together. Neither postings nor their sums are
shuffled or brought to the driver, and bounds hold in every part, since token statistics are those of the whole dictionary.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from segmatch.operators import held
from segmatch.operators.bounds import KEYS
from segmatch.operators.topk import rank
from segmatch.plans.index import DictIndex

#: Tokens of texts that go to every task.
FEW_TOKENS = 100_000
#: Postings of the records of one task, of all tokens.
TASK_POSTINGS = 1_500_000
#: Postings from which reading every list pays for the workers' start, for spans of EXACT_LONGEST tokens; a join makes rows by the square of that.
EXACT_FROM, EXACT_LONGEST = 500_000, 6


def few(rows: DataFrame) -> bool:
    return rows.limit(FEW_TOKENS + 1).count() <= FEW_TOKENS


def suits(rows: DataFrame, ix: DictIndex) -> bool:
    return ix.rows is not None and few(rows)


def packed(batches: Iterator[pa.RecordBatch], names: pa.Array, idf: np.ndarray, max_v: np.ndarray, ix: tuple) -> held.Packed | None:
    """The postings of ``names`` of records (rid, toks, vs); None without any."""
    got = []
    for b in batches:
        toks, vs = b.column(1), b.column(2)
        rid = np.repeat(b.column(0).to_numpy(), toks.value_lengths().to_numpy())
        flat = toks.flatten().dictionary_encode()
        code = pc.fill_null(pc.index_in(flat.dictionary, value_set=names).take(flat.indices), -1).to_numpy()
        v = vs.flatten().to_numpy(zero_copy_only=False)
        good = (code >= 0) & ~np.isnan(v)
        if good.any():
            got.append((rid[good], code[good].astype(np.int32), v[good]))
    return held.packed(names.to_pylist(), idf, max_v, *map(np.concatenate, zip(*got, strict=True)), *ix) if got else None


def stats_of(ix: DictIndex, spark: SparkSession, words: set[str]) -> pa.Table:
    """(tok, df, idf, max_v) of the dictionary's tokens among ``words``, by name."""
    asked = spark.createDataFrame([(w,) for w in sorted(words)], "tok string")
    stats = ix.stats.join(F.broadcast(asked), "tok", "left_semi").select("tok", "df", "idf", "max_v").toArrow()
    return stats.take(pc.sort_indices(stats["tok"]))


def over_records(texts: DataFrame, toks: str, ix: DictIndex, schema: str, run: Callable[[held.Packed, list[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> DataFrame:
    """What ``run`` gives of each part of the records for all ``texts``, whose tokens are in the array ``toks``."""
    spark = texts.sparkSession
    table = texts.toArrow().combine_chunks()
    given = table.to_batches()
    stats = stats_of(ix, spark, set(table[toks].combine_chunks().flatten().to_pylist()) if table.num_rows else set())
    names = stats["tok"].combine_chunks().cast(pa.string())
    all_texts = spark.sparkContext.broadcast((given, names, stats["idf"].to_numpy(), stats["max_v"].to_numpy(), (ix.n, ix.norm, ix.idf_kind)))

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        texts_, *rest = all_texts.value
        p = packed(batches, *rest)
        if p is not None:
            yield from run(p, texts_)

    tasks = max(spark.sparkContext.defaultParallelism, -(-ix.size() // TASK_POSTINGS))
    return ix.rows.coalesce(tasks).mapInArrow(search, schema)


def search_texts(tokens: DataFrame, ix: DictIndex, method: str, k: int, eps: float, longest: int, oov: str = "rare", strict: bool = False, order: str = "weight", short: int | None = 0) -> DataFrame:
    """(text_id, t, u, rank, rid, score): the best ``k`` of each span, by a method of ``batch``."""

    def run(p: held.Packed, texts: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        s = held.Searcher(p, oov, strict, order)
        for b in texts:
            yield from held.found_rows(s, b, method, k, eps, longest, short)

    found = over_records(held.pieces(tokens, longest), "toks", ix, held.FOUND.format(dict(tokens.dtypes)["text_id"]), run)
    return rank(found.drop("rank"), KEYS, k)


def search_whole(rows: DataFrame, ix: DictIndex, keys: list[str], k: int, eps: float, strict: bool = False) -> DataFrame:
    """(keys, rank, rid, score): the best ``k`` of each query given as token rows (keys, tok), by reading every list."""
    kinds = dict(rows.dtypes)
    schema = ", ".join([*(f"{c} {kinds[c]}" for c in keys), "rid long, score double"])

    def run(p: held.Packed, queries: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        s = held.Searcher(p, "rare", strict)
        for b in queries:
            at, rids, scores = [], [], []
            for i, toks in enumerate(b.column(len(keys)).to_pylist()):
                codes = s.numbers(sorted(toks))
                spans = list(s.spans(codes, s.weights(codes, None), len(codes), 1))
                if spans:
                    recs, x = s.every_list(spans[-1], k, eps)
                    at.append(np.full(len(recs), i))
                    rids.append(p.ids[recs])
                    scores.append(x)
            if at:
                where = pa.array(np.concatenate(at))
                yield pa.RecordBatch.from_arrays([*(b.column(j).take(where) for j in range(len(keys))), pa.array(np.concatenate(rids)), pa.array(np.concatenate(scores))], names=[*keys, "rid", "score"])

    found = over_records(rows.groupBy(*keys).agg(F.collect_list("tok").alias("toks")), "toks", ix, schema, run)
    return rank(found, keys, k)
