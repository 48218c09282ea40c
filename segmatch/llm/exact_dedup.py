"""Exact deduplication with two Bloom passes.

Pass one puts every row's text hash into a filter of hashes, and into one of repeated hashes if the first already had it.
Pass two keeps the rows whose hash the second filter may hold. Only these rows are shuffled and grouped by the full hash;
the others pass straight through. What is collected and broadcast is bounded by the filter's greatest size; where the rows
need a larger one, narrow rows of hashes go through filters of hash ranges, one range at a time.
"""

from __future__ import annotations

from functools import reduce

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from segmatch.llm import bloom
from segmatch.llm.common import join_groups, map_arrow, shared_path, stored

SPACE = " \t\n\x0b\x0c\r"


def normalised(text: Column) -> Column:
    """Text without white space of `[\\x20\\x09-\\x0D]`; null counts as empty."""
    return F.translate(F.coalesce(text, F.lit("")), SPACE, "")


def normal_hash(text: Column) -> Column:
    return F.unhex(F.sha2(normalised(text), 256))


def text_length(text: Column) -> Column:
    """Code points of the text as it is; null counts as empty."""
    return F.length(F.coalesce(text, F.lit(""))).cast("long")


def exact_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """For every row: id, keep_id, group_size, kept, text_sha256.

    Texts are equal when equal without white space; a null text counts as empty. Of a group, the row with the most code
    points stays, then the least id (a null id before others); of rows with the same id and length, one. Repeated rows
    count each. Other columns of ``docs`` aren't read, so their names can't clash. An empty table gives no rows.
    """
    out = _decided(docs, id_col, text_col)
    return out.select(F.col("doc_id").alias(id_col), "keep_id", "group_size", "kept", F.lower(F.hex("h")).alias("text_sha256"))


def _ranges(docs: DataFrame, id_col: str, text_col: str, most: int) -> list[tuple[DataFrame, int]]:
    """Narrow rows (doc_id, h, len, row, k) with their number, cut by hash into ranges whose filters have at most ``most`` bits."""
    h = normal_hash(docs[text_col])
    narrow = docs.select(docs[id_col].alias("doc_id"), h.alias("h"), text_length(docs[text_col]).alias("len"), F.monotonically_increasing_id().alias("row"))
    narrow = narrow.withColumn("k", F.xxhash64("h"))
    held = stored(narrow, "hashes")
    n = held.count()
    parts = -(-bloom.PER_KEY * n // most) or 1
    if parts == 1:
        return [(held, n)]
    path = shared_path(docs.sparkSession, "ranges")
    held.withColumn("part", F.pmod(F.shiftright("k", 40), F.lit(parts))).repartition("part", F.pmod("row", F.lit(64))).write.partitionBy("part").parquet(path)
    cut = docs.sparkSession.read.schema(f"doc_id {dict(held.dtypes)['doc_id']}, h binary, len long, row long, k long, part int").parquet(path)
    each = [cut.where(F.col("part") == i).drop("part") for i in range(parts)]  # reads the range's files only
    return [(x, x.count()) for x in each]


def _decided(docs: DataFrame, id_col: str, text_col: str, most: int = bloom.MOST_BITS) -> DataFrame:
    """The rows of ``exact_groups`` with the hash ``h``, the length ``len`` and that of the row that stays, ``keep_len``."""
    return reduce(DataFrame.unionByName, [_decided_range(x, n, most) for x, n in _ranges(docs, id_col, text_col, most)])


def _decided_range(narrow: DataFrame, n: int, most: int) -> DataFrame:
    held = bloom.build(narrow.select("k"), n, repeated=True, most=most)

    def probe(b: pa.RecordBatch) -> pa.RecordBatch:
        maybe = held.value.has(b.column(4).to_numpy())
        return pa.RecordBatch.from_arrays([*b.columns[:4], pa.array(maybe)], names=[*b.schema.names[:4], "maybe"])

    kind = dict(narrow.dtypes)["doc_id"]
    tested = stored(map_arrow(narrow, probe, f"doc_id {kind}, h binary, len long, row long, maybe boolean"), "tested")
    alone, maybe = tested.where("not maybe"), tested.where("maybe")
    best = F.min(F.struct((-F.col("len")).alias("l"), F.col("doc_id").alias("id"), F.col("row").alias("r")))
    groups = maybe.groupBy("h").agg(best.alias("b"), F.count("*").alias("n"))
    # Combined before the shuffle, a group is one row.
    groups = stored(groups.select("h", F.col("b.id").alias("keep_id"), F.col("b.r").alias("keep_row"), (-F.col("b.l")).alias("keep_len"), "n"), "groups")
    joined = join_groups(maybe, groups, "h", "n", maybe.count())
    shape = lambda d, keep, n, kept, keep_len: d.select("doc_id", keep.alias("keep_id"), n.cast("long").alias("group_size"), kept.alias("kept"), "h", "len", keep_len.alias("keep_len"))
    return shape(alone, F.col("doc_id"), F.lit(1), F.lit(True), F.col("len")).unionByName(shape(joined, F.col("keep_id"), F.col("n"), F.col("row") == F.col("keep_row"), F.col("keep_len")))


def exact_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", most: int = bloom.MOST_BITS) -> DataFrame:
    """The rows of ``docs`` that stay, with all their columns: one for each different text, as ``exact_groups`` chooses it.

    Rows whose hash isn't repeated pass straight through, whole; the others are combined by group before they are shuffled, so
    a large group costs a row a task. Of rows with the same id and length, the one with the least text stays. A null id
    comes before others, a null text counts as empty, an empty table gives no rows. Beyond a filter of ``most`` bits the
    rows to drop are found on narrow rows and leave by an anti-join.
    """
    n = docs.count()
    if bloom.PER_KEY * n > most:
        return _dedup_by_join(docs, id_col, text_col, most)
    key = F.xxhash64(normalised(docs[text_col]))
    held = bloom.build(docs.select(key.alias("k")), n, repeated=True, most=most)
    marked = docs.withColumn("__maybe", bloom.may_have(held, key))
    some = marked.where("__maybe").drop("__maybe")
    order = F.struct((-text_length(some[text_col])).alias("l"), some[id_col].alias("id"), some[text_col].alias("t"))
    best = some.groupBy(normal_hash(some[text_col]).alias("__hash")).agg(F.min_by(F.struct(*[some[c] for c in docs.columns]), order).alias("__row"))
    return marked.where("not __maybe").drop("__maybe").unionByName(best.select("__row.*"))


def _dedup_by_join(docs: DataFrame, id_col: str, text_col: str, most: int) -> DataFrame:
    """As ``exact_dedup``: dropped rows go by an anti-join on id, hash and length; of rows equal in all three, one stays."""
    decided = _decided(docs, id_col, text_col, most).where("not kept")
    same = F.col("doc_id").eqNullSafe(F.col("keep_id")) & (F.col("len") == F.col("keep_len"))
    lost = stored(decided.select(F.col("doc_id").alias("__id"), F.col("h").alias("__hash"), F.col("len").alias("__size"), same.alias("__same")).distinct(), "lost")
    gone, again = (lost.where(x).drop("__same") for x in ("not __same", "__same"))
    marked = docs.withColumns({"__h": normal_hash(docs[text_col]), "__len": text_length(docs[text_col])})
    on = lambda d, x: d[id_col].eqNullSafe(x["__id"]) & (d["__h"] == x["__hash"]) & (d["__len"] == x["__size"])
    left = marked.join(gone, on(marked, gone), "left_anti")
    if again.isEmpty():
        return left.drop("__h", "__len")
    single = left.join(again, on(left, again), "left_anti")
    double = left.join(again, on(left, again), "left_semi").dropDuplicates([id_col, "__h", "__len"])
    return single.unionByName(double).drop("__h", "__len")
