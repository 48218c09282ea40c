"""Shared pieces of the corpus operators: scratch tables, ordered prefix sums, connected components, word-piece caches."""

from __future__ import annotations

import ctypes
import re
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table, read by Spark's own reader so that any store works."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``; set here only where the session has none."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        found = f"file:///tmp/checkpoints/{spark.sparkContext.applicationId}"
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def shared_path(spark: SparkSession, label: str) -> str:
    """A new place in the shared folder."""
    return f"{shared_dir(spark)}/segmatch-{label}-{uuid.uuid4().hex[:12]}"


def stored(df: DataFrame, label: str) -> DataFrame:
    """Write a frame to the shared folder and read it back: cuts lineage, survives lost executors, is computed once."""
    spark = df.sparkSession
    path = shared_path(spark, label)
    df.write.option("compression", "zstd").parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._scratch_path = path
    return out


def drop_stored(df: DataFrame) -> None:
    """Delete a scratch table that no later plan reads."""
    spark, path = df.sparkSession, df._scratch_path
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)


def give_back() -> None:
    """At the end of a task: memory that Arrow and the allocator keep goes back to the system, as the worker process lives on."""
    pa.default_memory_pool().release_unused()
    if (trim := getattr(ctypes.CDLL(None), "malloc_trim", None)) is not None:
        trim(0)


def map_arrow(df: DataFrame, fn: Callable[[pa.RecordBatch], pa.RecordBatch | None], schema: str, done: Callable[[], None] | None = None) -> DataFrame:
    """``mapInArrow`` for a function of one record batch; ``done`` is called at the end of each task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            for b in batches:
                if b.num_rows and (out := fn(b)) is not None and out.num_rows:
                    yield out
        finally:
            if done is not None:
                done()
            give_back()

    return df.mapInArrow(run, schema)


def keep_rows(df: DataFrame, text_col: str, chooser: Callable[[], Callable[[list[str]], np.ndarray]]) -> DataFrame:
    """The rows whose text the chooser keeps, all columns as they are. ``chooser`` makes one function for each task."""
    at = df.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        choose = chooser()
        try:
            for b in batches:
                if b.num_rows:
                    yield b.filter(pa.array(np.asarray(choose(texts_of(b.column(at))), bool)))
        finally:
            give_back()

    return df.mapInArrow(run, df.schema)


def join_groups(rows: DataFrame, groups: DataFrame, key: str, size: str, n: int) -> DataFrame:
    """Join rows to their group's row on ``key``, where some groups may be very large.

    Groups over a thousandth of the ``n`` rows are at most a thousand and go by broadcast, so their rows stay where they
    are; only the rows of other groups are shuffled. A null key is no group.
    """
    large = max(1000, n // 1000)
    top, rest = groups.where(F.col(size) > large), groups.where(F.col(size) <= large)
    others = rows.join(F.broadcast(top.select(key)), key, "left_anti")
    return rows.join(F.broadcast(top), key).unionByName(others.join(rest, key))


def ordered_start(df: DataFrame, order: str, amount: str, tie: str, out: str) -> DataFrame:
    """``df`` (order, tie, amount: longs) with ``out``: the sum of ``amount`` over all rows before this one by (order, tie); null orders come first.

    Rows are dealt by ranges of (order, tie), whatever the spread of their values, and summed along each range; one number
    for each range goes through the driver. Rows of one order are dealt by tie, so that none makes a large range.
    """
    kinds = {c: pa.int64() for c in (order, tie, amount, out)} | {"__part": pa.int32()}
    ranged = df.select(order, tie, amount, F.lit(0).cast("long").alias(out)).repartitionByRange(order, tie).sortWithinPartitions(order, tie).withColumn("__part", F.spark_partition_id())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = 0
        for b in batches:
            ends = np.cumsum(b.column(2).to_numpy(zero_copy_only=False)) + total
            if len(ends):
                before = np.concatenate([[total], ends[:-1]])
                total = int(ends[-1])
                yield pa.RecordBatch.from_arrays([*b.columns[:3], pa.array(before), b.column(4)], names=list(kinds))

    summed = stored(ranged.mapInArrow(run, f"{order} long, {tie} long, {amount} long, {out} long, __part int"), "starts")
    parts = {r["__part"]: r["n"] for r in summed.groupBy("__part").agg(F.sum(amount).alias("n")).collect()}  # one row for each range
    before, total = [], 0
    for part in sorted(parts):
        before.append((part, total))
        total += parts[part]
    starts = df.sparkSession.createDataFrame(before, "__part int, __before long")
    return summed.join(F.broadcast(starts), "__part").select(order, tie, amount, (F.col(out) + F.col("__before")).alias(out))


def components(edges: DataFrame) -> DataFrame:
    """Connected components of undirected ``edges(a, b)`` of longs: (node, root) for every node that has an edge.

    Each round, every node joins the neighbour (or itself) of the least priority, a hash that changes by round, and
    edges are contracted to the roots, until none is left: the least node of all stays and its neighbours join it, so every
    round contracts an edge at least, and about a constant share of them. Hubs cost no more than others in the aggregation,
    which combines before it shuffles; the joins are sort-merge joins whose large keys adaptive execution splits.
    """
    live = stored(edges.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "edges")
    nodes = stored(live.select(F.col("a").alias("node")).union(live.select("b")).distinct().withColumn("root", F.col("node")), "nodes")
    i = 0
    while not live.isEmpty():
        i += 1
        rank = lambda c: F.struct(F.xxhash64(F.lit(i), c).alias("p"), F.col(c).alias("x"))  # noqa: E731, B023
        both = live.select("a", "b").union(live.select("b", "a"))
        near = both.groupBy("a").agg(F.min(rank("b")).alias("m"))
        move = stored(near.select(F.col("a").alias("x"), F.least("m", rank("a"))["x"].alias("to")), "moves")
        step = live.join(move.withColumnsRenamed({"x": "a", "to": "ta"}), "a").join(move.withColumnsRenamed({"x": "b", "to": "tb"}), "b")
        later = step.where("ta <> tb").select(F.least("ta", "tb").alias("a"), F.greatest("ta", "tb").alias("b")).distinct()
        moved = nodes.join(move.withColumnRenamed("x", "root"), "root", "left").select("node", F.coalesce("to", "root").alias("root"))
        old, live, nodes = (live, move, nodes), stored(later, "edges"), stored(moved, "nodes")
        for d in old:
            drop_stored(d)
    return nodes


def bounded_sample(df: DataFrame, key: Column, most: int, n: int) -> DataFrame:
    """At most ``most`` of ``n`` rows, those of the least hashes of ``key``, so the choice doesn't depend on the partitioning."""
    if n <= most:
        return df
    place = F.pmod(F.xxhash64(key, F.lit(17)), F.lit(1 << 31))
    cut = int((1 << 31) * 0.95 * most / n)
    return df.where(place < cut).orderBy(place, key).limit(most)


class PieceCache:
    """Encodes texts of space-separated pieces, asking the tokenizer only for pieces that this worker hasn't seen.

    ``encode(pieces)`` returns the packed ids of each; ``glue`` says that a space belongs to the piece after it;
    without it, the tokenizer drops white space and case.
    Letters and a full stop or comma after them are encoded apart, as the tokenizers' patterns part them too.
    The cache is emptied when it would pass ``most`` entries, so that memory is bounded. Texts are cut at ``special`` strings,
    which have ids of their own; without them such strings are ordinary text.
    """

    def __init__(self, encode: Callable[[list[str]], list[bytes]], glue: bool, most: int = 1_200_000, special: dict[str, int] | None = None):
        self.encode, self.glue, self.most, self.known = encode, glue, most, {}
        self.special = {t: np.array([i], "<u4").tobytes() for t, i in (special or {}).items()}
        # The leftmost special string counts, of those that start together the longest.
        self.cut = re.compile("|".join(sorted(map(re.escape, self.special), key=len, reverse=True))) if special else None
        self.tails = dict(zip(".,", encode([".", ","]), strict=True))

    def packed(self, texts: list[str]) -> list[bytes]:
        """Packed ids of each text, in blocks of texts so that one block's new pieces fit in the cache."""
        out: list[bytes] = []
        block: list[str] = []
        size = 0
        for t in texts:
            if self.cut is not None and self.cut.search(t):
                out += self._block(block)
                block, size = [], 0
                out.append(self._with_special(t))
                continue
            block.append(t)
            size += len(t)
            if size > 1_000_000:
                out += self._block(block)
                block, size = [], 0
        return out + self._block(block)

    def _with_special(self, text: str) -> bytes:
        parts, at = [], 0
        for m in self.cut.finditer(text):
            parts += [*(self._block([text[at : m.start()]]) if m.start() > at else []), self.special[m[0]]]
            at = m.end()
        return b"".join(parts + (self._block([text[at:]]) if at < len(text) else []))

    def _block(self, texts: list[str]) -> list[bytes]:
        heads, parts = [], []
        for t in texts:
            if not self.glue:
                heads.append("")
                # Case doesn't matter to these tokenizers; they lower a capital sigma in their own way.
                parts.append((t if "Σ" in t else t.lower()).replace("\n", " ").split(" "))
            elif ragged(t):
                heads.append(t)
                parts.append([])
            else:
                p = t.split(" ")
                heads.append(p[0])
                parts.append(p[1:])
        used = set().union(*parts)
        if len(self.known) + 2 * len(used) > self.most:
            self.known.clear()
        known, tails = self.known, self.tails
        new = used.difference(known)
        tailed = [x for x in new if x[-1:] in tails and x[:-1].lower().isalpha()]
        todo = list(new.difference(tailed).union(x[:-1] for x in tailed).difference(known))
        known.update(zip(todo, self.encode([f" {x}" for x in todo] if self.glue else todo), strict=True))
        known.update((x, known[x[:-1]] + tails[x[-1]]) for x in tailed)
        first = self.encode(heads) if self.glue else [b""] * len(heads)
        get = self.known.__getitem__
        return [h + b"".join(map(get, p)) for h, p in zip(first, parts, strict=True)]


OTHER_SPACE = re.compile(r"[^\S \n]")


def ragged(text: str) -> bool:
    """Whether a space may stand beside other white space; then it doesn't simply belong to the piece after it."""
    return "  " in text or "\n " in text or " \n" in text or OTHER_SPACE.search(text) is not None


def texts_of(column: pa.Array) -> list[str]:
    return [x or "" for x in column.to_pylist()]


def u32(ids) -> bytes:
    return np.asarray(ids, dtype="<u4").tobytes()
