"""SimHash near-deduplication over a byte-position inverted index with count filtering.

Fingerprints with at most d differing bits differ in at most d byte positions, so they share at least (bytes - d) bytes.
The index has one key for each of a family of position sets that meets every such sharing (``covers``); single positions
would make lists of N/256 fingerprints and candidates in their square. Within a list, shared positional bytes are
tallied for every pair, pairs below the guaranteed minimum go, the rest are verified bit by bit, and only a spanning
forest of the links leaves the task: no list emits all its pairs.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from itertools import combinations
from math import comb

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from segmatch.llm import bloom
from segmatch.llm.common import components, join_groups, map_arrow, stored, texts_of

SEED = 42
BLOCK = 1024
#: Nodes of a list, above which it is cut into blocks.
SPLIT = 16_384


def covers(n_bytes: int, shared: int, pick: int) -> list[tuple[int, ...]]:
    """Position sets of size ``pick``, one of which lies within any ``shared`` of ``n_bytes`` positions.

    Positions are cut into (shared - 1) // (pick - 1) parts; any ``shared`` positions have ``pick`` in one part.
    """
    parts = max(1, (shared - 1) // (pick - 1)) if pick > 1 else 1
    cut = [list(range(n_bytes))[i::parts] for i in range(parts)]
    return [c for p in cut for c in combinations(p, pick)]


def shingle_hashes(text: str, size: int) -> np.ndarray:
    """XXH64 of each shingle of words, repeats included; A-Z are lower-cased; fewer words make one shingle, none make none."""
    words = text.encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    if len(words) <= size:
        joined = [b" ".join(words)]
    else:
        joined = map(b" ".join, zip(*(words[i:] for i in range(size)), strict=False))
    h = xxhash.xxh64_intdigest
    return np.fromiter((h(x, SEED) for x in joined), np.uint64)


def majority(hashes: np.ndarray) -> np.ndarray:
    """Bytes of the fingerprint: each bit is 1 if set in over half the hashes. ``hashes``: one row of bytes each."""
    if not len(hashes):
        return np.zeros(hashes.shape[1], np.uint8)
    total = np.zeros(hashes.shape[1] * 8, np.int64)
    for lo in range(0, len(hashes), 4096):
        total += np.unpackbits(hashes[lo : lo + 4096], axis=1).sum(axis=0, dtype=np.int64)
    return np.packbits(total * 2 > len(hashes))


def fingerprint64(text: str, size: int = 3) -> int:
    h = shingle_hashes(text, size)
    return int.from_bytes(majority(h.astype(">u8").view(np.uint8).reshape(-1, 8)).tobytes(), "big")


def _roots(n: int, a: np.ndarray, b: np.ndarray) -> list[tuple[int, int]]:
    """A spanning forest of links (a, b) among n."""
    up = list(range(n))

    def top(x: int) -> int:
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    out = []
    for x, y in zip(a.tolist(), b.tolist(), strict=True):
        p, q = top(x), top(y)
        if p != q:
            up[max(p, q)] = min(p, q)
            out.append((x, y))
    return out


def list_links(prints: np.ndarray, shared: int, differing: int) -> list[tuple[int, int]]:
    """Spanning links of one list: ``prints`` is rows of bytes. Rows go in blocks, so memory is bounded by a block's pairs."""
    n, width = prints.shape
    words = np.ascontiguousarray(prints).view(np.uint64)
    found: list[tuple[np.ndarray, np.ndarray]] = []
    kept = 0
    for lo in range(0, n, BLOCK):
        for to in range(lo, n, BLOCK):
            x, y = prints[lo : lo + BLOCK], prints[to : to + BLOCK]
            tally = np.zeros((len(x), len(y)), np.uint8)
            for k in range(width):
                tally += x[:, k, None] == y[None, :, k]
            i, j = np.nonzero(tally >= shared)
            i, j = i + lo, j + to
            i, j = i[i < j], j[i < j]
            bits = np.bitwise_count(words[i] ^ words[j]).sum(axis=1)
            i, j = i[bits <= differing], j[bits <= differing]
            found.append((i, j))
            kept += len(i)
            if kept > 1 << 20:
                pairs = np.array(_roots(n, *map(np.concatenate, zip(*found, strict=True))), np.int64).reshape(-1, 2)
                found, kept = [(pairs[:, 0], pairs[:, 1])], 0
    return _roots(n, *map(np.concatenate, zip(*found, strict=True)))


def dealt(rows: DataFrame, size: Column) -> DataFrame:
    """``rows(key, node, ...)`` with lists of more than SPLIT nodes cut into blocks: each pair of blocks is a list of its own.

    All pairs of a list still meet, and no task gets more than two blocks, however large the list.
    """
    blocks = F.greatest(F.lit(1), F.ceil(size / SPLIT)).cast("int")
    other = F.explode(F.sequence(F.lit(0), blocks - 1))
    own = F.pmod(F.xxhash64("node"), blocks)
    cut = rows.withColumns({"__blocks": blocks, "__own": own}).withColumn("__other", other)
    key = F.when(F.col("__blocks") == 1, F.col("key")).otherwise(F.xxhash64("key", F.least("__own", "__other"), F.greatest("__own", "__other")))
    return cut.withColumn("key", key).drop("__blocks", "__own", "__other")


def index_links(prints: DataFrame, n_bytes: int, shared: int, differing: int, sets: list[tuple[int, ...]]) -> DataFrame:
    """Links (a, b) that connect all of ``prints(node long, print binary)`` within ``differing`` bits, sharing ``shared`` bytes.

    ``sets`` are the position sets of the index.
    """

    def keys(b: pa.RecordBatch) -> pa.RecordBatch:
        p = np.frombuffer(b"".join(b.column(1).to_pylist()), np.uint8).reshape(-1, n_bytes)
        out = np.empty((len(p), len(sets)), np.int64)
        for k, places in enumerate(sets):
            key = np.full(len(p), k, np.int64)
            for at in places:
                key = key << 8 | p[:, at]
            out[:, k] = key
        rows = pa.array(np.repeat(np.arange(len(p)), len(sets)))
        return pa.RecordBatch.from_arrays([pa.array(out.ravel()), b.column(0).take(rows), b.column(1).take(rows)], names=["key", "node", "print"])

    def lists(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []

        def links(key: np.ndarray, node: np.ndarray, p: np.ndarray) -> pa.RecordBatch | None:
            edge = np.flatnonzero(np.diff(key)) + 1
            lo, hi = np.concatenate([[0], edge]), np.concatenate([edge, [len(key)]])
            two = lo[hi - lo == 2]
            bits = np.bitwise_count(p[two] ^ p[two + 1]).sum(axis=1)
            same = (p[two] == p[two + 1]).sum(axis=1)
            two = two[(bits <= differing) & (same >= shared)]
            a, b = [node[two]], [node[two + 1]]
            for x, y in zip(lo[hi - lo > 2].tolist(), hi[hi - lo > 2].tolist(), strict=True):
                if got := list_links(p[x:y], shared, differing):
                    at = np.array(got)
                    a.append(node[x:y][at[:, 0]])
                    b.append(node[x:y][at[:, 1]])
            a, b = np.concatenate(a), np.concatenate(b)
            return pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], names=["a", "b"]) if len(a) else None

        for batch in batches:
            key, node = (np.asarray(batch.column(i).to_numpy(zero_copy_only=False)) for i in (0, 1))
            p = np.frombuffer(b"".join(batch.column(2).to_pylist()), np.uint8).reshape(-1, n_bytes)
            if not len(key):
                continue
            if held and held[0][0][0] == key[-1]:
                held.append((key, node, p))
                continue
            # The last list may go on in the next batch.
            cut = int(np.searchsorted(key, key[-1], "left"))
            whole = [*held, (key[:cut], node[:cut], p[:cut])]
            held = [(key[cut:], node[cut:], p[cut:])]
            key, node, p = (np.concatenate(x) for x in zip(*whole, strict=True))
            if len(key) and (out := links(key, node, p)) is not None:
                yield out
        if held:
            key, node, p = (np.concatenate(x) for x in zip(*held, strict=True))
            if (out := links(key, node, p)) is not None:
                yield out

    posted = map_arrow(prints.select("node", "print"), keys, "key long, node long, print binary")
    large = stored(posted.groupBy("key").agg(F.count("*").alias("size")).where(F.col("size") > SPLIT), "large")  # few: each has more than SPLIT rows
    if not large.isEmpty():
        posted = dealt(posted.join(F.broadcast(large), "key", "left"), F.coalesce("size", F.lit(1))).select("key", "node", "print")
    links = posted.repartition("key").sortWithinPartitions("key").mapInArrow(lists, "a long, b long")
    return links.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def fingerprints(docs: DataFrame, size: int = 3) -> DataFrame:
    """(doc_id, print long) of each row; a text without words has 0."""

    def run(b: pa.RecordBatch) -> pa.RecordBatch:
        got = np.array([fingerprint64(t, size) for t in texts_of(b.column(1))], np.uint64).view(np.int64)
        return pa.RecordBatch.from_arrays([b.column(0), pa.array(got)], names=["doc_id", "print"])

    return map_arrow(docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"].alias("text")), run, "doc_id long, print long")


def near_components(docs: DataFrame, size: int = 3, differing: int = 3, pick: int = 3) -> DataFrame:
    """doc_id, fingerprint (hexadecimal), component_id: the least doc_id reachable over links of at most ``differing`` bits.

    Equal fingerprints are one node, so exact copies cost one row. ``pick`` bytes make an index key: 3 suit tens of
    millions of different fingerprints, 4 billions. A null text counts as empty and a null doc_id is never the least
    unless alone; repeated rows get a row each; an empty table gives none.
    """
    rows = stored(fingerprints(docs, size), "prints")
    nodes = stored(rows.groupBy("print").agg(F.min("doc_id").alias("least"), F.count("*").alias("n")), "nodes")
    given = nodes.select(F.col("print").alias("node"), F.unhex(F.lpad(F.hex("print"), 16, "0")).alias("print"))
    joined = components(index_links(given, 8, 8 - differing, differing, covers(8, 8 - differing, pick)))
    linked = nodes.join(joined.withColumnRenamed("node", "print"), "print")
    least = linked.groupBy("root").agg(F.min("least").alias("component_id"))
    linked = linked.join(least, "root").select("print", "component_id")
    every = stored(nodes.join(linked, "print", "left").select("print", F.coalesce("component_id", "least").alias("component_id"), "n"), "components")
    return join_groups(rows, every, "print", "n", rows.count()).select("doc_id", F.lower(F.lpad(F.hex("print"), 16, "0")).alias("fingerprint"), "component_id")


# Near copies of whole texts: word shingles at a similarity.
# A pair at the similarity is no candidate with a probability of at most MISS for each of its two tests: a common key, and
# enough equal bytes. Both hold whatever the sizes of the two sets, as minima of random orders are equal with J's probability.
MISS = 5e-7
BAND, SKETCH = 4, 64
#: Bits of the parities of a set by hash. Two sets differ in at least as many elements as their parities differ in bits.
PARITIES = 1024


def bands(similarity: float) -> int:
    """Keys of BAND minima each, so that a pair at ``similarity`` has none in common with a probability of MISS at most."""
    return max(SKETCH // BAND, int(np.ceil(np.log(MISS) / np.log1p(-(similarity**BAND)))) if similarity < 1 else 1)


def least_equal(similarity: float) -> int:
    """The most equal bytes of SKETCH that a pair at ``similarity`` falls short of with a probability of MISS at most."""
    below, k = 0.0, 0
    while k < SKETCH:
        below += comb(SKETCH, k) * similarity**k * (1 - similarity) ** (SKETCH - k)
        if below > MISS:
            break
        k += 1
    return k


def minima(hashes: np.ndarray, n: int) -> np.ndarray:
    """The least of ``hashes`` in each of ``n`` orders."""
    seeds = np.arange(1, n + 1, dtype=np.uint64)[:, None] * np.uint64(0x9E3779B97F4A7C15)
    seeds = (seeds ^ (seeds >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    out = np.full(n, np.iinfo(np.uint64).max, np.uint64)
    for lo in range(0, len(hashes), 1024):
        x = hashes[None, lo : lo + 1024] ^ seeds
        x *= np.uint64(0xBF58476D1CE4E5B9)
        x ^= x >> np.uint64(32)
        x *= np.uint64(0x94D049BB133111EB)
        np.minimum(out, x.min(axis=1), out=out)
    return out ^ (out >> np.uint64(29))


def whole_lists(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    """Tables of whole lists of an equal first column, from batches in its order."""
    held: list[pa.RecordBatch] = []
    for b in batches:
        if not b.num_rows:
            continue
        key = b.column(0).to_numpy()
        if held and held[0].column(0)[0].as_py() == key[-1]:
            held.append(b)
            continue
        # The last list may go on in the next batch.
        cut = int(np.searchsorted(key, key[-1], "left"))
        if held or cut:
            yield pa.Table.from_batches([*held, b.slice(0, cut)])
        held = [b.slice(cut)]
    if held:
        yield pa.Table.from_batches(held)


def parities(hashes: np.ndarray) -> bytes:
    return np.packbits((np.bincount((hashes % np.uint64(PARITIES)).astype(np.int64), minlength=PARITIES) & 1).astype(np.uint8)).tobytes()


def shared_keys(rows: DataFrame) -> DataFrame:
    """(key, node, size) of ``rows(node, keys)``, where ``size`` nodes, two or more, have the key."""

    def split(b: pa.RecordBatch) -> pa.RecordBatch:
        got = [np.frombuffer(x, np.int64) for x in b.column(1).to_pylist()]
        at = np.repeat(np.arange(len(got)), [len(x) for x in got])
        return pa.RecordBatch.from_arrays([pa.array(np.concatenate(got)), b.column(0).take(pa.array(at))], names=["key", "node"])

    def common(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in whole_lists(batches):
            key = t.column(0).to_numpy()
            edge = np.flatnonzero(np.diff(key, prepend=key[0] - 1))
            size = np.diff(np.append(edge, len(key)))
            size = np.repeat(size, size)
            yield from t.append_column("size", pa.array(size)).filter(pa.array(size > 1)).to_batches()

    posted = map_arrow(rows.select("node", "keys"), split, "key long, node long")
    return posted.repartition("key").sortWithinPartitions("key").mapInArrow(common, "key long, node long, size long")


@dataclass
class Sketches:
    """Sets of one list: sizes, parities in 64-bit words, least hashes in bytes."""

    n: np.ndarray
    words: np.ndarray
    least: np.ndarray

    @classmethod
    def of(cls, n: np.ndarray, packed: list[bytes]) -> Sketches:
        both = np.frombuffer(b"".join(packed), np.uint8).reshape(len(n), SKETCH + PARITIES // 8)
        return cls(n.astype(np.float64), np.ascontiguousarray(both[:, SKETCH:]).view(np.uint64), np.ascontiguousarray(both[:, :SKETCH]))

    def part(self, lo: int, hi: int) -> Sketches:
        return Sketches(self.n[lo:hi], self.words[lo:hi], self.least[lo:hi])

    def alike(self, i: np.ndarray, j: np.ndarray | int, equal: int, similarity: float) -> tuple[np.ndarray, np.ndarray]:
        """A bound that the similarity of sets ``i`` and ``j`` doesn't pass, and whether the pair may be similar enough.

        Sizes and parities never reject a similar pair; ``equal`` least hashes do so with a probability of MISS at most.
        """
        n, m = self.n[i], self.n[j]
        differ = np.bitwise_count(self.words[i] ^ self.words[j]).sum(axis=-1, dtype=np.int64)
        bound = np.minimum((n + m - differ) / np.maximum(n + m + differ, 1), np.minimum(n, m) / np.maximum(np.maximum(n, m), 1))
        good = bound >= similarity - 1e-9
        at = np.flatnonzero(good)
        if len(at):
            other = self.least[j] if np.ndim(j) == 0 else self.least[j[at]]
            good[at] = (self.least[i[at]] == other).sum(axis=1) >= equal
        return bound, good


def list_pairs(lists: DataFrame, sketches: DataFrame, similarity: float, choose) -> DataFrame:
    """Distinct candidate pairs (a, b) of ``lists(key, node, size)``; ``choose`` yields those of a list of three or more."""
    equal = least_equal(similarity)

    def pairs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in whole_lists(batches):
            key, node, root = (t.column(i).to_numpy() for i in (0, 1, 4))
            sets = Sketches.of(t.column(2).to_numpy(), t.column(3).to_pylist())
            edge = np.flatnonzero(np.diff(key)) + 1
            lo, hi = np.concatenate([[0], edge]), np.concatenate([edge, [len(key)]])
            two = lo[hi - lo == 2]
            two = two[(root[two] != root[two + 1]) & sets.alike(two, two + 1, equal, similarity)[1]]
            if len(two):
                yield pa.RecordBatch.from_arrays([pa.array(node[two]), pa.array(node[two + 1])], names=["a", "b"])
            for x, y in zip(lo[hi - lo > 2].tolist(), hi[hi - lo > 2].tolist(), strict=True):
                if (root[x:y] != root[x]).any():
                    for i, j in choose(sets.part(x, y), root[x:y], equal, similarity):
                        yield pa.RecordBatch.from_arrays([pa.array(node[x:y][i]), pa.array(node[x:y][j])], names=["a", "b"])

    posted = dealt(lists.join(sketches, "node"), F.col("size")).select("key", "node", "n", "sketch", "root")
    links = posted.repartition("key").sortWithinPartitions("key").mapInArrow(pairs, "a long, b long")
    return links.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


BLOCK_PIVOTS = 32


def forest_links(sets: Sketches, root: np.ndarray, equal: int, similarity: float) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Links of a spanning forest of the greatest bounds. A long list goes in blocks, each with the list's first rows."""
    for lo in range(0, len(root), BLOCK):
        own = np.arange(lo, min(lo + BLOCK, len(root)))
        own = own if not lo else np.concatenate([np.arange(BLOCK_PIVOTS), own])
        best, link = np.full(len(own), -1.0), np.zeros(len(own), np.int64)
        done = np.zeros(len(own), bool)
        found, at = [], 0
        while True:
            done[at] = True
            bound, good = sets.alike(own, int(own[at]), equal, similarity)
            nearer = good & ~done & (bound > best)
            best[nearer], link[nearer] = bound[nearer], at
            if done.all():
                break
            at = int(np.where(done, -2.0, best).argmax())
            if best[at] >= 0:
                found.append((own[link[at]], own[at]))
        if found:
            got = np.array(found)
            yield got[:, 0], got[:, 1]


def open_links(sets: Sketches, root: np.ndarray, equal: int, similarity: float) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """All candidate pairs whose rows have different roots, block by block: memory is bounded by a block's pairs."""
    order = np.argsort(root, kind="stable")
    n = sets.n
    for lo in range(0, len(root), BLOCK):
        for to in range(lo, len(root), BLOCK):
            x, y = order[lo : lo + BLOCK], order[to : to + BLOCK]
            if root[x[0]] == root[y[-1]]:
                continue
            i, j = np.nonzero((root[x][:, None] != root[y][None]) & (np.minimum(n[x][:, None], n[y][None]) >= similarity * np.maximum(n[x][:, None], n[y][None]) - 1e-9))
            i, j = x[i], y[j]
            if lo == to:
                i, j = i[i < j], j[i < j]
            for k in range(0, len(i), 1 << 16):
                a, b = i[k : k + (1 << 16)], j[k : k + (1 << 16)]
                _, good = sets.alike(a, b, equal, similarity)
                if good.any():
                    yield a[good], b[good]


def verified(given: DataFrame, pairs: DataFrame, size: int, similarity: float) -> DataFrame:
    """The ``pairs(a, b)`` whose sets of shingles are similar enough; texts are those of ``given(node, text)``.

    Texts stay where they are: a filter of the nodes asked for lets pass about as many, and only their sets are shuffled.
    The filter is asked where the sets are made, so that a task has one Python worker.
    """
    asked = pairs.select(F.col("a").alias("node")).union(pairs.select("b")).distinct()
    wanted = bloom.build(asked, asked.count())

    def sets_of(b: pa.RecordBatch) -> pa.RecordBatch:
        b = b.filter(pa.array(wanted.value.has(b.column(0).to_numpy())))
        got = [np.unique(shingle_hashes(t, size)).view(np.int64) for t in texts_of(b.column(1))]
        return pa.RecordBatch.from_arrays([b.column(0), pa.array(got, pa.list_(pa.int64()))], names=["node", "shingles"])

    held = stored(map_arrow(given, sets_of, "node long, shingles array<long>").dropDuplicates(["node"]), "sets")
    left = pairs.join(held.withColumnsRenamed({"node": "a", "shingles": "sa"}), "a").join(held.withColumnsRenamed({"node": "b", "shingles": "sb"}), "b")
    common = F.size(F.array_intersect("sa", "sb"))
    alike = common >= F.lit(similarity) * (F.size("sa") + F.size("sb") - common)
    return stored(left.where(alike).select("a", "b"), "links")


def print_links(rows: DataFrame, total: int, differing: int = 3, pick: int = 3) -> DataFrame:
    """Links (a, b) of nodes that connect ``rows(node, print)`` of fingerprints within ``differing`` bits, as ``near_components`` does.

    Rows of one fingerprint are linked to its least node, which stands for it in the index.
    """
    prints = stored(rows.groupBy("print").agg(F.min("node").alias("first"), F.countDistinct("node").alias("copies")), "prints")
    equal = join_groups(rows.distinct(), prints.where("copies > 1"), "print", "copies", total)
    given = prints.select(F.col("first").alias("node"), F.unhex(F.lpad(F.hex("print"), 16, "0")).alias("print"))
    links = index_links(given, 8, 8 - differing, differing, covers(8, 8 - differing, pick))
    links = links.union(equal.where("node <> first").select(F.col("first"), F.col("node")))
    return links.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))


def near_groups(docs: DataFrame, size: int = 5, similarity: float = 0.8) -> DataFrame:
    """(node, root): rows in groups of two or more, where links are Jaccard similarities of word shingles of ``similarity`` or more.

    ``node`` is xxhash64(doc_id, text). Rows of equal sets are linked at once and go on as one. Fingerprints within three bits
    are candidates, found by the byte-position index and its tally. At 0.8 about ten bits of 64 differ, so keys of minima of
    the sets in random orders find the candidates that fingerprints can't; the sets' sizes, parities and a sketch of minima
    thin these. The sets themselves decide on both. In a first round only a spanning forest of each list is compared; then all pairs of a list that its links left
    apart, but for lists of two, which the first round has settled. A null text counts as empty; texts without words are
    alike; an empty table gives no rows.
    """
    given = docs.select(F.xxhash64("doc_id", "text").alias("node"), F.coalesce("text", F.lit("")).alias("text"))
    n_bands = bands(similarity)

    def sketched(b: pa.RecordBatch) -> pa.RecordBatch:
        digest, n, keys, sketch, prints = [], [], [], [], []
        for t in texts_of(b.column(1)):
            prints.append(fingerprint64(t))
            h = np.unique(shingle_hashes(t, size))
            low = minima(h, n_bands * BAND)
            digest.append(xxhash.xxh3_128_digest(h.tobytes()))
            n.append(len(h))
            # A set this small is only similar enough to its equals.
            small = len(h) + 1e-9 < similarity * (len(h) + 1)
            keys.append(b"" if small else b"".join(xxhash.xxh64_digest(x.tobytes(), k) for k, x in enumerate(low.reshape(n_bands, BAND))))
            sketch.append(low[:SKETCH].astype(np.uint8).tobytes() + parities(h))
        return pa.RecordBatch.from_arrays([b.column(0), pa.array(digest, pa.binary()), pa.array(n, pa.int32()), pa.array(keys, pa.binary()), pa.array(sketch, pa.binary()), pa.array(np.array(prints, np.uint64).view(np.int64))], names=["node", "digest", "n", "keys", "sketch", "print"])

    rows = stored(map_arrow(given, sketched, "node long, digest binary, n int, keys binary, sketch binary, print long"), "sketches")
    sets = stored(rows.groupBy("digest").agg(F.min("node").alias("first"), F.countDistinct("node").alias("copies")), "distinct")
    total = rows.count()
    equal = join_groups(rows.select("node", "digest").distinct(), sets.where("copies > 1"), "digest", "copies", total)
    equal = equal.where("node <> first").select(F.col("first").alias("a"), F.col("node").alias("b"))
    copied = stored(equal, "equal")
    # One row for each different set: all rows but the copies, which a filter finds.
    single = bloom.keep_outside(rows, F.col("node"), copied.select("b").distinct(), copied.count())
    lists = stored(shared_keys(single.where("length(keys) > 0")), "lists")
    listed = lists.select("node").distinct()
    sketches = stored(single.select("node", "n", "sketch").join(listed, "node", "left_semi").dropDuplicates(["node"]), "listed")
    near = print_links(single.where("length(keys) > 0").select("node", "print"), total)
    pairs = stored(near.union(list_pairs(lists, sketches.withColumn("root", F.col("node")), similarity, forest_links)).distinct(), "pairs")
    first = verified(given, pairs, size, similarity)
    known = sketches.join(components(first), "node", "left").withColumn("root", F.coalesce("root", "node"))
    others = stored(list_pairs(lists.where("size > 2"), known, similarity, open_links).join(pairs, ["a", "b"], "left_anti"), "pairs")
    return components(stored(copied.union(first).union(verified(given, others, size, similarity)), "near"))


def drop_near_copies(docs: DataFrame, size: int = 5, similarity: float = 0.8) -> DataFrame:
    """The rows of ``docs`` but near copies: of each group the row with the least doc_id stays; all their columns.

    Of rows equal in doc_id and text, one stays. A null doc_id comes before others. A null text counts as empty; texts
    without words have no near copies but are alike among themselves. Rows that stay aren't shuffled.
    """
    node = F.xxhash64(docs["doc_id"], docs["text"])
    groups = near_groups(docs, size, similarity)
    ids = docs.select(node.alias("node"), "doc_id")
    n = docs.count()
    if ids.select("node").distinct().count() < n:  # rows equal in id and text
        again = bloom.build(ids.select("node"), n, repeated=True)
        marked = docs.withColumns({"__node": node, "__again": bloom.may_have(again, node)})
        one = marked.where("__again").dropDuplicates(["__node"])
        docs = marked.where("not __again").unionByName(one).drop("__node", "__again")
        node = F.xxhash64(docs["doc_id"], docs["text"])
    known = groups.join(ids.distinct(), "node")
    best = known.groupBy("root").agg(F.min(F.struct("doc_id", "node")).alias("best"))
    lost = stored(known.join(best, "root").where("node <> best.node").select("node").distinct(), "lost")
    return bloom.keep_outside(docs, node, lost, lost.count())
