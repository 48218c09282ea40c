"""The corpus operators against brute force on small inputs with nulls, empties, ties, repeats and extra columns."""

from __future__ import annotations

import hashlib
import itertools
import random
import re
import zlib
from collections import Counter

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from segmatch.llm import bloom, bpe, common, exact_dedup, html_extract, language_id, licenses, packing, quality, simhash, token_files, toxicity
from segmatch.llm.queries import vocabulary

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, h string, row int, key string"
LONG = " ".join(f"word{i % 977}" for i in range(30_000))
TEXTS = [
    (1, "Hello big world, hello big world. All rights reserved."),
    (2, "Hello big  world,\thello big world.\nAll rights reserved."),
    (3, None),
    (4, ""),
    (5, " \n\t "),
    (6, LONG),
    (7, "Ünïcode ß İ Σ 漢字 😀 don't 123 <|endoftext|> x"),
    (8, "CC BY CC BY general public license"),
    (8, "CC BY CC BY general public license"),
    (None, "a null id"),
    (9, "the red fox jumps over the lazy dog and runs away from the big bad bear today"),
    (10, "the red fox jumps over the lazy dog and runs away from the big bad bear today"),
]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame([(i, t, "en", "s", 0, "x", 0, "y") for i, t in TEXTS], SCHEMA)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def test_exact_groups(docs, none):
    rows = exact_dedup.exact_groups(docs).collect()
    assert len(rows) == len(TEXTS)
    norm = lambda t: re.sub(r"[\x20\x09-\x0D]", "", t or "")
    groups: dict[str, list] = {}
    for i, t in TEXTS:
        groups.setdefault(norm(t), []).append((-len(t or ""), i is not None, i or 0, i))
    for r in rows:
        text = next(k for k in groups if hashlib.sha256(k.encode()).hexdigest() == r["text_sha256"])
        assert r["keep_id"] == min(groups[text])[3] and r["group_size"] == len(groups[text])
    assert sum(r["kept"] for r in rows) == len(groups)
    assert exact_dedup.exact_dedup(docs).count() == len(groups) and exact_dedup.exact_dedup(docs).columns == docs.columns
    assert exact_dedup.exact_groups(none).count() == 0


def test_exact_dedup_drops_only_copies(spark):
    rows = [(None, "same text"), (None, "sametext"), (None, "unique one"), (None, "unique two"), (1, "same  text"), (2, "a b c"), (2, "a  bc"), (2, "abc"), (2, "other"), (3, "a b c "), (3, "kept too"), (4, None), (4, ""), (4, "x")]
    df = spark.createDataFrame([(i, t, k) for k, (i, t) in enumerate(rows)], "doc_id long, text string, h int")
    key = lambda i, t: (i, (t or "").replace(" ", ""), len(t or ""))
    want = Counter((r["doc_id"], r["text_sha256"]) for r in exact_dedup.exact_groups(df).collect() if r["kept"])
    kept = exact_dedup.exact_dedup(df)
    got = Counter((r["doc_id"], hashlib.sha256(key(r["doc_id"], r["text"])[1].encode()).hexdigest()) for r in kept.collect())
    assert got == want and kept.columns == df.columns and sum(got.values()) == len({(t or "").replace(" ", "") for _, t in rows})


def test_bloom_filter_misses_no_repeat(spark):
    key = lambda i: xxhash.xxh64_intdigest(str(i)) - (1 << 63)
    df = spark.createDataFrame([(key(i % 700),) for i in range(1000)], "k long").repartition(5)
    again = bloom.build(df, 1000, repeated=True).value.has(np.array([key(i) for i in range(700)]))
    assert again[:300].all() and again[300:].sum() < 20  # most of the others pass by
    seen = bloom.build(df, 1000).value.has(np.array([key(i) for i in range(2000)]))
    assert seen[:700].all() and seen[700:].sum() < 20
    full = bloom.build(df, 1000, repeated=True, most=1 << 16)
    assert full.value.bits == 1 << 16 and full.value.has(np.array([key(i) for i in range(300)])).all()
    rows = spark.createDataFrame([(i, key(i)) for i in range(1500)], "i long, x long")
    left = bloom.keep_outside(rows, F.col("x"), df.distinct(), 700)
    assert sorted(r["i"] for r in left.collect()) == list(range(700, 1500)) and left.columns == ["i", "x"]
    assert bloom.keep_outside(rows, F.col("x"), df.where("false"), 0).count() == 1500


@pytest.mark.parametrize("most", [1 << 30, 1 << 9])
def test_exact_dedup_by_ranges_of_hashes(spark, docs, most):
    rows = [(i, f"text {i % 40}" + " " * (i % 3)) for i in range(120)] + [(None, None), (None, ""), (500, "alone"), (500, "al one"), (500, "alone")]
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumn("__x", F.lit(1))
    want = sorted(map(tuple, exact_dedup.exact_groups(df).drop("kept").collect()), key=str)
    assert sorted(map(tuple, exact_dedup._decided(df, "doc_id", "text", most).select("doc_id", "keep_id", "group_size", F.lower(F.hex("h"))).collect()), key=str) == want
    kept = exact_dedup.exact_dedup(df, most=most)
    assert kept.columns == df.columns and sorted((r["doc_id"] or -1, (r["text"] or "").replace(" ", "")) for r in kept.collect()) == sorted([(min(i for i in range(120) if i % 40 == k and i % 3 == 2), f"text{k}") for k in range(40)] + [(-1, ""), (500, "alone")])


def test_bpe_round_trip(docs, none):
    from segmatch import _tokenizer_assets
    import tiktoken

    path = vocabulary("byte_bpe_50k.tiktoken")
    ranks = bpe.load_ranks(path)
    own = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    want = sorted((i or 0, len(x := own.encode_ordinary(t or "")), hashlib.sha256(np.array(x, "<u4").tobytes()).hexdigest(), hashlib.sha256((t or "").encode()).hexdigest()) for i, t in TEXTS)
    got = bpe.round_trip(docs, path, _tokenizer_assets.PATTERN).collect()
    assert sorted((r[0] or 0, *r[1:]) for r in got) == want
    coder = bpe.encoder(path, _tokenizer_assets.PATTERN)
    rng = random.Random(2)
    for _ in range(3000):
        s = "".join(rng.choice(["a", "th", "E", " ", "  ", "\n", "é", "\x1c", "\x85", "9", "..", "'s", "漢", "😀"]) for _ in range(rng.randrange(20)))
        assert np.frombuffer(coder.packed([s])[0], "<u4").tolist() == own.encode_ordinary(s), repr(s)
    odd = r"[^\s]+|\s"
    other = tiktoken.Encoding("odd", pat_str=odd, mergeable_ranks=ranks, special_tokens={})
    for s in ("a  b. c.d", " x, y", "don't 12 é\n", ""):
        assert np.frombuffer(bpe.encoder(path, odd).packed([s])[0], "<u4").tolist() == other.encode_ordinary(s)
    pieces = bpe.decode(bpe.encode(docs, path, _tokenizer_assets.PATTERN), path, _tokenizer_assets.PATTERN)
    assert Counter(bytes(r["bytes"]).decode() for r in pieces.collect()) == Counter(t or "" for _, t in TEXTS)
    assert bpe.round_trip(none, path, _tokenizer_assets.PATTERN).count() == 0


def best_fit_bins(lengths, capacity):
    rooms: list[int] = []
    for n in sorted(lengths, reverse=True):
        fit = [r for r in rooms if r >= n]
        if fit:
            rooms.remove(min(fit))
            rooms.append(min(fit) - n)
        else:
            rooms.append(capacity - n)
    return len(rooms)


@pytest.mark.parametrize("seed", range(20))
def test_plan_is_best_fit_decreasing(seed):
    rng = random.Random(seed)
    lengths = [rng.randint(1, 50) for _ in range(rng.randrange(1, 300))]
    rows = packing.plan(Counter(lengths), 50)
    bins: dict[int, list] = {}
    for length, lo, hi, first, at in rows:
        for k in range(hi - lo):
            bins.setdefault(first + k, []).append((at, length))
    assert sum(map(len, bins.values())) == len(lengths) and len(bins) == best_fit_bins(lengths, 50)
    for parts in bins.values():
        parts.sort()
        assert parts[0][0] == 0 and all(a + n == b for (a, n), (b, _) in itertools.pairwise(parts)) and sum(parts[-1]) <= 50


def test_pack(docs, none):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(vocabulary("byte_bpe_50k.json"))
    tok.encode_special_tokens = True
    ids = {i: [*tok.encode(t or "", add_special_tokens=False).ids, 0] for i, t in TEXTS}
    got = packing.pack(docs, vocabulary("byte_bpe_50k.json"), with_ids=True)
    rows = got.collect()
    for r in rows:
        part = ids[r["doc_id"]][r["start"] : r["start"] + r["length"]]
        assert list(r["ids"]) == part and r["ids_crc32"] == zlib.crc32(np.array(part, "<u4").tobytes())
    assert sum(r["length"] for r in rows) == sum(len(ids[i]) for i, _ in TEXTS)
    full = packing.sequences(got).collect()
    assert all(len(r["ids"]) <= 2048 for r in full) and sum(len(r["ids"]) for r in full) == sum(r["length"] for r in rows)
    assert packing.pack(none, vocabulary("byte_bpe_50k.json")).count() == 0


def test_token_files(spark, docs, none):
    from tokenizers import Tokenizer

    path = vocabulary("word_bpe_49k.json")
    tok = Tokenizer.from_file(path)
    tok.encode_special_tokens = True
    out = token_files.new_dir(spark)
    token_files.write_files(docs, path, out)
    rows = sorted(token_files.read_digests(spark, out).collect(), key=lambda r: r["start"])
    at = 0
    for r in rows:
        ids = next([*tok.encode(t or "", add_special_tokens=False).ids, 2] for i, t in TEXTS if i == r["doc_id"])
        assert (r["start"], r["n_tokens"], r["ids_crc32"]) == (at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        at += len(ids)
    assert [r["doc_id"] for r in rows] == sorted([i for i, _ in TEXTS], key=lambda i: (i is not None, i or 0))
    assert sum(len(r["ids"]) for r in token_files.read_files(spark, out).collect()) == at
    empty = token_files.new_dir(spark)
    token_files.write_files(none, path, empty)
    assert token_files.read_digests(spark, empty).count() == 0


@pytest.mark.parametrize("seed", range(10))
def test_huffman(seed):
    rng = np.random.default_rng(seed)
    counts = np.floor(rng.pareto(0.6, 300) * 3).astype(np.int64)
    counts[:2] += 1
    lengths = token_files.code_lengths(counts, 12)
    used = counts > 0
    assert (lengths[used] > 0).all() and lengths.max() <= 12 and np.sum(0.5 ** lengths[used].astype(float)) <= 1 + 1e-12
    ids = rng.choice(np.flatnonzero(used), 3000)
    codes = token_files.canonical(lengths)
    blocks = [ids[:1], ids[1:700], ids[700:]]
    coded = [token_files.encode_block(b, codes, lengths) for b in blocks]
    back = token_files.Decoder(lengths).many([p for p, _ in coded], [c for _, c in coded], np.array([len(b) for b in blocks]))
    assert (back == ids).all()


def test_lengths_are_optimal_without_a_limit():
    import heapq

    counts = [5, 9, 12, 13, 16, 45]
    heap = list(counts)
    heapq.heapify(heap)
    cost = 0
    while len(heap) > 1:
        a, b = heapq.heappop(heap), heapq.heappop(heap)
        cost += a + b
        heapq.heappush(heap, a + b)
    assert int((token_files.code_lengths(np.array(counts), 10) * np.array(counts)).sum()) == cost


def test_covers():
    for n, shared, pick in ((8, 5, 3), (8, 5, 4), (16, 7, 3)):
        sets = [set(c) for c in simhash.covers(n, shared, pick)]
        assert all(any(s <= set(c) for s in sets) for c in itertools.combinations(range(n), shared))


def brute_components(prints, most):
    up = list(range(len(prints)))
    for i, j in itertools.combinations(range(len(prints)), 2):
        if (prints[i] ^ prints[j]).bit_count() <= most:
            a, b = up[i], up[j]
            up = [min(a, b) if x in (a, b) else x for x in up]
    return up


def test_near_components(spark, docs, none):
    rng = random.Random(4)
    base = [f"w{rng.randrange(400)}" for _ in range(120)]
    more = []
    for i in range(30):
        words = list(base)
        for _ in range(i % 4):
            words[rng.randrange(120)] = f"z{rng.randrange(99)}"
        more.append((100 + i, " ".join(words)))
    rows = [x for x in TEXTS if x[0] is not None] + more
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = sorted(map(tuple, simhash.near_components(df).select("doc_id", "fingerprint", "component_id").collect()))

    def print_of(t):
        words = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        grams = [" ".join(words[i : i + 3]) for i in range(max(1, len(words) - 2))] if words else []
        h = [xxhash.xxh64_intdigest(g.encode(), 42) for g in grams]
        return sum(1 << b for b in range(64) if sum(x >> b & 1 for x in h) * 2 > len(h))

    prints = [print_of(t) for _, t in rows]
    roots = brute_components(prints, 3)
    least = {r: min(rows[i][0] for i in range(len(rows)) if roots[i] == r) for r in set(roots)}
    assert got == sorted((i, f"{p:016x}", least[r]) for (i, _), p, r in zip(rows, prints, roots, strict=True))
    assert simhash.near_components(docs).count() == len(TEXTS) and simhash.near_components(none).count() == 0


def test_near_copies_against_brute_force(spark, docs):
    rng = random.Random(7)
    rows, n = [], 0
    for g in range(12):
        base = [f"g{g}w{rng.randrange(300)}" for _ in range(200)]
        for _ in range(1 + g % 4):
            words = list(base)
            for _ in range(rng.randrange(4)):
                words[rng.randrange(200)] = f"x{rng.randrange(9999)}"
            rows.append((n, " ".join(words)))
            n += 1
    sets = [{tuple(w[i : i + 5]) for i in range(len(w) - 4)} for w in (t.split() for _, t in rows)]
    up = list(range(n))
    for i, j in itertools.combinations(range(n), 2):
        if len(sets[i] & sets[j]) / len(sets[i] | sets[j]) >= 0.8:
            a, b = up[i], up[j]
            up = [min(a, b) if x in (a, b) else x for x in up]
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumn("extra", F.lit(1))
    kept = simhash.drop_near_copies(df)
    assert sorted(r["doc_id"] for r in kept.collect()) == sorted(set(up)) and kept.columns == df.columns
    assert simhash.drop_near_copies(docs).count() <= len(TEXTS)


def near_roots(texts):
    """The first row of each group of near copies, by brute force."""
    sets = [{tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} for w in (t.split() for t in texts)]
    up = list(range(len(texts)))
    for i, j in itertools.combinations(range(len(texts)), 2):
        if len(sets[i] & sets[j]) / len(sets[i] | sets[j]) >= 0.8:
            a, b = up[i], up[j]
            up = [min(a, b) if x in (a, b) else x for x in up]
    return set(up)


def wrongly_kept(spark, texts):
    """Numbers of near copies kept and of other texts lost."""
    kept = {r["doc_id"] for r in simhash.drop_near_copies(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    want = near_roots(texts)
    return len(kept - want), len(want - kept)


def test_near_copies_by_fingerprints(spark, monkeypatch):
    """Without the keys of minima, the fingerprints' index alone finds copies within three bits, and the sets decide on them."""
    rng = random.Random(19)
    base = [f"p{i}" for i in range(400)]
    texts = [" ".join(base)]
    while len(texts) < 30:
        words = list(base)
        words[rng.randrange(400)] = f"z{rng.randrange(1 << 30)}"
        texts.append(" ".join(words))
    texts += ["".join(f"u{g}x{i} " for i in range(90)) for g in range(10)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    monkeypatch.setattr(simhash, "list_pairs", lambda lists, *_: lists.select(F.col("node").alias("a"), F.col("node").alias("b")).limit(0))
    want = sorted({r["component_id"] for r in simhash.near_components(df).collect()})
    assert sorted(r["doc_id"] for r in simhash.drop_near_copies(df).collect()) == want and len(want) < 25


def test_near_copies_of_other_lengths(spark):
    rng = random.Random(11)
    texts = []
    for g in range(40):
        base = [f"g{g}w{rng.randrange(5000)}" for _ in range(204)]
        for more in (0, 20, 48, 55):
            texts.append(" ".join(base + [f"n{rng.randrange(1 << 30)}" for _ in range(more)]))
        other = [f"h{g}w{rng.randrange(5000)}" for _ in range(204)]
        at = rng.randrange(160)
        texts += [" ".join(other), " ".join(other[:at] + other[at + 34 :])]
        short = [f"s{g}w{i}" for i in range(9)]
        texts += [" ".join(short[:8]), " ".join(short), f"t{g} a", f"t{g} b", f"T{g} a"]
    lower = [t.lower() for t in texts]
    assert near_roots(lower) != set(range(len(texts)))
    kept = {r["doc_id"] for r in simhash.drop_near_copies(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    assert (len(kept - near_roots(lower)), len(near_roots(lower) - kept)) == (0, 0)


def test_candidate_bound():
    for s in (0.7, 0.8, 0.9):
        assert (1 - s**simhash.BAND) ** simhash.bands(s) <= simhash.MISS
    rng = np.random.default_rng(5)
    same = []
    for _ in range(60):
        h = rng.integers(0, 1 << 64, 250, np.uint64, endpoint=False)
        same.append((simhash.minima(h[:200], 112) == simhash.minima(h, 112)).mean())
    assert abs(np.mean(same) - 0.8) < 0.02


def test_near_copies_of_equal_vocabulary(spark):
    rng = random.Random(12)
    lines = [" ".join(f"l{k}w{i}" for i in range(10)) for k in range(30)]
    texts = []
    for _ in range(40):
        rng.shuffle(lines)
        texts += [" ".join(lines), " ".join([*lines[:-2], lines[-1], lines[-2]])]
    assert len(near_roots(texts)) == 40
    assert wrongly_kept(spark, texts) == (0, 0)


def test_lists_lose_no_pair():
    rng = np.random.default_rng(6)
    sketch = rng.integers(0, 256, (2500, simhash.SKETCH + simhash.PARITIES // 8)).astype(np.uint8)
    sketch[1250:] = sketch[:1250]
    sets = simhash.Sketches.of(np.full(2500, 300), [x.tobytes() for x in sketch])
    pairs = lambda f, root: {(min(a, b), max(a, b)) for i, j in f(sets, root, simhash.least_equal(0.8), 0.8) for a, b in zip(i.tolist(), j.tolist(), strict=True)}
    want = {(i, i + 1250) for i in range(1250)}
    assert pairs(simhash.open_links, np.arange(2500)) == want
    assert pairs(simhash.open_links, np.r_[np.arange(1250), np.arange(1250)]) == set()
    assert pairs(simhash.forest_links, np.arange(2500)) <= want


def test_large_lists_are_cut(spark, monkeypatch):
    """With lists cut from three nodes up, the same links are found."""
    rng = random.Random(14)
    base = [f"c{i}" for i in range(90)]
    texts = []
    for _ in range(60):
        words = list(base)
        for _ in range(rng.randrange(6)):
            words[rng.randrange(90)] = f"z{rng.randrange(1 << 30)}"
        texts.append(" ".join(words))
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    want = sorted(map(tuple, simhash.near_components(df).collect()))
    monkeypatch.setattr(simhash, "SPLIT", 3)
    assert wrongly_kept(spark, texts) == (0, 0)
    assert sorted(map(tuple, simhash.near_components(df).collect())) == want


def test_parities_reject_no_similar_pair():
    rng = np.random.default_rng(8)
    for n in (5, 40, 300, 3000, 30000):
        for _ in range(20):
            a = np.unique(rng.integers(0, 1 << 64, n, np.uint64, endpoint=False))
            out, more = int(rng.integers(0, n // 4 + 1)), int(rng.integers(0, n // 4 + 1))
            b = np.unique(np.concatenate([a[out:], rng.integers(0, 1 << 64, more, np.uint64, endpoint=False)]))
            same = len(np.intersect1d(a, b))
            both = simhash.Sketches.of(np.array([len(a), len(b)]), [bytes(simhash.SKETCH) + simhash.parities(x) for x in (a, b)])
            bound, _ = both.alike(np.array([0]), 1, 0, 0.8)
            assert bound[0] >= same / (len(a) + len(b) - same) - 1e-9
            if n <= 40:
                assert bound[0] - same / (len(a) + len(b) - same) < 0.1


def test_near_copies_with_repeated_rows(spark):
    text = " ".join(f"r{i}" for i in range(60))
    rows = [(None, text), (None, text), (3, text), (4, text + " more"), (5, "other text"), (5, "other text"), (5, "another one"), (6, None), (7, ""), (8, " ")]
    kept = simhash.drop_near_copies(spark.createDataFrame(rows, "doc_id long, text string").withColumn("node", F.lit("x")))
    assert kept.columns == ["doc_id", "text", "node"]
    assert sorted(((r["doc_id"] or 0, (r["text"] or "")[:5]) for r in kept.collect())) == [(0, "r0 r1"), (5, "anoth"), (5, "other"), (6, "")]


def test_large_group_of_near_copies(spark):
    rng = random.Random(13)
    base = [f"b{i}" for i in range(150)]
    texts = []
    for _ in range(700):
        words = list(base)
        for _ in range(rng.randrange(8)):
            words[rng.randrange(150)] = f"z{rng.randrange(1 << 30)}"
        texts.append(" ".join(words))
    assert wrongly_kept(spark, texts) == (0, 0)


def test_components_of_long_chains(spark):
    edges = [(i, i + 1) for i in range(60)] + [(100, i) for i in range(101, 160)] + [(200, 200)]
    got = common.components(spark.createDataFrame(edges, "a long, b long")).collect()
    roots = {r["node"]: r["root"] for r in got}
    assert len({roots[i] for i in range(61)}) == 1 and len({roots[i] for i in range(100, 160)}) == 1 and len(set(roots.values())) == 2


PAGE = """<!DOCTYPE html><html><head><title>T</title><style>p{}</style><script>var t="</p>";</script></head><body>
<nav><ul><li><a href="/a">Menu</a></ul></nav><div class="ad">Buy</div>%s<footer>&copy; site</footer></body></html>"""


def test_html_main_text(spark):
    article = "<article><header><h1>Big &amp; bold</h1><div>by me</div></header><p>One\n two<br>three<p>Vier &euro;<div class='comments'><p>nice</div><form>x</form></article>"
    assert html_extract.main_text(PAGE % article, set()) == "Big & bold\nOne two three\nVier €"
    assert html_extract.main_text("", set()) == "" and html_extract.main_text("plain <b>text", set()) == "plain text"
    assert html_extract.common_lines([1, 2, 3, 4, 2], [2, 3, 9, 2]) == [1, 2, 4]
    rng = random.Random(1)
    for _ in range(200):
        a, b = ([rng.randrange(5) for _ in range(rng.randrange(9))] for _ in range(2))
        best = max((len(s) for k in range(len(a) + 1) for s in itertools.combinations(a, k) if is_sub(s, b)), default=0)
        assert len(html_extract.common_lines(a, b)) == best


def is_sub(s, b):
    it = iter(b)
    return all(x in it for x in s)


def test_html_differencing(spark):
    body = lambda i: "<body><div>Site name</div><div>Good links here</div>" + "".join(f"<p>Own line {i} {k}</p>" for k in range(8)) + "<div>Call us now</div></body>"
    rows = [(i, f"http://h.example/{i:03}", body(i)) for i in range(40)] + [(100, "http://x.example/", body(100)), (101, None, None), (102, "http://h.example/001?a", body(1))]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("key", F.lit("k"))
    got = {r["page_id"]: r for r in html_extract.extract(df).collect()}
    assert len(got) == len(rows) and got[101]["text"] == "" and got[101]["n_chars"] == 0
    assert got[7]["text"] == "\n".join(f"Own line 7 {k}" for k in range(8))
    assert got[100]["text"].startswith("Site name")  # alone on its host
    assert html_extract.extract(df.where("page_id < 0")).count() == 0


def test_licenses(spark, docs, none):
    scan = licenses.Scanner().scan
    assert scan("CC BY CC BY general public license")[:5] == (7, 3, 0, 4, "cc-by,gpl")
    assert scan("Licensed under the Apache License, Version 2.0.")[5] == "apache-2.0"
    assert scan("GNU Lesser General Public License v2.1 or later")[5] == "gpl,lgpl-2.1+"
    assert scan("permits, committed")[5:] == ("", 0.0)
    assert len(licenses.build_rules()) > 300
    assert licenses.scan_licenses(docs).count() == len(TEXTS) and licenses.scan_licenses(none).count() == 0


def samples(pattern, rng):
    """A random text that the parsed regex matches."""
    out = []
    for op, arg in pattern:
        op = str(op)
        if op == "LITERAL":
            out.append(chr(arg))
        elif op in ("ANY", "CATEGORY"):
            out.append("x")
        elif op == "IN":
            kind, x = rng.choice(arg)
            out.append(chr(x) if str(kind) == "LITERAL" else {"CATEGORY_DIGIT": "7", "CATEGORY_WORD": "x"}[str(x)])
        elif op == "BRANCH":
            out.append(samples(rng.choice(arg[1]), rng))
        elif op == "SUBPATTERN":
            out.append(samples(arg[3], rng))
        elif op in ("MAX_REPEAT", "MIN_REPEAT"):
            out += [samples(arg[2], rng) for _ in range(rng.randint(arg[0], min(arg[1], arg[0] + 1)))]
        else:
            assert op == "ASSERT", op
    return "".join(out)


def test_every_licence_rule_fires():
    rng = random.Random(3)
    dead = set()
    for r in licenses.build_rules():
        one, parsed = licenses.Scanner([r]), re._parser.parse(r.regex.pattern)
        for _ in range(20):
            text = samples(parsed, rng).encode("latin-1")
            if r.regex.search(b" %s " % text) and not one.detections(b" %s " % text):
                dead.add(r)
    assert len(dead) == 0
    scan = licenses.Scanner().scan
    assert scan("Released under GPLv2.")[5] == "gpl-2.0" and scan("LGPLv3")[5] == "lgpl-3.0" and scan("AGPLv3 or later")[5] == "agpl-3.0+"
    assert scan("for noncommercial use")[5] == "non-commercial" and scan("the AGPL v1")[5] == "agpl-1.0" and scan("MPLv2")[5] == "mpl-2.0"


def test_quality_counts(docs, none):
    assert quality.base_counts("a b c a b c\n\na b c a b c\nx |") == (14, 14, 1, 1, 12)
    assert quality.repeat_words("a a a a".split()) == 4 and quality.repeat_words("a a a".split()) == 0
    model = quality.Crf(np.zeros((2, quality.N_FEATURES)), np.zeros((2, 2)))
    rows = quality.rules(docs, model).collect()
    assert len(rows) == len(TEXTS) and quality.rules(none, model).count() == 0


def test_training_reads_whole_texts(spark, monkeypatch):
    seen = []
    monkeypatch.setattr(quality, "fit_crf", lambda seqs: seen.extend(seqs))
    n = 2 * quality.MOST_LINES + 5
    df = spark.createDataFrame([(1, "\n".join(f"line {i} of a text" for i in range(n))), (2, "a\nb")], "doc_id long, text string")
    quality.fit(df, spark.createDataFrame([(1, 1), (2, 0)], "doc_id long, quality int"))
    assert sorted(len(x) for x, _ in seen) == [2, 5, quality.MOST_LINES, quality.MOST_LINES] and all(len(x) == len(y) for x, y in seen)
    assert sum(x[:, 17].sum() for x, _ in seen) == 4  # first and last lines


def test_viterbi_of_lines():
    rng = np.random.default_rng(3)
    model = quality.Crf(rng.normal(size=(2, quality.N_FEATURES)), rng.normal(size=(2, 2)))
    docs = [rng.random((n, quality.N_FEATURES)).astype(np.float32) for n in (3, 1, 6, 0)]
    for x, got in zip(docs, model.viterbi(docs), strict=True):
        score = lambda y, x=x: sum(x[i] @ model.state[y[i]] for i in range(len(y))) + sum(model.step[a, b] for a, b in itertools.pairwise(y))
        if len(x):
            best = max(itertools.product((0, 1), repeat=len(x)), key=score)
            assert abs(score(best) - score(tuple(got))) < 1e-6


def test_language(spark, sf, none):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    profiles = language_id.fit(docs)
    got = language_id.identify(docs, profiles).join(docs.select("doc_id", "lang"), "doc_id").where("held_out").collect()
    assert sum(r["lang_pred"] == r["lang"] for r in got) >= 0.97 * len(got) > 0
    assert profiles.predict(None) == profiles.predict("") == profiles.predict("12 !") == ("und", 0.0)
    assert language_id.Profiles.of({}).predict("abc") == ("und", 0.0)
    assert language_id.fit(none).languages == [] and language_id.identify(none, profiles).count() == 0


def ordinal_case(seed, grades):
    rng = np.random.default_rng(seed)
    x = rng.random((40, 6)) * (rng.random((40, 6)) < 0.5)
    row, col = np.nonzero(x)
    return x, row, col, x[row, col], rng.integers(0, grades, 40)


@pytest.mark.parametrize("grades", [2, 3, 5])
def test_ordinal_likelihood_and_gradient(grades):
    x, row, col, val, grade = ordinal_case(grades, grades)
    rng = np.random.default_rng(1)
    w, cuts = rng.normal(size=6), np.sort(rng.normal(size=grades - 1) * 2)
    value, gradient = toxicity.likelihood(w, cuts, row, col, val, grade, 0.01)
    below = lambda k, m: 0.0 if k < 0 else 1.0 if k >= grades - 1 else 1 / (1 + np.exp(m - cuts[k]))
    want = -np.mean([np.log(below(g, m) - below(g - 1, m)) for g, m in zip(grade, x @ w, strict=True)]) + 0.005 * (w**2).sum()
    assert abs(value - want) < 1e-9
    for i in range(len(gradient)):
        step = np.zeros(len(gradient))
        step[i] = 1e-6
        up, down = (toxicity.likelihood(w + s * step[:6], cuts + s * step[6:], row, col, val, grade, 0.01)[0] for s in (1, -1))
        assert abs((up - down) / 2e-6 - gradient[i]) < 1e-5


def test_ordinal_fit_orders_grades():
    rng = np.random.default_rng(3)
    x = rng.random((600, 4))
    hidden = x @ np.array([4.0, -3.0, 2.0, 0.0]) + rng.logistic(size=600) * 0.3
    grade = np.digitize(hidden, [0.5, 1.5, 3.0])
    row, col = np.nonzero(x)
    w, cuts = toxicity.fit_ordinal(row, col, x[row, col], grade, 4)
    assert (np.diff(cuts) > 0).all() and w[0] > w[2] > 0 > w[1]
    expected, over = toxicity.Severity({}, w, cuts).expected(x @ w)
    # As good as the model that made the grades: the same weights and cuts over the scale of the noise.
    true, _ = toxicity.Severity({}, np.zeros(4), np.array([0.5, 1.5, 3.0]) / 0.3).expected(x @ np.array([4.0, -3.0, 2.0, 0.0]) / 0.3)
    assert (np.rint(expected) == grade).mean() > (np.rint(true) == grade).mean() - 0.02 and np.corrcoef(expected, true)[0, 1] > 0.98 and ((over >= 0) & (over <= 1)).all()


def test_severity_against_plain_sums(spark, docs):
    model = toxicity.Severity({f: i for i, f in enumerate(sorted({x for w in ("hello", "bears", "fox", "cc") for x in toxicity.word_features(w)}))}, np.array([0.5, -1.0, 2.0, 0.25, 1.5, -0.5])[: len({x for w in ("hello", "bears", "fox", "cc") for x in toxicity.word_features(w)})], np.array([0.4, 1.1, 2.0]))
    for r in toxicity.severity(docs, model).collect():
        texts = [t for i, t in TEXTS if i == r["doc_id"]]
        counts = toxicity.features_of(texts[0] or "")
        margin = sum(model.weights[c] * np.log1p(counts[f]) for f, c in model.features.items())
        over = [1 / (1 + np.exp(cut - margin)) for cut in model.cuts]
        assert abs(r["severity"] - sum(over)) < 1e-9 and abs(r["p_toxic"] - over[0]) < 1e-9 and r["grade"] == round(sum(over)) and r["toxic"] == (over[0] >= 0.5)


def test_toxicity(spark, docs, none):
    rows = [(i, "you utter idiot moron" if i % 4 == 0 else "a calm and kind text " + str(i)) for i in range(80)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    labels = spark.createDataFrame([(i, 1, int(i % 4 == 0)) for i in range(60)] + [(None, 1, 1), (61, None, None)], "doc_id long, quality int, toxic int")
    model = toxicity.fit_labels(df, labels)
    got = toxicity.severity(df, model).where("doc_id >= 60").collect()
    assert all(r["toxic"] == (r["doc_id"] % 4 == 0) and 0 <= r["severity"] <= 2 for r in got)
    assert model.cuts[0] <= model.cuts[1]
    assert toxicity.fit_labels(df, labels.where('doc_id < 0')) is toxicity.NOTHING_TOXIC
    assert toxicity.drop_toxic(df, model).count() == 60 and toxicity.severity(none, model).count() == 0
    assert not any(r["toxic"] for r in toxicity.severity(docs, toxicity.NOTHING_TOXIC).collect())


def test_ordered_start(spark):
    rows = [(i, i % 5) for i in range(100)] + [(None, 7), (None, 8)]
    df = spark.createDataFrame(rows, "id long, n long").withColumn("tie", F.monotonically_increasing_id())
    got = {r["id"]: r["s"] for r in common.ordered_start(df, "id", "n", "tie", "s").collect() if r["id"] is not None}
    at = 15
    for i in range(100):
        assert got[i] == at
        at += i % 5


def test_pipeline_stages(spark, sf):
    """Each stage against a plain decision on its own input."""
    import corpus_pipeline

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    names = docs.columns

    def wanted(name, rows):
        if name == "language":
            profiles = language_id.fit(docs)
            return {i for i, t in rows.items() if profiles.predict(t)[0] != "und"}
        if name == "toxicity":
            model = toxicity.fit_labels(docs, labels)
            counts = {i: toxicity.features_of(t) for i, t in rows.items()}
            margin = {i: sum(model.weights[c] * np.log1p(n[f]) for f, c in model.features.items()) for i, n in counts.items()}
            return {i for i, m in margin.items() if m < model.cuts[0]}
        if name == "exact":
            groups = {}
            for i, t in rows.items():
                groups.setdefault(re.sub(r"[\x20\x09-\x0D]", "", t), []).append((-len(t), i))
            return {min(g)[1] for g in groups.values()}
        ids = sorted(rows)
        return {ids[k] for k in near_roots([re.sub("[A-Z]", lambda m: m[0].lower(), rows[i]) for i in ids])}

    for name, stage in corpus_pipeline.STAGES[:-1]:
        rows = {r["doc_id"]: r["text"] or "" for r in docs.collect()}
        want = wanted(name, rows)
        docs = common.stored(stage(spark, docs, sf), name)
        assert docs.columns == names and {r["doc_id"] for r in docs.collect()} == want and docs.count() == len(want), name
    packed = corpus_pipeline.STAGES[-1][1](spark, docs, sf)
    assert packed.select("doc_id").distinct().count() == docs.count() and packed.agg(F.max(F.col("offset") + F.col("length"))).first()[0] <= 2048
    assert [n for n, _ in corpus_pipeline.STAGES] == ["language", "toxicity", "exact", "near", "packing"]
