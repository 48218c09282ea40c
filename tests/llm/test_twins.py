"""The corpus operators against independent twins: SQL, plain Python and other parsers, on whole given tables and random cases."""

from __future__ import annotations

import itertools
import random
import re
from collections import Counter
from html.parser import HTMLParser

import duckdb
import numpy as np
import pytest

from segmatch.llm import common, html_extract, language_id, licenses, packing, quality, queries, token_files
from segmatch.llm.common import table
from segmatch.llm.queries import vocabulary

LICENSE_SQL = r"""
WITH t AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
p AS (SELECT * FROM (VALUES (['cc', 'by'], 'cc-by'), (['general', 'public', 'license'], 'gpl'), (['all', 'rights', 'reserved'], 'reserved')) v(phrase, label)),
h AS (SELECT doc_id, label, unnest(list_filter(range(0, len(w)), lambda i: w[i + 1:i + len(phrase)] = phrase)) AS pos FROM t, p)
SELECT t.doc_id, len(w) AS n_words, count(pos) AS n_base, min(pos) AS first_word, max(pos) AS last_word, coalesce(string_agg(DISTINCT label, ',' ORDER BY label), '') AS base_labels
FROM t LEFT JOIN h USING (doc_id) GROUP BY t.doc_id, len(w)"""

QUALITY_SQL = r"""
WITH t AS (SELECT doc_id, coalesce(text, '') AS text FROM documents),
w AS (SELECT doc_id, text, regexp_extract_all(text, '[^\x20\x09-\x0D]+') AS w, string_split(text, chr(10)) AS l FROM t),
g AS (SELECT doc_id, i, w[i:i + 2] AS g FROM (SELECT doc_id, w, unnest(range(1, len(w) - 1)) AS i FROM w)),
r AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, g) AS n FROM g) WHERE n > 1),
k AS (SELECT doc_id, count(DISTINCT p) AS n FROM (SELECT doc_id, unnest([i, i + 1, i + 2]) AS p FROM r) GROUP BY doc_id),
d AS (SELECT doc_id, sum(n - 1) AS n FROM (SELECT doc_id, line, count(*) AS n FROM (SELECT doc_id, unnest(l) AS line FROM w) WHERE regexp_matches(line, '[^\x20\x09-\x0D]') GROUP BY doc_id, line) GROUP BY doc_id)
SELECT doc_id, len(w) AS n_words, coalesce(list_sum(list_transform(w, lambda x: length(x))), 0)::BIGINT AS word_chars, len(regexp_extract_all(text, '[#*$%&|<>]')) AS n_symbols,
coalesce(d.n, 0)::BIGINT AS n_dup_lines, coalesce(k.n, 0)::BIGINT AS n_repeat_words, len(w) < 50 OR 100 * coalesce(k.n, 0) > 50 * len(w) AS base_failed
FROM w LEFT JOIN k USING (doc_id) LEFT JOIN d USING (doc_id)"""


def same_as_sql(spark, sf, found, sql):
    con = duckdb.connect()
    for t in ("documents", "labels"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    want = con.execute(sql)
    cols = [c[0] for c in want.description]
    assert sorted(map(tuple, found.select(*cols).collect())) == sorted(want.fetchall())


def test_license_base_columns_equal_sql(spark, sf):
    same_as_sql(spark, sf, queries.op8_license_scan(spark, sf), LICENSE_SQL)


def test_quality_base_columns_equal_sql(spark, sf):
    same_as_sql(spark, sf, queries.op10_quality_rules(spark, sf), QUALITY_SQL)


def test_suppression_against_all_pairs():
    rng = random.Random(3)
    rules = [licenses.Rule(f"l{i}", b" ", rng.randrange(4), 0.5, re.compile(b"x")) for i in range(12)]
    for _ in range(300):
        found = []
        for _ in range(rng.randrange(1, 40)):
            a = rng.randrange(30)
            found.append((a, a + rng.randrange(1, 15), rng.choice(rules)))
        fake = [licenses.Rule(r.label, b" ", r.priority, r.confidence, Spans(a, b)) for a, b, r in found]
        got = licenses.Scanner(fake).detections(b" ")
        want = []
        for a, b, r in sorted(((a, b, r) for (a, b, _), r in zip(found, fake, strict=True)), key=lambda d: (d[2].priority, d[0] - d[1], d[0], d[2].label)):
            if not any(x <= a and b <= y for x, y, _ in want):
                want.append((a, b, r))
        assert sorted((a, b, r.label) for a, b, r in got) == sorted((a, b, r.label) for a, b, r in want)


class Spans:
    """A pattern that is found at one given place."""

    def __init__(self, start, end):
        self.place = (start, end)

    def finditer(self, text):
        class Match:
            start, end = (lambda s, x=x: x for x in self.place)

        return [Match()]


@pytest.mark.parametrize("seed", range(15))
def test_viterbi_against_all_labellings(seed):
    rng = np.random.default_rng(seed)
    model = quality.Crf(rng.normal(size=(2, quality.N_FEATURES)), rng.normal(size=(2, 2)) * 2)
    docs = [rng.random((int(rng.integers(1, 9)), quality.N_FEATURES)).astype(np.float32) for _ in range(6)]
    for x, labels in zip(docs, model.viterbi(docs), strict=True):
        total = lambda y, x=x: sum(model.state[b] @ x[i] for i, b in enumerate(y)) + sum(model.step[a, b] for a, b in itertools.pairwise(y))
        best = max(itertools.product((0, 1), repeat=len(x)), key=total)
        assert abs(total(labels.tolist()) - total(best)) < 1e-9


def test_crf_training_finds_the_greatest_likelihood():
    rng = np.random.default_rng(4)
    docs = []
    for _ in range(30):
        x = rng.random((int(rng.integers(2, 6)), quality.N_FEATURES)).astype(np.float32)
        docs.append((x, (x[:, 3] + rng.random(len(x)) * 0.6 > 0.8).astype(np.int64)))

    def loss(state, step):
        out, n = 0.0, sum(len(y) for _, y in docs)
        for x, y in docs:
            total = lambda z, x=x: sum(state[b] @ x[i] for i, b in enumerate(z)) + sum(step[a, b] for a, b in itertools.pairwise(z))
            out += np.logaddexp.reduce([total(z) for z in itertools.product((0, 1), repeat=len(x))]) - total(y.tolist())
        return out / n + 5e-4 * ((state**2).sum() + (step**2).sum())

    model = quality.fit_crf(docs, steps=600)
    least = loss(model.state, model.step)
    assert least < loss(np.zeros_like(model.state), np.zeros_like(model.step)) * 0.8
    for _ in range(40):
        assert loss(model.state + rng.normal(size=model.state.shape) * 0.05, model.step + rng.normal(size=(2, 2)) * 0.05) > least - 1e-3


def test_verdict_follows_content_share(spark, sf):
    docs = table(spark, sf, "documents")
    model = quality.fit(docs, table(spark, sf, "labels"))
    texts = {r["doc_id"]: r["text"] or "" for r in docs.collect()}
    for r in quality.rules(docs, model).collect():
        lines = texts[r["doc_id"]].split("\n")
        labels = model.viterbi([quality.line_features(lines)])[0]
        size = [len(x.strip()) for x in lines]
        share = sum(n for n, y in zip(size, labels, strict=True) if y == quality.CONTENT) / max(1, sum(size))
        assert abs(share - r["content_share"]) < 1e-9 and r["kept"] == (not r["base_failed"] and share >= 0.5)


def test_language_distances_by_hand(spark, sf):
    docs = table(spark, sf, "documents")
    profiles = language_id.fit(docs)
    assert set(profiles.languages) == {r["lang"] for r in docs.select("lang").distinct().collect() if r["lang"]}
    lists = {lang: {int(profiles.codes[i]): int(profiles.ranks[i, j]) for i in range(len(profiles.codes)) if profiles.ranks[i, j] < profiles.length} for j, lang in enumerate(profiles.languages)}

    def code(gram):
        out = 0
        for c in gram:
            out = out << 21 | ord(c)
        return out

    rows = {r["doc_id"]: r for r in language_id.identify(docs, profiles).collect()}
    right = total = 0
    for d in docs.collect():
        r = rows[d["doc_id"]]
        plain = " ".join(x for x in re.split(r"[\W\d_]+", (d["text"] or "").lower()) if x)
        if not plain:
            assert (r["lang_pred"], r["score"]) == ("und", 0.0)
            continue
        padded = f" {plain} "
        counts = Counter(code(padded[i : i + n]) for n in (1, 2, 3) for i in range(len(padded) - n + 1) if padded[i : i + n] != " ")
        own = [c for c, _ in sorted(counts.items(), key=lambda x: (-x[1], x[0]))[: profiles.length]]
        away = {lang: sum(abs(ranks[c] - i) if c in ranks else profiles.length for i, c in enumerate(own)) for lang, ranks in lists.items()}
        best = min(sorted(away), key=lambda lang: away[lang])
        assert r["lang_pred"] == best and abs(r["score"] - (1 - away[best] / (profiles.length * len(own)))) < 1e-9
        if r["held_out"] and d["lang"]:
            total += 1
            right += r["lang_pred"] == d["lang"]
    assert total and right / total > 0.95


class Article(HTMLParser):
    """A second reading of a page: the lines of its marked article, by the standard library's parser."""

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.open, self.lines, self.now = [], [], ""

    def flush(self):
        if text := " ".join(self.now.split()):
            self.lines.append(text)
        self.now = ""

    def off(self):
        words = lambda a: set(re.split(r"[-_\s]+", " ".join(v or "" for k, v in a if k in ("class", "id", "role")).lower())) | set(" ".join(v or "" for k, v in a if k in ("class", "id", "role")).lower().replace("-", "").replace("_", "").split())
        inside = any(t in ("article", "main") or words(a) & html_extract.ARTICLE_WORDS for t, a in self.open)
        return not inside or any(t in html_extract.FURNITURE_TAGS | html_extract.RAW or words(a) & html_extract.FURNITURE_WORDS or ("hidden", None) in a for t, a in self.open)

    def handle_starttag(self, tag, attrs):
        if tag in html_extract.BLOCKS or tag in html_extract.RAW:
            self.flush()
        if tag == "br":
            self.now += " "
        if tag not in html_extract.VOID:
            if tag in ("p", "li"):
                self.close(tag, html_extract.FENCE)
            self.open.append((tag, attrs))

    def close(self, tag, fence=()):
        for i in range(len(self.open) - 1, -1, -1):
            if self.open[i][0] == tag:
                del self.open[i:]
                return
            if self.open[i][0] in fence:
                return

    def handle_endtag(self, tag):
        if tag in html_extract.BLOCKS or tag in html_extract.RAW:
            self.flush()
        self.close(tag)

    def handle_data(self, data):
        if not self.off():
            self.now += data


def test_articles_by_another_parser(spark, sf):
    """On pages with a marked article the two readings agree, but for lines that differencing or a missing end tag decides."""
    pages = {r["page_id"]: r["html"] or "" for r in table(spark, sf, "pages").collect()}
    got = {r["page_id"]: r["text"] for r in html_extract.extract(table(spark, sf, "pages")).collect()}
    assert set(got) == set(pages)
    agree = 0
    for page, text in got.items():
        other = Article()
        other.feed(pages[page])
        other.close("html")
        other.flush()
        agree += text == "\n".join(other.lines)
    assert agree / len(got) > 0.9


SPECIAL = ["abc <|endoftext|> def", "<|endoftext|>", "<|endoftext|><|endoftext|> x", "a<|startoftext|>B <|STARTOFTEXT|> c <|endoftext", "tail <|endoftext|>", "no special  here\n", ""]


@pytest.mark.parametrize("special", [False, True])
@pytest.mark.parametrize(("name", "glue"), [("byte_bpe_50k.json", True), ("word_bpe_49k.json", False)])
def test_special_strings_as_the_library(name, glue, special):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(vocabulary(name))
    tok.encode_special_tokens = not special
    own = packing._Ids(vocabulary(name), special) if glue else token_files._Words(vocabulary(name), special)
    rng = random.Random(5)
    texts = SPECIAL + ["".join(rng.choice(["<|endoftext|>", "<|startoftext|>", "a", " ", "  ", "\n", "B c", ".", "é", "<|"]) for _ in range(rng.randrange(12))) for _ in range(500)]
    for t, packed in zip(texts, own.cache.packed(texts), strict=True):
        assert np.frombuffer(packed, "<u4").tolist() == tok.encode(t, add_special_tokens=False).ids, t


def test_full_pieces_and_ranks(spark):
    rows = [(i, "word " * n) for i, n in enumerate([1, 1, 1, 7, 7, 2047, 2048, 2049, 4096, 9000, 0, 5])]
    got = packing.pack(spark.createDataFrame(rows, "doc_id long, text string"), vocabulary("byte_bpe_50k.json")).collect()
    by = {}
    for r in got:
        by.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for parts in by.values():
        parts.sort()
        assert parts[0][0] == 0 and all(a + n == b for (a, n), (b, _) in itertools.pairwise(parts)) and sum(parts[-1]) <= 2048
    assert sum(r["length"] == 2048 for r in got) == sum(len(p) == 1 and p[0][1] == 2048 for p in by.values())


def test_ordered_start_of_sparse_ids(spark):
    rng = random.Random(9)
    rows = [(rng.choice([None, rng.randrange(-(1 << 62), 1 << 62), 5, rng.randrange(10)]), i, rng.randrange(100)) for i in range(3000)]
    got = common.ordered_start(spark.createDataFrame(rows, "doc_id long, row long, n long").repartition(7), "doc_id", "n", "row", "start").collect()
    want, total = {}, 0
    for i, row, n in sorted(rows, key=lambda x: (x[0] is not None, x[0] or 0, x[1])):
        want[row] = total
        total += n
    assert len(got) == len(rows) and all(r["start"] == want[r["row"]] for r in got)
    assert common.ordered_start(spark.createDataFrame([], "doc_id long, row long, n long"), "doc_id", "n", "row", "start").count() == 0
