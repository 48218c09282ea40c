"""Main text of web pages by nearest-URL page differencing.

A page is read as text lines (one for each block), each within the article, within page furniture (menus, adverts, forms,
comments and the like, known by element or class), or neither. Pages of a host are put in order of their URL paths, and
each is paired with the neighbour whose path shares more with its own. Lines are aligned by longest common subsequence,
and those that both pages share are deleted, as they belong to the site and not to the page. A page that is a copy of its
neighbour is not cut by it, and inside an article only lines that read like notices are: articles may quote each other.
"""

from __future__ import annotations

import html as entities
import re
from bisect import bisect_left
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from segmatch.llm.common import stored, texts_of

ARTICLE, NEITHER, FURNITURE = 0, 1, 2

TAG = re.compile(r"""<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*>?|<(/?)([a-zA-Z][^\s/>]*)((?:[^>"']|"[^"]*"|'[^']*')*+)>|<(/?)([a-zA-Z][^\s/>]*)([^>]*)(?:>|\Z)""", re.S)
NAMES = re.compile(r"""\b(class|id|role|hidden|aria-hidden|style|itemprop)\b(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>]+)))?""", re.I)
RAW = {"script", "style", "textarea", "title", "noscript", "template", "iframe", "xmp", "noembed", "noframes", "svg", "math", "canvas", "object", "audio", "video", "select", "datalist"}
VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "param", "source", "track", "wbr"}
BLOCKS = set("address article aside blockquote body center dd details dialog dir div dl dt fieldset figcaption figure footer form frameset h1 h2 h3 h4 h5 h6 head header hr html legend li main menu nav ol optgroup option p pre search section summary table tbody td tfoot th thead tr ul".split())
HEADINGS = {"h1", "h2", "h3", "h4", "h5", "h6"}
FURNITURE_TAGS = {"nav", "footer", "aside", "form", "menu", "button", "head", "dialog", "search", "label", "input"}
# Elements that end an open one of the same family.
ENDS = {"p": {"p"}, "li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
FENCE = {"ul", "ol", "dl", "table", "div", "section", "article", "main", "body", "nav", "aside", "header", "footer", "form", "blockquote", "select", "menu", "dir"}

# Words in class, id and role that mark page furniture.
FURNITURE_WORDS = set(
    "ad ads adv advert adverts advertisement advertisements advertising adsense adslot sponsor sponsored sponsors promo promos promotion banner banners "
    "nav navbar navigation menu menus breadcrumb breadcrumbs sidebar sidebars footer masthead topbar toolbar "
    "cookie cookies consent gdpr notice notices alert alerts newsletter subscribe subscription signup login signin search searchbox "
    "share sharing social related recommended recommendations popular trending widget widgets popup modal overlay "
    "comment comments commentlist respond replies disqus discussion pagination pager skip disclaimer complementary contentinfo".split()
)
HEADER_WORDS = {"header", "siteheader", "pageheader"}
ARTICLE_WORDS = {"main", "article", "articlebody"}
CUES = re.compile(r"copyright|©|all rights reserved|cookie|subscribe|newsletter|sign (?:in|up)|log ?in|privacy|terms of|advert|sponsored|share (?:this|on)|read more|comments?\b", re.I)


def _kind(name: str, attributes: str, outer: int) -> int:
    """Whether what this element holds is article, furniture or neither, given the element around it."""
    if outer == FURNITURE or name in FURNITURE_TAGS:
        return FURNITURE
    words: set[str] = set()
    main = name in ("article", "main")
    if attributes:
        for m in NAMES.finditer(attributes):
            key, value = m[1].lower(), (m[2] or m[3] or m[4] or "").lower()
            if key == "hidden" or key == "aria-hidden" and value == "true" or key == "style" and "display:none" in value.replace(" ", ""):
                return FURNITURE
            if key in ("class", "id", "role", "itemprop"):
                for w in value.split():
                    words.add(w.replace("-", "").replace("_", ""))
                    words.update(re.split(r"[-_]", w))
        if words & FURNITURE_WORDS:
            return FURNITURE
        main = main or bool(words & ARTICLE_WORDS)
    if name == "header" or words & HEADER_WORDS and outer != ARTICLE:
        return FURNITURE
    return ARTICLE if main or outer == ARTICLE else NEITHER


def page_lines(page: str) -> list[tuple[str, int]]:
    """(line, kind) of each block with text, in page order."""
    out: list[tuple[str, int]] = []
    open_: list[tuple[str, int, int]] = [("", NEITHER, NEITHER)]  # element, kind, kind around it
    buffer: list[str] = []
    kind = NEITHER

    def flush() -> None:
        if buffer:
            text = " ".join(entities.unescape("".join(buffer)).split())
            buffer.clear()
            if text:
                out.append((text, kind))

    at, size = 0, len(page)
    while at < size:
        m = TAG.search(page, at)
        if m is None:
            buffer.append(page[at:])
            break
        if m.start() > at:
            buffer.append(page[at : m.start()])
        at = m.end()
        close, name, attributes = (m[1], m[2], m[3]) if m[2] else (m[4], m[5], m[6])
        if not name:
            continue
        name = name.lower()
        if not close and name in RAW and not attributes.rstrip().endswith("/"):
            end = re.compile(rf"</{re.escape(name)}\b[^>]*>?", re.I).search(page, at)
            at = end.end() if end else size
            if name in BLOCKS:
                flush()
            continue
        if name in VOID:
            if name == "hr":
                flush()
            else:
                buffer.append(" " if name == "br" else "")
            continue
        block = name in BLOCKS
        if block:
            flush()
        if close:
            for i in range(len(open_) - 1, 0, -1):
                if open_[i][0] == name:
                    if kind != (now := open_[i][2]):
                        flush()
                    del open_[i:]
                    kind = now
                    break
                if not block and open_[i][0] in BLOCKS:
                    break
        else:
            ends = ENDS.get(name) or ({"p"} if block else None)
            if ends:
                for i in range(len(open_) - 1, 0, -1):
                    if open_[i][0] in ends:
                        kind = open_[i][2]
                        del open_[i:]
                        break
                    if open_[i][0] in FENCE:
                        break
            inner = _kind(name, attributes, kind)
            if name in HEADINGS and kind == FURNITURE and open_[-1][0] == "header" and open_[-1][2] == ARTICLE:
                inner = ARTICLE  # the article's own title
            if inner != kind:
                flush()
            open_.append((name, inner, kind))
            kind = inner
    flush()
    return out


def line_hash(line: str) -> int:
    return xxhash.xxh64_intdigest(line.encode("utf-8", "surrogatepass")) - (1 << 63)


def common_lines(a: list[int], b: list[int]) -> list[int]:
    """Places in ``a`` of a longest common subsequence with ``b`` (by increasing places of matches)."""
    places: dict[int, list[int]] = {}
    for j, x in enumerate(b):
        places.setdefault(x, []).append(j)
    ends: list[int] = []
    tails: list[tuple] = []
    for i, x in enumerate(a):
        for j in reversed(places.get(x, ())):
            k = bisect_left(ends, j)
            node = (i, tails[k - 1] if k else None)
            if k == len(ends):
                ends.append(j)
                tails.append(node)
            else:
                ends[k], tails[k] = j, node
    out, node = [], tails[-1] if tails else None
    while node:
        out.append(node[0])
        node = node[1]
    return out[::-1]


def is_copy(a: list[int], b: list[int], shared: int) -> bool:
    """Whether the shared lines make up most of either page."""
    return shared * 5 > 4 * min(len(a), len(b))


def to_delete(lines: list[int], other: list[int]) -> list[int]:
    at = common_lines(lines, other)
    return [] if is_copy(lines, other, len(at)) else sorted({lines[i] for i in at})


def main_text(page: str, shared: set[int]) -> str:
    """The article's lines, or without an article those outside furniture, but for shared ones."""
    lines = page_lines(page)
    article = any(k == ARTICLE for _, k in lines)
    keep = []
    for line, kind in lines:
        if kind == FURNITURE or article and kind != ARTICLE:
            continue
        if shared and line_hash(line) in shared and (kind != ARTICLE or CUES.search(line)):
            continue
        keep.append(line)
    return "\n".join(keep)


def _prefix(a: str, b: str) -> int:
    n = 0
    for x, y in zip(a, b, strict=False):
        if x != y:
            break
        n += 1
    return n


def _nearest(row: tuple, before: tuple | None, after: tuple | None) -> list[int]:
    """Lines to delete of (host, path, lines), from the neighbour of its host with more of the path in common."""
    near = [x for x in (before, after) if x is not None and x[0] == row[0]]
    return to_delete(row[2], max(near, key=lambda x: _prefix(x[1], row[1]))[2]) if near else []


def shared_lines(pages: DataFrame) -> DataFrame:
    """(key, gone array<long>) of pages with lines to delete; ``pages`` is (key, url, html).

    Rows of (host, path, line hashes) are sorted over range partitions, so a large host is cut over many tasks. The rows
    at the ends of partitions, two for each, are paired on the driver.
    """

    def lined(b: pa.RecordBatch) -> pa.RecordBatch:
        hosts, paths = [], []
        for u in texts_of(b.column(1)):
            m = re.match(r"(?:[a-z][a-z0-9+.-]*:)?//([^/?#]*)([^?#]*)", u, re.I)
            hosts.append(m[1].lower() if m else "")
            paths.append(m[2] if m else u)
        hashes = [[line_hash(x) for x, _ in page_lines(p)] for p in texts_of(b.column(2))]
        return pa.RecordBatch.from_arrays([b.column(0), pa.array(hosts, pa.string()), pa.array(paths, pa.string()), b.column(1), pa.array(hashes, pa.list_(pa.int64()))], names=["key", "host", "path", "url", "lines"])

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield lined(b)

    def pair(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        # (key, part, end, host, path, lines, gone): at either end of a partition the neighbour is still to come.
        held: list[tuple] = []
        first = True

        def rows(out: list[tuple]) -> pa.RecordBatch:
            kinds = [pa.int64(), pa.int32(), pa.int32(), pa.string(), pa.string(), pa.list_(pa.int64()), pa.list_(pa.int64())]
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out, strict=True), kinds, strict=True)], names=["key", "part", "end", "host", "path", "lines", "gone"])

        for b in batches:
            out: list[tuple] = []
            for key, host, path, lines, part in zip(*(b.column(i).to_pylist() for i in (0, 1, 2, 4, 5)), strict=True):
                held.append((host, path, lines, key, part))
                if len(held) == 2 and first:
                    out.append((held[0][3], part, 0, *held[0][:3], []))
                    out.append((held[1][3], part, 1, *held[1][:3], None))  # what the first row may also be paired with
                    first = False
                elif len(held) == 3:
                    if gone := _nearest(held[1], held[0], held[2]):
                        out.append((held[1][3], part, 4, None, None, None, gone))
                    held.pop(0)
            if out:
                yield rows(out)
        if held:
            *_, last = held
            out = [(last[3], last[4], 3 if not first else 5, *last[:3], [])]
            if len(held) == 2:
                out.append((held[0][3], last[4], 2, *held[0][:3], None))
            yield rows(out)

    narrow = pages.select("key", "url", "html").mapInArrow(each, "key long, host string, path string, url string, lines array<long>")
    order = ["host", "path", "url", "key"]
    ranged = stored(narrow, "lines").repartitionByRange(*order).sortWithinPartitions(*order).withColumn("part", F.spark_partition_id())
    paired = stored(ranged.mapInArrow(pair, "key long, part int, end int, host string, path string, lines array<long>, gone array<long>"), "pairs")
    ends = [(r["part"], r["end"], r["key"], (r["host"], r["path"], r["lines"])) for r in paired.where("end <> 4").collect()]  # at most four a partition
    by: dict[int, dict[int, tuple]] = {}
    for part, end, key, row in ends:
        by.setdefault(part, {})[end] = (key, row)
    fixed, before = [], None
    parts = sorted(by)
    for n, part in enumerate(parts):
        here = by[part]
        head, tail = here.get(0) or here[5], here.get(3) or here[5]
        nxt = by[parts[n + 1]] if n + 1 < len(parts) else None
        after = (nxt.get(0) or nxt[5])[1] if nxt else None
        if 5 in here:
            fixed.append((head[0], _nearest(head[1], before, after)))
        else:
            fixed.append((head[0], _nearest(head[1], before, here[1][1])))
            fixed.append((tail[0], _nearest(tail[1], here[2][1], after)))
        before = tail[1]
    spark = pages.sparkSession
    rest = spark.createDataFrame([(k, g) for k, g in fixed if g], "key long, gone array<long>")
    return paired.where("end = 4").select("key", "gone").unionByName(rest).dropDuplicates(["key"])


def extract(pages: DataFrame) -> DataFrame:
    """page_id, url, text and n_chars of each row of ``pages``; a null html counts as empty and gives an empty text.

    A null url is a page of no host; repeated rows get a row each; columns but page_id, url and html aren't read.
    """
    given = pages.select(pages["page_id"].cast("long").alias("page_id"), pages["url"].alias("url"), pages["html"].alias("html"))
    given = given.withColumn("key", F.xxhash64("page_id", "url", "html"))
    gone = shared_lines(given)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            texts = [main_text(p, set(g or ())) for p, g in zip(texts_of(b.column(2)), b.column(3).to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(texts, pa.string()), pa.array(np.array([len(t) for t in texts], np.int64))], names=["page_id", "url", "text", "n_chars"])

    return given.join(gone, "key", "left").select("page_id", "url", "html", "gone").mapInArrow(run, "page_id long, url string, text string, n_chars long")
