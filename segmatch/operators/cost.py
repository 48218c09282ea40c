"""Deterministic measures of work, and profiles of dictionaries and texts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from segmatch.operators import scan, tally
from segmatch.operators.batch import segmented_parts
from segmatch.operators.bounds import KEYS, global_strong, span_vectors, split_strong_weak
from segmatch.operators.held import LOOK, OVERHEAD, measure
from segmatch.operators.topk import candidates
from segmatch.plans.index import DictIndex
from segmatch.sources.tables import stored


def dict_profile(dictionary: DataFrame, name: str) -> DataFrame:
    """(dict_id, records, avg_len, tokens, postings, longest): size, mean length and the longest list."""
    toks = dictionary.select("rid", F.explode("toks").alias("tok"))
    lists = toks.distinct().groupBy("tok").agg(F.count("*").alias("df"))
    sizes = lists.agg(F.count("*").alias("tokens"), F.sum("df").alias("postings"), F.max("df").alias("longest"))
    base = dictionary.agg(F.count("*").alias("records"), F.round(F.avg(F.size("toks")), 6).alias("avg_len"))
    return base.crossJoin(sizes).select(F.lit(name).alias("dict_id"), "records", "avg_len", "tokens", "postings", "longest")


def text_profile(tokens: DataFrame, name: str) -> DataFrame:
    per = tokens.groupBy("text_id").agg(F.count("*").alias("n"))
    return per.agg(F.lit(name).alias("source"), F.count("*").alias("texts"), F.round(F.avg("n"), 6).alias("avg_tokens"))


def split_spans(tokens: DataFrame, ix: DictIndex, longest: int, eps: float) -> DataFrame:
    return split_strong_weak(span_vectors(tokens, ix, longest), KEYS, eps)


def strong_profile(tokens: DataFrame, ix: DictIndex, longest: int, eps: float, name: str) -> DataFrame:
    """Tokens of the texts, those strong in some span, and the postings of strong and of all tokens."""
    strong = global_strong(split_spans(tokens, ix, longest, eps)).withColumn("strong", F.lit(1))
    rows = tokens.select("text_id", "tok").join(strong, ["text_id", "tok"], "left").join(ix.lookup().select("tok", "df"), "tok", "left")
    df = F.coalesce("df", F.lit(0))
    return rows.agg(F.lit(name).alias("dict_id"), F.count("*").alias("tokens"), F.count("strong").alias("strong"), F.sum(F.when(F.col("strong") == 1, df).otherwise(0)).alias("strong_postings"), F.sum(df).alias("all_postings"))


def list_merges(tokens: DataFrame, ix: DictIndex, longest: int, eps: float) -> DataFrame:
    """(method, n): merges of token lists. Iterative merges each span's strong lists anew, Progressive extends each frontier
    list by each next one, Segmented does so over globally strong tokens: one merge for each run of two strong places or more."""
    parted = split_spans(tokens, ix, longest, eps)
    per_span = parted.groupBy(*KEYS).agg(F.sum(F.when(F.col("strong"), 1).otherwise(0)).alias("s"))
    iterative = per_span.agg(F.lit("iterative").alias("method"), F.sum(F.greatest(F.col("s") - 1, F.lit(0))).alias("n"))
    progressive = tokens.agg(F.lit("progressive").alias("method"), F.sum(F.least("pos", F.lit(longest)) - 1).alias("n"))
    strong = tokens.join(global_strong(parted), ["text_id", "tok"], "left_semi").select("text_id", "pos")
    pairs = strong.alias("a").join(strong.alias("b"), (F.col("a.text_id") == F.col("b.text_id")) & (F.col("b.pos") > F.col("a.pos")) & (F.col("b.pos") - F.col("a.pos") < longest))
    segmented = pairs.agg(F.lit("segmented").alias("method"), F.count("*").alias("n"))
    return iterative.unionByName(progressive).unionByName(segmented)


def fetches(tokens: DataFrame, ix: DictIndex, longest: int, eps: float) -> DataFrame:
    """(method, n): list fetches asked for by independent searches, those left when a text caches them, and Segmented's."""
    parted = split_spans(tokens, ix, longest, eps)
    strong = parted.where("strong")
    asked = strong.agg(F.lit("naive").alias("method"), F.count("*").alias("n"))
    cached = strong.select("text_id", "tok").distinct().agg(F.lit("iterative").alias("method"), F.count("*").alias("n"))
    shared = global_strong(parted).agg(F.lit("segmented").alias("method"), F.count("*").alias("n"))
    every = tokens.select("text_id", "tok").distinct().agg(F.lit("progressive").alias("method"), F.count("*").alias("n"))
    return asked.unionByName(cached).unionByName(shared).unionByName(every)


def candidate_counts(tokens: DataFrame, ix: DictIndex, longest: int, eps: float, k: int) -> DataFrame:
    """(method, n): records with a strong hit over all spans, and those whose bound keeps them."""
    if scan.suits(tokens, ix):
        bars = stored(tally.partials(tokens, ix, longest, eps, k), "bars")
        kept = tally.asked(tokens, ix, longest, eps, bars, mixed=False)
        total = lambda d, name, c: d.agg(F.lit(name).alias("method"), F.coalesce(F.sum(c), F.lit(0)).alias("n"))
        return total(bars, "before", "n").unionByName(total(kept, "after", "kept"))
    parted = split_spans(tokens, ix, longest, eps)
    hits = parted.where("strong").select(*KEYS, "tok").join(ix.postings, "tok").select(*KEYS, "rid").distinct()
    kept = candidates(parted, ix, KEYS, k, eps)
    count = lambda d, name: d.agg(F.lit(name).alias("method"), F.count("*").alias("n"))
    return count(hits, "before").unionByName(count(kept, "after"))


def point_queries(tokens: DataFrame, ix: DictIndex, longest: int, eps: float, k: int) -> DataFrame:
    """(method, n): point queries of independent searches, with a cache for each text, and of Segmented."""
    if scan.suits(tokens, ix):
        bars = tally.partials(tokens, ix, longest, eps, k)
        found = stored(tally.asked(tokens, ix, longest, eps, bars, mixed=True), "asked")
        sums = found.agg(*(F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in ("points", "records", "mixed")))
        pairs = [F.struct(F.lit(m).alias("method"), F.col(c).alias("n")) for m, c in (("naive", "points"), ("iterative", "records"), ("segmented", "mixed"))]
        return sums.select(F.inline(F.array(*pairs)))
    parted = split_spans(tokens, ix, longest, eps)
    asked = candidates(parted, ix, KEYS, k, eps).where("slack > 0")
    partial, _, _ = segmented_parts(tokens, ix, k, eps, longest, "rare")
    mixed = partial.where((F.col("n_weak") > 0) & (F.col("partial") + F.col("slack") >= eps - 1e-9))
    count = lambda d, name: d.agg(F.lit(name).alias("method"), F.count("*").alias("n"))
    return count(asked, "naive").unionByName(count(asked.select("text_id", "rid").distinct(), "iterative")).unionByName(count(mixed.select("text_id", "rid").distinct(), "segmented"))


def units(tokens: DataFrame, ix: DictIndex, longest: int, eps: float, k: int) -> DataFrame:
    """(method, postings): postings merged by each method, the stand-in for time."""
    parted = split_spans(tokens, ix, longest, eps)
    df = ix.lookup().select("tok", "df")
    iterative = parted.where("strong").join(df, "tok").agg(F.lit("iterative").alias("method"), F.sum("df").alias("postings"))
    sized = tokens.withColumn("last", F.max("pos").over(W.partitionBy("text_id")))
    width = F.least(F.col("pos"), F.lit(longest))
    progressive = sized.join(df, "tok").agg(F.lit("progressive").alias("method"), F.sum(F.col("df") * width).alias("postings"))
    strong = sized.join(global_strong(parted), ["text_id", "tok"], "left_semi")
    segmented = strong.join(df, "tok").agg(F.lit("segmented").alias("method"), F.sum(F.col("df") * width).alias("postings"))
    return iterative.unionByName(progressive).unionByName(segmented)


#: Units of one record asked for: about the entries of its vector.
POINT = 20.0


def with_units(measured: DataFrame) -> DataFrame:
    """Add ``units``: postings merged, rows looked through, records asked for and searches started, weighed as they cost."""
    units = F.col("merged") + F.lit(LOOK) * F.col("scanned") + F.lit(POINT) * F.col("points") + F.lit(OVERHEAD) * F.col("searches")
    return measured.withColumn("units", units)


def work(tokens: DataFrame, ix: DictIndex, methods: list[str], longest: int, eps: float, k: int) -> DataFrame:
    """(method, texts, searches, fetches, lists, merged, scanned, points, records, units) of each method over all texts."""
    got = with_units(measure(tokens, ix, methods, k, eps, longest))
    sums = [F.sum(c).alias(c) for c in ("searches", "fetches", "lists", "merged", "scanned", "points", "records", "units")]
    return got.groupBy("method").agg(F.count("*").alias("texts"), *sums)


def curve(measured: DataFrame) -> DataFrame:
    """(place, text_id, and ms and units of each method), texts by rising milliseconds of Iterative."""
    got = with_units(measured).groupBy("text_id").pivot("method", ["iterative", "segmented", "lower_bound"]).agg(F.first("ms").alias("ms"), F.first("units").alias("units"))
    return got.withColumn("place", F.row_number().over(W.orderBy("iterative_ms", "text_id")))


def ratios(measured: DataFrame) -> DataFrame:
    """(pair, mean, greatest, total): ratios of milliseconds of two methods over texts, and of their sums."""
    by = measured.groupBy("text_id").pivot("method", ["iterative", "progressive", "segmented", "lower_bound"]).agg(F.first("ms"))
    out = None
    for a, b in (("iterative", "segmented"), ("segmented", "lower_bound"), ("progressive", "iterative")):
        r = F.col(a) / F.col(b)
        row = by.agg(F.lit(f"{a}/{b}").alias("pair"), F.avg(r).alias("mean"), F.max(r).alias("greatest"), (F.sum(a) / F.sum(b)).alias("total"))
        out = row if out is None else out.unionByName(row)
    return out
