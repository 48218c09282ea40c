"""Top-k for every span of a text at once: reference semantics, and three ways to share or not share the work.

Each way has plans of equal results. ``held``: workers hold the dictionary and go through the texts; nothing but the
texts' own tokens is shuffled. ``scan``: few texts go to the records of a larger dictionary, which stay where they are.
``paired``, of ``segmented`` only: many texts get the records of their pairs of tokens, so that no long list is read.
``join``: postings are joined to tokens, for dictionaries that no worker can hold: few tokens are broadcast, so that they meet
and merge with the postings of a record where it lies; else both are shuffled. ``auto`` takes the first that suits the checked sizes. A text without tokens has no rows, spans of unknown words only have
none; tokens are rows (text_id, pos, tok) with positions from 1 without gaps, each (text_id, pos) once.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from segmatch.functions.weights import added_weight
from segmatch.operators import held, paired, scan, tally
from segmatch.operators.bounds import KEYS, global_strong, grid, known_tokens, over, span_sizes, span_vectors, spans, split_strong_weak
from segmatch.operators.topk import all_lists, empty, rank, simple
from segmatch.plans.index import DictIndex


def exact(tokens: DataFrame, ix: DictIndex, k: int = 10, eps: float = 0.5, longest: int = 6, oov: str = "rare", strict: bool = False, plan: str = "auto") -> DataFrame:
    """Reference: (text_id, t, u, rank, rid, score) of tokens (text_id, pos, tok), by reading every list for every span."""
    if eps < 1 and (plan == "scan" or plan == "auto" and ix.size() * longest * longest >= scan.EXACT_FROM * scan.EXACT_LONGEST**2 and scan.suits(tokens, ix)):
        return scan.search_texts(tokens, ix, "exact", k, eps, longest, oov, strict)
    return empty(KEYS, tokens) if eps >= 1 else all_lists(span_vectors(tokens, ix, longest, oov), ix, KEYS, k, eps, strict)


def by_workers(tokens: DataFrame, ix: DictIndex, plan: str, method: str, k: int, eps: float, longest: int, oov: str, strict: bool, **how) -> DataFrame:
    """Searches in workers; with several shards of records, the best of each are ranked together."""
    if plan == "scan":
        return scan.search_texts(tokens, ix, method, k, eps, longest, oov, strict, **how)
    found = held.search_texts(tokens, ix, method, k, eps, longest, oov, strict, **how)
    if len(held.held(ix)) > 1:
        return rank(found.drop("rank"), KEYS, k)
    return found.withColumn("score", F.round("score", 6))


def joins(ix: DictIndex, plan: str) -> bool:
    """Whether workers can't hold the dictionary, or aren't to."""
    return plan == "join" or plan == "auto" and not held.shards_of(ix)


def chosen(tokens: DataFrame, ix: DictIndex, plan: str) -> str:
    """The plan, where it's left open: a dictionary that one worker holds, few texts, several shards, else joins."""
    if plan != "auto":
        return plan
    if held.shards_of(ix) != 1 and scan.suits(tokens, ix):
        return "scan"
    return "join" if joins(ix, plan) else "held"


def carried_out(tokens: DataFrame, ix: DictIndex, plan: str) -> str:
    """As ``chosen``; a join of few tokens is one of broadcast tokens, which is what ``scan`` does: numerators aren't shuffled."""
    plan = chosen(tokens, ix, plan)
    return "scan" if plan == "join" and scan.suits(tokens, ix) else plan


def iterative(tokens: DataFrame, ix: DictIndex, k: int = 10, eps: float = 0.5, longest: int = 6, oov: str = "rare", order: str = "weight", strict: bool = False, plan: str = "auto") -> DataFrame:
    """Independent searches, one for each span, that share nothing but fetched lists and records."""
    if eps >= 1:
        return empty(KEYS, tokens)
    if (plan := carried_out(tokens, ix, plan)) != "join":
        return by_workers(tokens, ix, plan, "iterative", k, eps, longest, oov, strict, order=order)
    return simple(spans(known_tokens(tokens, ix, oov), longest), ix, KEYS, k, eps, order, strict=strict)


def merged_runs(tokens: DataFrame, ix: DictIndex, longest: int) -> DataFrame:
    """(text_id, t, u, rid, num): complete merges of the lists of ``tokens`` (text_id, pos, tok, idf, last) for every span with a hit.

    Lists are fetched once for a text. For each start the numerators grow from hit to hit along the text, so every span
    extends the one before it; between hits a numerator stays, and those spans are made from it without another merge.
    """
    fetched = tokens.select("text_id", "tok").distinct().join(ix.postings, "tok")
    hits = grid(tokens, longest).join(fetched, ["text_id", "tok"])
    start = W.partitionBy("text_id", "rid", "t").orderBy("pos")
    grown = hits.withColumn("num", F.sum(added_weight(F.col("copies"), F.col("idf")) * F.col("v")).over(start.rowsBetween(W.unboundedPreceding, 0)))
    grown = grown.withColumn("stays", F.coalesce(F.lead("pos").over(start) - 1, F.least(F.col("t") + (longest - 1), F.col("last"))))
    return grown.select("text_id", "rid", "t", "num", F.explode(F.sequence("pos", "stays")).alias("u"))


def running(tokens: DataFrame, ix: DictIndex, longest: int) -> DataFrame:
    """(text_id, t, u, records, num): of each span with a hit, the records of its merge and their greatest numerator."""
    if scan.suits(tokens, ix):
        return tally.running(tokens, ix, longest)
    return merged_runs(_ready(tokens, ix, "rare"), ix, longest).groupBy(*KEYS).agg(F.count("*").alias("records"), F.max("num").alias("num"))


def _ready(tokens: DataFrame, ix: DictIndex, oov: str) -> DataFrame:
    return known_tokens(tokens.withColumn("last", F.max("pos").over(W.partitionBy("text_id"))), ix, oov)


def progressive(tokens: DataFrame, ix: DictIndex, k: int = 10, eps: float = 0.5, longest: int = 6, oov: str = "rare", strict: bool = False, plan: str = "auto") -> DataFrame:
    """Full merges of all lists along the text, without bounds; stop-word lists too, as the method says."""
    if eps >= 1:
        return empty(KEYS, tokens)
    if (plan := carried_out(tokens, ix, plan)) != "join":
        return by_workers(tokens, ix, plan, "progressive", k, eps, longest, oov, strict)
    ready = _ready(tokens, ix, oov)
    sizes = span_sizes(ready, longest, ix.norm).where("size is not null")
    scored = merged_runs(ready, ix, longest).join(sizes, KEYS).withColumn("score", F.col("num") / F.col("size"))
    return rank(scored.where(over(F.col("score"), eps, strict)), KEYS, k)


def segmented_parts(tokens: DataFrame, ix: DictIndex, k: int, eps: float, longest: int, oov: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Merged strong lists with bounds: (text_id, t, u, rid, partial, slack, n_weak), the weak vectors, and all span profiles."""
    ready = _ready(tokens, ix, oov)
    parted = split_strong_weak(span_vectors(tokens, ix, longest, oov), KEYS, eps)
    # A token whose greatest weight reaches the threshold is strong by its own one-token span; the split finds the others too.
    strong = global_strong(parted)
    flagged = parted.join(strong.withColumn("glob", F.lit(True)), ["text_id", "tok"], "left").withColumn("glob", F.coalesce("glob", F.lit(False)))
    profile = flagged.groupBy(*KEYS).agg(F.sum(F.when(F.col("glob"), 0).otherwise(1)).alias("n_weak"), F.count("*").alias("n"), F.sum(F.when(F.col("glob"), 0.0).otherwise(F.col("w") * F.col("max_v"))).alias("slack"))
    weak = flagged.where("not glob").select(*KEYS, "tok", "w")
    sizes = span_sizes(ready, longest, ix.norm).where("size is not null")
    alive = profile.where("n_weak < n").join(sizes, KEYS)
    merged = merged_runs(ready.join(strong, ["text_id", "tok"], "left_semi"), ix, longest)
    partial = merged.join(alive, KEYS).select(*KEYS, "rid", (F.col("num") / F.col("size")).alias("partial"), "slack", "n_weak")
    return partial, weak, profile


def segmented(tokens: DataFrame, ix: DictIndex, k: int = 10, eps: float = 0.5, longest: int = 6, oov: str = "rare", strict: bool = False, plan: str = "auto", short: int | None = 0) -> DataFrame:
    """Complete merges of globally strong lists only, shared by all spans; three cases.

    All tokens strong: the merge is exact. All weak: no result. Mixed: candidates by the weak tokens' bound, and exact
    scores by point queries. ``short``: spans up to this length are searched alone and make no token strong, none by default,
    None for the length at which least is read; it changes no result. The join plan shares merges by all spans. Many texts in a
    dictionary that no worker holds whole are left to ``paired``, which merges no lists but finds the same records by their two rarest shared tokens.
    """
    if eps >= 1:
        return empty(KEYS, tokens)
    if plan == "paired" or plan == "auto" and paired.suits(tokens, ix, eps):
        return paired.search_texts(tokens, ix, k, eps, longest, oov, strict)
    if (plan := carried_out(tokens, ix, plan)) != "join":
        return by_workers(tokens, ix, plan, "segmented", k, eps, longest, oov, strict, short=short)
    if eps <= 0:
        return progressive(tokens, ix, k, eps, longest, oov, strict, plan)
    partial, weak, _ = segmented_parts(tokens, ix, k, eps, longest, oov)
    # The k-th partial score of mixed spans is a bar of its own; pure spans need none.
    place = F.row_number().over(W.partitionBy(*KEYS).orderBy(F.desc("partial")))
    kth = F.coalesce(F.max(F.when(F.col("place") == k, F.col("partial"))).over(W.partitionBy(*KEYS)), F.lit(0.0))
    live = partial.where(F.col("partial") + F.col("slack") >= eps - 1e-9).withColumn("place", place).withColumn("kth", kth)
    live = live.where(F.col("partial") + F.col("slack") >= F.col("kth") - 1e-9)
    pure = live.where("n_weak = 0").select(*KEYS, "rid", F.col("partial").alias("score"))
    mixed = live.where("n_weak > 0").select(*KEYS, "rid", "partial")
    records = ix.postings.join(mixed.select("rid").distinct(), "rid", "left_semi")
    rest = mixed.join(weak, KEYS).join(records, ["rid", "tok"]).groupBy(*KEYS, "rid").agg(F.sum(F.col("w") * F.col("v")).alias("rest"))
    full = mixed.join(rest, [*KEYS, "rid"], "left").select(*KEYS, "rid", (F.col("partial") + F.coalesce("rest", F.lit(0.0))).alias("score"))
    return rank(pure.unionByName(full).where(over(F.col("score"), eps, strict)), KEYS, k)


METHODS = {"exact": exact, "iterative": iterative, "progressive": progressive, "segmented": segmented}
