"""Top-k search for single queries: a set-based plan, and a cursor form that counts its steps."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from segmatch.operators.bounds import over, split_strong_weak, vectors
from segmatch.plans.index import DictIndex


def rank(scored: DataFrame, keys: list[str], k: int) -> DataFrame:
    """(keys, rank, rid, score): the ``k`` best by rounded score, then rid; partitions keep k rows each before the shuffle."""
    best = W.partitionBy(*keys).orderBy(F.desc("s9"), "rid")
    out = scored.withColumn("s9", F.round("score", 9)).withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k)
    return out.select(*keys, "rank", "rid", F.round("score", 6).alias("score"))


def empty(keys: list[str], like: DataFrame) -> DataFrame:
    kinds = dict(like.dtypes)
    schema = ", ".join([*(f"{c} {kinds.get(c, 'int')}" for c in keys), "rank int", "rid long", "score double"])
    return like.sparkSession.createDataFrame([], schema)


def all_lists(vecs: DataFrame, ix: DictIndex, keys: list[str], k: int, eps: float, strict: bool = False) -> DataFrame:
    """The plain plan: every list is read and merged whole."""
    hits = vecs.select(*keys, "tok", "w").join(ix.postings, "tok")
    scored = hits.groupBy(*keys, "rid").agg(F.sum(F.col("w") * F.col("v")).alias("score"))
    return rank(scored.where(over(F.col("score"), eps, strict)), keys, k)


def candidates(split: DataFrame, ix: DictIndex, keys: list[str], k: int, eps: float) -> DataFrame:
    """(keys, rid, partial, slack): records of strong lists whose bound reaches both ``eps`` and the k-th partial score."""
    strong = split.where("strong").select(*keys, "tok", "w", "slack")
    merged = strong.join(ix.postings, "tok").groupBy(*keys, "rid").agg(F.sum(F.col("w") * F.col("v")).alias("partial"), F.first("slack").alias("slack"))
    place = F.row_number().over(W.partitionBy(*keys).orderBy(F.desc("partial")))
    kth = F.max(F.when(F.col("place") == k, F.col("partial"))).over(W.partitionBy(*keys))
    bounded = merged.withColumn("place", place).withColumn("kth", F.coalesce(kth, F.lit(0.0)))
    bar = F.greatest(F.lit(eps), F.col("kth")) - 1e-9
    return bounded.where(F.col("partial") + F.col("slack") >= bar).select(*keys, "rid", "partial", "slack")


def finish(found: DataFrame, split: DataFrame, ix: DictIndex, keys: list[str]) -> DataFrame:
    """(keys, rid, score): weak lists are asked only for the candidates; with no slack the partial score is exact."""
    done = found.where("slack = 0").select(*keys, "rid", F.col("partial").alias("score"))
    open_ = found.where("slack > 0")
    weak = split.where("not strong").select(*keys, "tok", "w")
    # A point query is a fetch of one record: each needed record once, whatever the number of queries that want it.
    records = ix.postings.join(open_.select("rid").distinct(), "rid", "left_semi")
    rest = open_.select(*keys, "rid").join(weak, keys).join(records, ["rid", "tok"]).groupBy(*keys, "rid").agg(F.sum(F.col("w") * F.col("v")).alias("rest"))
    full = open_.join(rest, [*keys, "rid"], "left").select(*keys, "rid", (F.col("partial") + F.coalesce("rest", F.lit(0.0))).alias("score"))
    return done.unionByName(full)


def simple(rows: DataFrame, ix: DictIndex, keys: list[str], k: int = 10, eps: float = 0.5, order: str = "weight", split: bool = True, strict: bool = False) -> DataFrame:
    """Independent top-k for queries given as token rows (keys, tok, idf, max_v); a threshold of 1 or more is off."""
    from segmatch.operators import scan  # which ranks by this module

    if eps >= 1:
        return empty(keys, rows)
    if not split and scan.suits(rows, ix) and ix.size() >= scan.EXACT_FROM:
        return scan.search_whole(rows, ix, keys, k, eps, strict)
    vecs = vectors(rows, keys, ix.norm)
    if not split or eps <= 0:
        return all_lists(vecs, ix, keys, k, eps, strict)
    parted = split_strong_weak(vecs, keys, eps, order)
    scored = finish(candidates(parted, ix, keys, k, eps), parted, ix, keys)
    return rank(scored.where(over(F.col("score"), eps, strict)), keys, k)


def cursor(lists: dict[str, list[tuple[int, float]]], query: dict[str, float], top: dict[str, float], records: dict[int, dict[str, float]], k: int, eps: float, order: list[str] | None = None, tighter: bool = False) -> tuple[list[tuple[int, float]], dict[str, int]]:
    """One query over lists in falling order of weight, row by row, with early stop; also what it read.

    Weak tokens are never read. At each row, records not seen yet can at most reach the row's weights plus the slack;
    when that can't pass ``eps`` or the k-th score, reading stops. ``tighter``: a candidate's bound adds a list's row only
    where the record hasn't been seen in that list.
    """
    order = order or sorted(query, key=lambda t: (-query[t], t))
    slack, weak = 0.0, set()
    for t in reversed(order):
        more = slack + query[t] * top.get(t, 0.0)
        if round(more, 9) >= eps:
            break
        slack, _ = more, weak.add(t)
    strong = [t for t in order if t not in weak]
    score: dict[int, float] = {}
    seen: dict[int, set[str]] = {}
    read, row, ends = 0, 0, max((len(lists.get(t, ())) for t in strong), default=0)
    ahead = {t: 0.0 for t in strong}
    while row < ends:
        ahead = {t: query[t] * lists[t][row][1] if row < len(lists.get(t, ())) else 0.0 for t in strong}
        kth = sorted(score.values(), reverse=True)[k - 1] if len(score) >= k else 0.0
        if sum(ahead.values()) + slack < max(eps, kth) - 1e-9:
            break
        for t in strong:
            if row < len(lists.get(t, ())):
                rid, v = lists[t][row]
                score[rid] = score.get(rid, 0.0) + query[t] * v
                seen.setdefault(rid, set()).add(t)
                read += 1
        row += 1
    whole = row >= ends
    if whole:
        ahead = {t: 0.0 for t in strong}
    points = 0
    if slack > 0 or not whole:
        kth = sorted(score.values(), reverse=True)[k - 1] if len(score) >= k else 0.0
        final = {}
        for rid, s in score.items():
            rest = sum(a for t, a in ahead.items() if not (tighter and t in seen[rid]))
            if s + rest + slack >= max(eps, kth) - 1e-9:
                points += 1
                final[rid] = sum(w * records[rid].get(t, 0.0) for t, w in query.items())
        score = final
    best = sorted(((rid, s) for rid, s in score.items() if round(s, 9) >= eps), key=lambda x: (-round(x[1], 9), x[0]))[:k]
    return best, {"postings": read, "rows": row, "points": points, "candidates": len(seen), "strong": len(strong), "merges": max(0, len(strong) - 1)}
