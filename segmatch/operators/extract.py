"""Entity extraction: dictionary features by a batch method, or by bounds with lookups on demand, then decoding."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from segmatch.functions.text import unit_rows
from segmatch.operators import batch, bounds, bviterbi, features, held_decode, topk, viterbi
from segmatch.operators.model import Model
from segmatch.plans.index import DictIndex
from segmatch.sources.tables import stored

#: Postings of strong tokens for each span above which bounds pay for their two passes.
BOUNDED_FROM = 2000.0


def matches(texts: DataFrame, indexes: dict[str, DictIndex], longest: dict[str, int], method: str = "segmented", eps: float = 0.5, k: int = 1) -> dict[str, DataFrame]:
    """Best matches of every span, one frame for each dictionary."""
    tokens = unit_rows(texts)
    return {d: batch.METHODS[method](tokens, ix, k=k, eps=eps, longest=longest[d]) for d, ix in indexes.items()}


def exact_spans(texts: DataFrame, model: Model, indexes: dict[str, DictIndex], method: str = "segmented", eps: float = 0.5) -> DataFrame:
    longest = {d: x for d, x in held_decode.longest_spans(model).items() if d in indexes}
    found = matches(texts, {d: indexes[d] for d in longest}, longest, method, eps)
    empty = texts.sparkSession.createDataFrame([], "text_id long, t int, u int, score double")
    found = {d: found.get(d, empty) for d in model.dicts}
    return features.with_matches(features.span_rows(features.unit_texts(texts), model.top), found)


def with_empty(decoded: DataFrame, texts: DataFrame) -> DataFrame:
    """Add a row with the score 0 and no spans for each text without units, which has no spans to be decoded."""
    none = features.unit_texts(texts).where(F.coalesce(F.size("units"), F.lit(0)) <= 0)
    segs = F.array().cast(decoded.schema["segs"].dataType)
    return decoded.select("text_id", "score", "segs").unionByName(none.select("text_id", F.lit(0.0).alias("score"), segs.alias("segs")))


def initial_bounds(texts: DataFrame, ix: DictIndex, longest: int, init: str = "stats", eps: float = 0.5) -> DataFrame:
    """(text_id, t, u, lo, hi, exact): ``trivial`` 0 and 1, ``stats`` from token statistics, ``partial`` from merged strong lists."""
    if init != "trivial" and held_decode.fits({"": ix}):
        return held_decode.span_bounds(texts, ix, longest, init, eps)
    tokens = unit_rows(texts)
    if init == "trivial":
        spans = features.span_rows(features.unit_texts(texts), longest)
        return spans.select("text_id", "t", "u", F.lit(0.0).alias("lo"), F.lit(1.0).alias("hi"), F.lit(False).alias("exact"))
    if init == "stats":
        parted = bounds.split_strong_weak(bounds.span_vectors(tokens, ix, longest), bounds.KEYS, eps)
        return bounds.match_bounds(parted, eps, ix.norm)
    partial, _, profile = batch.segmented_parts(tokens, ix, 1, eps, longest, "rare")
    best = partial.groupBy(*bounds.KEYS).agg(F.max("partial").alias("best"))
    out = profile.join(best, bounds.KEYS, "left").withColumn("best", F.coalesce("best", F.lit(0.0)))
    hi = F.least(F.col("best") + F.col("slack"), F.lit(1.0))
    none = (F.col("best") <= 0) | (F.round(hi, 9) < eps)
    low = F.when(F.round("best", 9) >= eps, F.col("best")).otherwise(0.0)
    return out.select(*bounds.KEYS, F.when(none, 0.0).otherwise(F.least(low, hi)).alias("lo"), F.when(none, 0.0).otherwise(hi).alias("hi"), (none | (F.col("n_weak") == 0)).alias("exact"))


def exact_of(asked: DataFrame, texts: DataFrame, ix: DictIndex, eps: float) -> DataFrame:
    """(text_id, t, u, score): the best match of each span of ``asked``, 0 without one."""
    tokens = bounds.known_tokens(unit_rows(texts).join(asked.select("text_id").distinct(), "text_id", "left_semi"), ix)
    inside = asked.withColumn("pos", F.explode(F.sequence("t", "u"))).join(tokens, ["text_id", "pos"])
    best = topk.simple(inside, ix, bounds.KEYS, 1, eps).select(*bounds.KEYS, "score")
    return asked.join(best, bounds.KEYS, "left").select(*bounds.KEYS, F.coalesce("score", F.lit(0.0)).alias("score"))


def bounded(texts: DataFrame, model: Model, indexes: dict[str, DictIndex], init: str = "stats", eps: float = 0.5, width: int = 16) -> tuple[DataFrame, dict]:
    """Decode in rounds, for dictionaries that no worker holds: a search in each text's worker asks for features of spans,
    one distributed lookup for each dictionary answers all texts.

    The search is built anew from the bounds of each round, so nothing but bounds is kept. Texts with an answer leave; each
    round makes at least one feature of every other text exact, and asks for twice as many as the one before, so all texts
    are answered. A text without units has the score 0 and no spans.
    """
    spans = features.span_rows(features.unit_texts(texts), model.top)
    longest = held_decode.longest_spans(model)
    table = stored(features.with_bounds(spans, {d: initial_bounds(texts, indexes[d], longest[d], init, eps) for d in model.dicts}), "bounds")
    answers, cost = [], {"rounds": 0, "refined": 0}
    at = len(features.CHEAP)
    while True:
        got = stored(bviterbi.step(table, model, width), "round")
        answers.append(got.where("t is null").select("text_id", "score", "segs"))
        asked = got.where("t is not null").select("text_id", "t", "u", "dict").distinct()
        n = asked.count()
        cost = {"rounds": cost["rounds"] + 1, "refined": cost["refined"] + n}
        if not n:
            break
        table = table.join(asked.select("text_id").distinct(), "text_id", "left_semi")
        for j, d in enumerate(model.dicts):
            known = exact_of(asked.where(F.col("dict") == d).select("text_id", "t", "u"), texts, indexes[d], eps)
            put = lambda c, j=j: F.when(F.col("score").isNull(), F.col(c)).otherwise(F.transform(c, lambda x, i: F.when(i == at + j, F.col("score")).otherwise(x)))
            table = table.join(known, bounds.KEYS, "left").withColumns({"lo": put("lo"), "hi": put("hi")}).drop("score")
        table = stored(table.select("text_id", "n", "t", "u", "lo", "hi"), "bounds")
        width *= 2
    out = answers[0]
    for a in answers[1:]:
        out = out.unionByName(a)
    return with_empty(out, texts), cost


def choose(texts: DataFrame, ix: DictIndex, longest: int, eps: float = 0.5) -> str:
    """``bounded`` where spans read many strong postings on average, else ``segmented``: bounds cost two passes."""
    if held_decode.fits({"": ix}):
        return "bounded" if held_decode.strong_load(texts, ix, longest, eps) >= BOUNDED_FROM else "segmented"
    parted = bounds.split_strong_weak(bounds.span_vectors(unit_rows(texts), ix, longest), bounds.KEYS, eps)
    load = parted.where("strong").join(ix.lookup().select("tok", "df"), "tok").groupBy(*bounds.KEYS).agg(F.sum("df").alias("n"))
    mean = load.agg(F.avg("n")).first()[0] or 0.0
    return "bounded" if mean >= BOUNDED_FROM else "segmented"


def run(texts: DataFrame, model: Model, indexes: dict[str, DictIndex], method: str = "segmented", eps: float = 0.5, init: str = "stats", width: int = 16, plan: str = "auto") -> DataFrame:
    """(text_id, score, segs) of texts (text_id, text): one row for each, with score 0 and no spans where it has no units.

    ``none`` uses no dictionary; ``iterative``, ``progressive``, ``segmented``, ``bounded`` or ``auto``. Null texts count as
    empty; of equal scores, the one with shorter last spans, then of earlier labels, is the answer of exact decoding.
    ``plan``: as in ``batch``; ``held`` goes over the texts once, whatever the method.
    """
    if method == "none" or eps >= 1:
        method, indexes = "none", {}
    if method == "auto":
        method = choose(texts, max(indexes.values(), key=lambda ix: ix.n), model.top, eps)
    if plan == "held" or plan == "auto" and held_decode.fits(indexes):
        return held_decode.decode_texts(texts, model, indexes, method, eps, init, alike=True).select("text_id", "score", "segs")
    if method == "bounded":
        return bounded(texts, model, indexes, init, eps, width)[0]
    return with_empty(viterbi.decode(exact_spans(texts, model, indexes, method, eps), model), texts)
