"""Language identification by rank-order profiles.

A language's profile is the list of its most frequent character n-grams, by rank. A document is compared to each profile
by the out-of-place distance: for each of the document's most frequent n-grams, how far its rank is from its rank in the
profile, or a fixed penalty where the profile lacks it. N-grams are of 1 to 3 characters of lower-cased words with a space
at either end, so those of a space between words too; they are counted as integers over an alphabet of single characters.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from segmatch.llm.common import keep_rows, map_arrow

NOT_LETTERS = re.compile(r"[\W\d_]+")
LENGTH = 300
MOST_LANGUAGES = 1000
UNKNOWN = "und"
SPACE = np.int64(32)


def ngrams(text: str) -> tuple[np.ndarray, np.ndarray] | None:
    """Distinct n-grams of the whole text, each packed in one integer of 21 bits a character, ascending, with counts; None without a letter."""
    plain = NOT_LETTERS.sub(" ", text.lower()).strip()
    if not plain:
        return None
    one = np.frombuffer(f" {plain} ".encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.int64)
    two = one[:-1] << 21 | one[1:]
    three = two[:-1] << 21 | one[2:]
    every = np.sort(np.concatenate([one[one != SPACE], two, three]))
    first = np.flatnonzero(np.diff(every, prepend=-1))
    return every[first], np.diff(first, append=len(every))


def ranked(codes: np.ndarray, counts: np.ndarray, length: int = LENGTH) -> np.ndarray:
    """The most frequent n-grams, by count, then by code."""
    return codes[np.argsort(-counts, kind="stable")[:length]]


@dataclass
class Profiles:
    """All profiles over the union of their n-grams: ``ranks[i, j]`` is the rank of n-gram i in language j, or the penalty."""

    languages: list[str]
    codes: np.ndarray
    ranks: np.ndarray
    length: int

    @classmethod
    def of(cls, lists: dict[str, np.ndarray], length: int = LENGTH) -> Profiles:
        languages = sorted(lists)
        codes = np.unique(np.concatenate([*lists.values(), np.zeros(0, np.int64)]))
        ranks = np.full((len(codes) + 1, len(languages)), length, np.int32)
        for j, lang in enumerate(languages):
            ranks[np.searchsorted(codes, lists[lang]), j] = np.arange(len(lists[lang]))
        return cls(languages, codes, ranks, length)

    def predict(self, text: str | None) -> tuple[str, float]:
        """The nearest language and 1 - distance / greatest distance; ``und`` and 0 without a letter, or without profiles."""
        grams = ngrams(text) if text else None
        if grams is None or not self.languages:
            return UNKNOWN, 0.0
        own = ranked(*grams, self.length)
        at = np.searchsorted(self.codes, own)
        at[(at == len(self.codes)) | (self.codes[np.minimum(at, len(self.codes) - 1)] != own)] = len(self.codes)
        place = np.arange(len(own))[:, None]
        there = self.ranks[at]
        away = np.where(there < self.length, np.abs(there - place), self.length).sum(axis=0)
        best = int(away.argmin())
        return self.languages[best], float(1 - away[best] / (self.length * len(own)))


def held_out(doc_id) -> F.Column:
    """Whether a row is kept from learning: crc32 of its id as text, modulo 4, is 2; a null id isn't held out."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def fit(docs: DataFrame, per_language: int = 400, length: int = LENGTH) -> Profiles:
    """Profiles from at most ``per_language`` documents of each language, chosen by a hash of doc_id.

    Only rows that aren't held out and have a language count. All languages are learnt; up to MOST_LANGUAGES of them, the
    sample of ids goes by broadcast, beyond it by a join. The profiles, ``length`` n-grams of each language, go to all workers.
    """
    rows = docs.where(~held_out(docs["doc_id"]) & docs["lang"].isNotNull() & docs["doc_id"].isNotNull()).select("doc_id", "lang")
    common = rows.groupBy("lang").agg(F.count("*").alias("n"))
    held = F.broadcast if common.count() <= MOST_LANGUAGES else lambda d: d
    # A hash first thins each language to little more than its share, so that the exact cut has few rows to order.
    place = F.pmod(F.xxhash64("doc_id", F.lit(17)), F.lit(1 << 31))
    thin = rows.join(held(common), "lang").where(place.cast("double") * F.col("n") <= F.lit(1.5 * per_language * (1 << 31)))
    turn = F.row_number().over(W.partitionBy("lang").orderBy(place, "doc_id"))
    some = thin.withColumn("turn", turn).where(F.col("turn") <= per_language).select("doc_id", "lang").distinct()

    def count(b: pa.RecordBatch) -> pa.RecordBatch | None:
        by: dict[str, list] = {}
        for lang, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
            if (g := ngrams(text or "")) is not None:
                by.setdefault(lang, []).append(g)
        if not by:
            return None
        out = []
        for lang, grams in by.items():
            codes, back = np.unique(np.concatenate([c for c, _ in grams]), return_inverse=True)
            out.append((lang, codes, np.bincount(back, np.concatenate([n for _, n in grams])).astype(np.int64)))
        return pa.RecordBatch.from_arrays([pa.array([x for x, c, _ in out for _ in c]), pa.array(np.concatenate([c for _, c, _ in out])), pa.array(np.concatenate([n for _, _, n in out]))], names=["lang", "code", "n"])

    texts = docs.select("doc_id", "lang", "text").join(held(some), ["doc_id", "lang"]).select("lang", "text")
    totals = map_arrow(texts, count, "lang string, code long, n long").groupBy("lang", "code").agg(F.sum("n").alias("n"))
    place = F.row_number().over(W.partitionBy("lang").orderBy(F.desc("n"), "code"))
    lists: dict[str, list[tuple[int, int]]] = {}
    for r in totals.withColumn("place", place).where(F.col("place") <= length).collect():
        lists.setdefault(r["lang"], []).append((r["place"], r["code"]))
    return Profiles.of({k: np.array([c for _, c in sorted(v)], np.int64) for k, v in lists.items()}, length)


def identify(docs: DataFrame, profiles: Profiles) -> DataFrame:
    """doc_id, held_out, lang_pred, score of each row, from its whole text alone; repeated rows get a row each."""
    held = docs.sparkSession.sparkContext.broadcast(profiles)

    def run(b: pa.RecordBatch) -> pa.RecordBatch:
        got = [held.value.predict(t) for t in b.column(2).to_pylist()]
        return pa.RecordBatch.from_arrays([*b.columns[:2], pa.array([x for x, _ in got], pa.string()), pa.array([x for _, x in got], pa.float64())], names=["doc_id", "held_out", "lang_pred", "score"])

    given = docs.select(docs["doc_id"].cast("long").alias("doc_id"), held_out(docs["doc_id"]).alias("held_out"), docs["text"].alias("text"))
    return map_arrow(given, run, "doc_id long, held_out boolean, lang_pred string, score double")


def keep_known(docs: DataFrame, profiles: Profiles, least: float = 0.0) -> DataFrame:
    """The rows of ``docs`` with a language, at a score of ``least`` or more; all their columns.

    A null text and one without a letter have none; repeated rows each stay; of equally near languages the first by name counts.
    """
    held = docs.sparkSession.sparkContext.broadcast(profiles)

    def chooser():
        def choose(texts: list[str]) -> np.ndarray:
            got = [held.value.predict(t) for t in texts]
            return np.array([lang != UNKNOWN and score >= least for lang, score in got], bool)

        return choose

    return keep_rows(docs, "text", chooser)
