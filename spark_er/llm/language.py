"""Language identification by rank-order profiles of character n-grams.

A language's profile is its ``profile_size`` most frequent 1- to 3-grams in rank order. A
text's own most frequent n-grams are ranked the same way, and the out-of-place
distance adds up how far each of them stands from its rank in the profile; n-grams the
profile lacks cost ``profile_size``. The language with the least distance is predicted and
the score is one minus that distance over the greatest possible.

``identify_languages`` learns from at most ``sample_per_language`` labelled documents of each language, those with
the least hash slot of their id: a bounded sample, the same at every run. ``keep_identified`` counts n-grams and sets its
floor over all labelled documents. Everything else reads all documents, whole. Profiles are languages x profile_size rows
and go with the task.

Defined results: a text that is null or has no letter is ``und`` with score 0, as is
everything where nothing was learned; ties go to the alphabetically first language and, among
n-grams, to the smaller code; repeated rows get equal results; an empty table gives no rows.
"""

from __future__ import annotations

import sys
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from spark_er.llm.arrow import text_batches, values
from spark_er.llm.staging import small, staged

UNDETERMINED = "und"
BITS = 21
HASH_SLOTS = 4096
HELD_CODES = 1_000_000
SCORE_BINS = 65_536


@cache
def _folded() -> np.ndarray:
    """Lower-case letter of each code point; a blank for what is no letter."""
    out = np.full(sys.maxunicode + 1, 32, np.int64)
    for c in range(sys.maxunicode + 1):
        ch = chr(c)
        if ch.isalpha():
            low = ch.lower()
            out[c] = ord(low) if len(low) == 1 else c
    return out


def ngram_counts(text: str | None) -> tuple[np.ndarray, np.ndarray]:
    """Codes and counts of the 1- to 3-grams of the text's words, blanks at word ends included."""
    if not text:
        return np.empty(0, np.int64), np.empty(0, np.int64)
    raw = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), "<u4")
    c = np.concatenate([[32], _folded()[raw], [32]])
    c = c[np.concatenate([[True], (c[1:] != 32) | (c[:-1] != 32)])]  # one blank between words
    if len(c) < 3:
        return np.empty(0, np.int64), np.empty(0, np.int64)
    letter = c != 32
    two = (c[:-1] << BITS) | c[1:]
    three = ((two[:-1] << BITS) | c[2:])[letter[1:-1]]  # a blank stands at an end only
    return np.unique(np.concatenate([c[letter], two, three]), return_counts=True)


def top_ranked(codes: np.ndarray, counts: np.ndarray, size: int) -> np.ndarray:
    """The ``size`` most frequent codes in rank order; equal counts by code."""
    if len(codes) > size:
        least = np.partition(counts, len(counts) - size)[len(counts) - size]
        keep = counts >= least
        codes, counts = codes[keep], counts[keep]
    return codes[np.lexsort((codes, -counts))][:size]


def _training_counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    held: dict[str, list[tuple[np.ndarray, np.ndarray]]] = {}

    def merged(lang: str) -> tuple[np.ndarray, np.ndarray]:
        codes, at = np.unique(np.concatenate([c for c, _ in held[lang]]), return_inverse=True)
        return codes, np.bincount(at, np.concatenate([n for _, n in held[lang]]), len(codes)).astype(np.int64)

    def said() -> Iterator[pa.RecordBatch]:
        for lang in held:
            codes, counts = merged(lang)
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(codes), pa.string()), pa.array(codes), pa.array(counts)], names=["lang", "code", "n"])
        held.clear()

    size = 0
    for b in batches:
        for lang, text in zip(b.column(0).to_pylist(), values(b.column(1))):
            held.setdefault(lang, []).append(ngram_counts(text))
            size += len(held[lang][-1][0])
            if size > HELD_CODES:
                for x in held:
                    held[x] = [merged(x)]
                size = sum(len(x[0][0]) for x in held.values())
                if size > HELD_CODES // 2:  # parts are added up later
                    yield from said()
                    size = 0
    yield from said()


def _sample(labelled: DataFrame, sample_per_language: int) -> DataFrame:
    """``lang, text`` that languages are learned from."""
    text_batches(labelled.sparkSession)
    # where a language's sample ends is read off a histogram of hashes, so no task sorts a whole language
    slot = F.pmod(F.xxhash64("doc_id"), F.lit(HASH_SLOTS))
    counts = labelled.groupBy("lang", slot.alias("slot")).agg(F.count("*").alias("n"))
    before = F.sum("n").over(Window.partitionBy("lang").orderBy("slot").rowsBetween(Window.unboundedPreceding, -1))
    last = counts.withColumn("before", F.coalesce(before, F.lit(0))).where(F.col("before") < sample_per_language).groupBy("lang").agg(F.max("slot").alias("last"))
    near = labelled.select("doc_id", "lang", slot.alias("slot")).join(small(staged(last, "language-slots"), 100_000), "lang").where("slot <= last")
    first = Window.partitionBy("lang").orderBy("slot", F.xxhash64("doc_id"), "doc_id")
    chosen = near.withColumn("at", F.row_number().over(first)).where(F.col("at") <= sample_per_language).select("doc_id", "lang").distinct()
    chosen = staged(chosen, "language-sample")
    return labelled.join(small(chosen, 1_000_000), ["doc_id", "lang"]).select("lang", "text")


def learn_profiles(labelled: DataFrame, *, sample_per_language: int = 1000, profile_size: int = 300) -> dict[str, list[int]]:
    """Profiles from ``labelled`` (doc_id, text, lang; lang not null)."""
    return _profiles(_sample(labelled, sample_per_language), profile_size)


def _profiles(texts: DataFrame, profile_size: int) -> dict[str, list[int]]:
    counted = texts.mapInArrow(_training_counts, "lang string, code long, n long").groupBy("lang", "code").agg(F.sum("n").alias("n"))
    best = Window.partitionBy("lang").orderBy(F.desc("n"), "code")
    rows = counted.withColumn("at", F.row_number().over(best)).where(F.col("at") <= profile_size).select("lang", "code", "at").collect()
    out: dict[str, list[int]] = {}
    for r in sorted(rows, key=lambda r: (r["lang"], r["at"])):
        out.setdefault(r["lang"], []).append(r["code"])
    return out


class RankOrder:
    def __init__(self, profiles: dict[str, list[int]], size: int) -> None:
        self.languages, self.size = sorted(profiles), size
        self.codes = np.unique(np.array([c for p in profiles.values() for c in p], np.int64))
        self.rank = np.full((len(self.languages), len(self.codes) + 1), -1, np.int64)
        for i, lang in enumerate(self.languages):
            self.rank[i, np.searchsorted(self.codes, profiles[lang])] = np.arange(len(profiles[lang]))

    def scores(self, text: str | None) -> np.ndarray | None:
        """Score of each language in order; none for a text without a letter."""
        codes, counts = ngram_counts(text)
        if not len(codes) or not self.languages:
            return None
        own = top_ranked(codes, counts, self.size)
        at = np.searchsorted(self.codes, own)
        at[at == len(self.codes)] = 0
        known = self.codes[at] == own
        there = self.rank[:, np.where(known, at, len(self.codes))]
        distance = np.where(there < 0, self.size, np.minimum(np.abs(there - np.arange(len(own))), self.size)).sum(axis=1)
        return 1.0 - distance / (self.size * len(own))

    def predict(self, text: str | None) -> tuple[str, float]:
        scores = self.scores(text)
        if scores is None:
            return UNDETERMINED, 0.0
        best = int(scores.argmax())
        return self.languages[best], float(scores[best])


def _floor_scores(profiles: dict[str, list[int]], size: int):
    """Best score of each text, and its best without its own language."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = RankOrder(profiles, size)
        for b in batches:
            known, unlearned = [], []
            for lang, text in zip(b.column(0).to_pylist(), values(b.column(1))):
                scores = model.scores(text)
                if scores is None:
                    continue
                known.append(float(scores.max()))
                others = [float(v) for k, v in zip(model.languages, scores) if k != lang]
                unlearned.append(max(others) if others else None)
            yield pa.RecordBatch.from_arrays([pa.array(known, pa.float64()), pa.array(unlearned, pa.float64())], names=["known", "unlearned"])

    return run


def percentile(scores: DataFrame, name: str, share: float) -> float | None:
    """Exact percentile of a column of scores from 0 to 1, as Spark's ``percentile``, without all values in one task.

    A histogram tells which bins hold the values in question, and only these bins' values are looked at.
    """
    binned = scores.where(F.col(name).isNotNull()).select(F.col(name).alias("v"), F.floor(F.col(name) * SCORE_BINS).alias("bin"))
    bins = sorted(tuple(r) for r in binned.groupBy("bin").count().collect())
    at = share * (sum(n for _, n in bins) - 1)
    if not bins:
        return None
    wanted = []
    for k in (int(at), -int(-at // 1)):
        before = 0
        for b, n in bins:
            if k < before + n:
                rows = sorted(tuple(r) for r in binned.where(F.col("bin") == b).groupBy("v").count().collect())
                for v, m in rows:
                    if k < before + m:
                        wanted.append(v)
                        break
                    before += m
                break
            before += n
    low, high = wanted
    return low + (high - low) * (at - int(at))


def score_floor(texts: DataFrame, profiles: dict[str, list[int]], profile_size: int) -> float:
    """Least score of a text in a learned language, from the training ``texts`` (lang, text).

    A text scored without the profile of its own language stands for one in an unlearned language. The
    floor is halfway between the score that 90 % of these stay below and the one that 99 % of them reach; where
    the former is not the lower one, it is the latter.
    """
    scored = staged(texts.mapInArrow(_floor_scores(profiles, profile_size), "known double, unlearned double"), "language-scores")
    low, high = percentile(scored, "known", 0.01), percentile(scored, "unlearned", 0.9) or 0.0
    return 0.0 if low is None else low - max(0.0, low - high) / 2


def _predict(profiles: dict[str, list[int]], size: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = RankOrder(profiles, size)
        for b in batches:
            said = [model.predict(t) for t in values(b.column(b.num_columns - 1))]
            cols = [b.column(i) for i in range(b.num_columns - 1)]
            yield pa.RecordBatch.from_arrays([*cols, pa.array([s[0] for s in said], pa.string()), pa.array([s[1] for s in said], pa.float64())], names=[*b.schema.names[:-1], "lang_pred", "score"])

    return run


def held_out(doc_id: Column) -> Column:
    """Fold of a document: the remainder of its id's CRC is 0. A null id counts as an empty text."""
    return F.pmod(F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")), F.lit(5)) == 0


def identify_languages(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", sample_per_language: int = 1000, profile_size: int = 300) -> DataFrame:
    """``doc_id, held_out, lang_pred, score``, one row per row; learned from rows not held out."""
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"), F.col(lang_col).cast("string").alias("lang"))
    labelled = rows.where(F.col("lang").isNotNull() & ~held_out(F.col("doc_id")))
    profiles = learn_profiles(labelled, sample_per_language=sample_per_language, profile_size=profile_size)
    return rows.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "text").mapInArrow(_predict(profiles, profile_size), "doc_id long, held_out boolean, lang_pred string, score double")


def keep_identified(
    docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", min_score: float | None = None, profile_size: int = 300
) -> DataFrame:
    """``docs`` without the rows that are undetermined or score below ``min_score``; all columns stay.

    Without ``min_score`` it is the ``score_floor`` of all labelled texts that are not held out, of which the profiles are made too.
    Only the text goes to Python; nothing is joined or shuffled.
    """
    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text"), F.col(lang_col).cast("string").alias("lang"))
    labelled = rows.where(F.col("lang").isNotNull() & ~held_out(F.col("doc_id")))
    text_batches(docs.sparkSession)
    texts = labelled.select("lang", "text")
    profiles = _profiles(texts, profile_size)
    floor = score_floor(texts, profiles, profile_size) if profiles and min_score is None else min_score or 0.0

    @F.arrow_udf("boolean")
    def known(text: pa.Array) -> pa.Array:
        model = RankOrder(profiles, profile_size)
        said = (model.predict(t) for t in values(text))
        return pa.array([lang != UNDETERMINED and score >= floor for lang, score in said], pa.bool_())

    if not profiles:  # nothing was learned, so only a text without letters can be told
        return docs.where(F.coalesce(F.col(text_col).cast("string"), F.lit("")).rlike(r"\p{L}"))
    return docs.where(known(F.col(text_col).cast("string")))
