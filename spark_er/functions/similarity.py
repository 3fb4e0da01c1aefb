"""Matchers: a similarity in [0, 1] of two attributes.

Each metric has two parts. ``prepare`` turns an attribute into a feature once for each entity, below the
shuffle; ``compare`` takes two features, once for each pair. Features are columns of their own before the join, so
Catalyst does not move their computation up to the pairs.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from spark_er.plans.registry import check_parameters, component, find


@dataclass(frozen=True)
class Metric:
    """``matrix``, where a metric has it, is ``compare`` for each of some features with each of others, as NumPy's doubles; NaN is null."""

    prepare: Callable[[Column], Column]
    compare: Callable[[Column, Column], Column]
    matrix: Callable[[pa.Array, pa.Array], np.ndarray] | None = None


def _ratio(top: Column, bottom: Column) -> Column:
    return F.when(bottom == 0, F.lit(None).cast("double")).otherwise(top.cast("double") / bottom.cast("double"))


def ngram_set(c: Column, n: int = 3, pad: bool = False, limit: int | None = None) -> Column:
    """Distinct lower-case character n-grams; a shorter text is one gram, a blank one has none."""
    c = c.cast("string")
    if limit:
        c = F.substring(c, 1, limit)
    c = F.lower(c)
    if pad:
        edge = F.lit("#" * (n - 1))
        c = F.when(F.char_length(c) > 0, F.concat(edge, c, edge)).otherwise(c)
    size = F.char_length(c)
    # characters once, then shifted copies joined element by element: a substring per position would be quadratic
    chars = F.split(c, "")
    grams = chars
    for k in range(1, n):
        grams = F.zip_with(grams, F.slice(chars, k + 1, F.greatest(size - k, F.lit(0))), lambda a, b: F.concat(a, b))
    whole = F.slice(grams, 1, F.greatest(size - n + 1, F.lit(0)))
    return F.when(size == 0, F.array().cast("array<string>")).when(size <= n, F.array(c)).otherwise(F.array_distinct(whole))


SET_SIMILARITIES: dict[str, Callable[[Column, Column, Column], Column]] = {
    "jaccard": lambda both, a, b: _ratio(both, a + b - both),
    "dice": lambda both, a, b: _ratio(2 * both, a + b),
    "overlap": lambda both, a, b: _ratio(both, F.least(a, b)),
    "cosine": lambda both, a, b: _ratio(both, F.sqrt(a.cast("double") * b)),
}


def set_similarity(a: Column, b: Column, sim: str) -> Column:
    return SET_SIMILARITIES[sim](F.size(F.array_intersect(a, b)), F.size(a), F.size(b))


def _set_matrix(sim: str) -> Callable[[pa.Array, pa.Array], np.ndarray]:
    def matrix(a: pa.Array, b: pa.Array) -> np.ndarray:
        from spark_er.operators.tiles import SIMILARITIES, products

        lists = pa.concat_arrays([a, b])
        code = lists.flatten().dictionary_encode().indices.to_numpy().astype(np.int64)
        size = lists.value_lengths().fill_null(0).to_numpy()
        codes = np.split(code, np.cumsum(size)[:-1])
        left, right = np.arange(len(a)), np.arange(len(a), len(lists))
        both = products(codes, None, left, right).astype(np.float64)
        top, bottom = SIMILARITIES[sim](both, size[left][:, None].astype(np.float64), size[right][None, :].astype(np.float64))
        return np.divide(top, bottom, out=np.full(both.shape, np.nan), where=bottom > 0)

    return matrix


@component("matcher", "ngram")
def ngram(n: int = 3, sim: str = "jaccard", pad: bool = False, limit: int | None = None) -> Metric:
    """Sets of character n-grams by Jaccard, Dice, overlap or cosine.

    Features are 64-bit hashes of the grams: less to shuffle, and long arrays intersect far faster than strings.
    """
    return Metric(lambda c: F.transform(ngram_set(c, n, pad, limit), lambda g: F.xxhash64(g)), lambda a, b: set_similarity(a, b, sim), _set_matrix(sim))


@component("matcher", "token_jaccard")
def token_jaccard(pattern: str = r"\s+") -> Metric:
    """Sets of words by Jaccard."""
    words = lambda c: F.array_distinct(F.filter(F.split(F.lower(c.cast("string")), pattern), lambda t: t != ""))
    return Metric(words, lambda a, b: set_similarity(a, b, "jaccard"), _set_matrix("jaccard"))


@component("matcher", "exact")
def exact(fold: bool = True, null_safe: bool = False) -> Metric:
    """Equality as 0 or 1; ``fold`` ignores case."""
    prepare = (lambda c: F.lower(c.cast("string"))) if fold else (lambda c: c)
    equal = (lambda a, b: a.eqNullSafe(b)) if null_safe else (lambda a, b: a == b)

    def matrix(a: pa.Array, b: pa.Array) -> np.ndarray:
        both = pa.concat_arrays([a, b]).dictionary_encode(null_encoding="encode").indices.to_numpy()
        out = (both[: len(a)][:, None] == both[len(a) :][None, :]).astype(np.float64)
        if not null_safe:
            out[a.is_null().to_numpy(zero_copy_only=False)[:, None] | b.is_null().to_numpy(zero_copy_only=False)[None, :]] = np.nan
        return out

    return Metric(prepare, lambda a, b: equal(a, b).cast("double"), matrix)


@component("matcher", "edit")
def edit(max_distance: int | None = None) -> Metric:
    """One minus edit distance over the longer length; beyond ``max_distance`` it is 0."""

    def compare(a: Column, b: Column) -> Column:
        longest = F.greatest(F.char_length(a), F.char_length(b))
        d = F.levenshtein(a, b) if max_distance is None else F.levenshtein(a, b, max_distance)
        return F.when(a.isNull() | b.isNull(), F.lit(None).cast("double")).when(longest == 0, F.lit(1.0)).when(d < 0, F.lit(0.0)).otherwise(1 - d / longest)

    return Metric(lambda c: F.lower(c.cast("string")), compare)


def jaro_winkler_of(a: str, b: str, prefix: float = 0.1) -> float:
    if a == b:
        return 1.0
    reach = max(0, max(len(a), len(b)) // 2 - 1)
    free = [True] * len(b)
    mine = []
    for i, c in enumerate(a):
        for j in range(max(0, i - reach), min(len(b), i + reach + 1)):
            if free[j] and b[j] == c:
                free[j] = False
                mine.append(c)
                break
    if not mine:
        return 0.0
    other = [c for c, f in zip(b, free) if not f]
    swapped = sum(x != y for x, y in zip(mine, other)) // 2
    m = len(mine)
    jaro = (m / len(a) + m / len(b) + (m - swapped) / m) / 3
    same = 0
    while same < min(4, len(a), len(b)) and a[same] == b[same]:
        same += 1
    return jaro + same * prefix * (1 - jaro) if jaro > 0.7 else jaro


@component("matcher", "jaro_winkler")
def jaro_winkler(prefix: float = 0.1) -> Metric:
    """Jaro-Winkler as an Arrow-batched UDF: no built-in expresses it."""

    @F.pandas_udf("double")
    def score(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series([None if x is None or y is None else jaro_winkler_of(x, y, prefix) for x, y in zip(a, b)], dtype="float64")

    return Metric(lambda c: F.lower(c.cast("string")), score)


@component("matcher", "numeric")
def numeric(scale: float | None = None) -> Metric:
    """Closeness of numbers: relative to the larger one, or linear down to 0 at ``scale``."""

    def compare(a: Column, b: Column) -> Column:
        gap = F.abs(a - b)
        if scale is not None:
            return F.greatest(F.lit(0.0), 1 - gap / scale)
        most = F.greatest(F.abs(a), F.abs(b))
        return F.when(most == 0, F.lit(1.0)).otherwise(F.greatest(F.lit(0.0), 1 - gap / most))

    def matrix(a: pa.Array, b: pa.Array) -> np.ndarray:
        x, y = a.to_numpy(zero_copy_only=False)[:, None], b.to_numpy(zero_copy_only=False)[None, :]
        out = np.abs(x - y)
        if scale is not None:
            return np.maximum(0.0, 1 - out / scale)
        most = np.fmax(np.abs(x), np.abs(y))  # of a number and null the number, as in compare
        with np.errstate(divide="ignore", invalid="ignore"):
            out /= most
        np.subtract(1.0, out, out=out)
        out[most == 0] = 1.0
        return np.maximum(0.0, out, out=out)

    return Metric(lambda c: c.cast("double"), compare, matrix)


@component("matcher", "temporal")
def temporal(max_days: int = 30) -> Metric:
    """Closeness of dates, down to 0 at ``max_days``."""
    return Metric(lambda c: c.cast("date"), lambda a, b: F.greatest(F.lit(0.0), 1 - F.abs(F.datediff(a, b)) / F.lit(float(max_days))))


@component("matcher", "vector_cosine")
def vector_cosine() -> Metric:
    """Cosine of two vectors of equal length, negative values as 0; vectors are normalised once per entity."""

    def prepare(c: Column) -> Column:
        v = c.cast("array<double>")
        norm = F.sqrt(F.aggregate(v, F.lit(0.0), lambda s, x: s + x * x))
        return F.when(norm > 0, F.transform(v, lambda x: x / norm))

    return Metric(prepare, lambda a, b: F.greatest(F.lit(0.0), F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)))


@component("matcher", "phonetic")
def phonetic() -> Metric:
    """Equality of phonetic codes."""
    return Metric(lambda c: F.soundex(c.cast("string")), lambda a, b: (a == b).cast("double"))


@component("matcher", "length_ratio")
def length_ratio() -> Metric:
    """Shorter over longer text length."""
    return Metric(lambda c: F.char_length(c.cast("string")), lambda a, b: _ratio(F.least(a, b), F.greatest(a, b)))


@dataclass(frozen=True)
class Matcher:
    """A metric on an attribute (or on one of each source) with its weight."""

    name: str
    attr: str
    metric: str
    weight: float = 1.0
    params: dict = field(default_factory=dict)
    right_attr: str | None = None

    def build(self) -> Metric:
        check_parameters("matcher", self.metric, self.params)
        return find("matcher", self.metric).make(**self.params)


def size_bound(matchers: Sequence[Matcher], threshold: float) -> Column | None:
    """A condition that every pair above the threshold meets, where sizes alone bound the similarity.

    Jaccard of two sets is at most the smaller size over the larger. Only a single n-gram matcher decides alone.
    """
    if len(matchers) != 1 or matchers[0].metric != "ngram" or matchers[0].params.get("sim", "jaccard") != "jaccard":
        return None
    a, b = F.size(f"left_f_{matchers[0].name}"), F.size(f"right_f_{matchers[0].name}")
    return F.least(a, b) >= F.greatest(a, b) * threshold


def features(ents: DataFrame, matchers: Sequence[Matcher], side: str = "left") -> DataFrame:
    """``src, eid, part_no`` and ``f_<name>`` of each matcher: all that has to travel."""
    cols = []
    for m in matchers:
        attr = m.right_attr if side == "right" and m.right_attr else m.attr
        cols.append(m.build().prepare(F.col(attr)).alias(f"f_{m.name}"))
    return ents.select("src", "eid", "part_no", *cols)


def feature_names(matchers: Sequence[Matcher]) -> list[str]:
    return [f"f_{m.name}" for m in matchers]


def score(pairs: DataFrame, matchers: Sequence[Matcher]) -> DataFrame:
    """``left_id, right_id, sim_<name>`` of pairs that carry left_f_<name> and right_f_<name>."""
    sims = [m.build().compare(F.col(f"left_f_{m.name}"), F.col(f"right_f_{m.name}")).alias(f"sim_{m.name}") for m in matchers]
    ids = [c for c in pairs.columns if not c.startswith(("left_f_", "right_f_"))]
    return pairs.select(*ids, *sims)


def attach(pairs: DataFrame, feats: DataFrame, right: DataFrame | None = None) -> DataFrame:
    """Features joined to bare id pairs, for pairs that were made without them."""
    names = [c for c in feats.columns if c.startswith("f_")]
    a = feats.select(F.col("eid").alias("left_id"), *(F.col(c).alias(f"left_{c}") for c in names))
    b = (feats if right is None else right).select(F.col("eid").alias("right_id"), *(F.col(c).alias(f"right_{c}") for c in names))
    return pairs.join(a, "left_id").join(b, "right_id")
