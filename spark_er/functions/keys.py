"""Blocking-key generators: functions of attributes to one key, or to a set of keys.

A key is null where it would be blank. Parts of a key are joined with a separator that data does not
hold, so ('ab', 'c') and ('a', 'bc') differ.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column
from pyspark.sql import functions as F

from spark_er.functions import minhash
from spark_er.functions.similarity import ngram_set
from spark_er.plans.registry import component

SEPARATOR = "\x1f"


def _col(c: Column | str) -> Column:
    return F.col(c) if isinstance(c, str) else c


def _key(parts: Sequence[Column]) -> Column:
    text = [F.coalesce(p.cast("string"), F.lit("")) for p in parts]
    whole = text[0] if len(text) == 1 else F.concat_ws(SEPARATOR, *text)
    return F.when(F.trim(F.translate(whole, SEPARATOR, "")) != "", whole)


def _many(cols) -> list[Column]:
    return [_col(c) for c in (cols if isinstance(cols, (list, tuple)) else [cols])]


@component("key", "prefix")
def prefix(cols, k: int = 3) -> Column:
    """First k characters of each attribute, lower-cased."""
    return _key([F.lower(F.substring(c.cast("string"), 1, k)) for c in _many(cols)])


@component("key", "attribute")
def attribute(cols) -> Column:
    """Whole values."""
    return _key(_many(cols))


@component("key", "suffix")
def suffix(cols, k: int = 3) -> Column:
    """Last k characters of each attribute, lower-cased."""
    return _key([F.lower(F.right(c.cast("string"), F.lit(k))) for c in _many(cols)])


@component("key", "soundex")
def soundex_key(cols) -> Column:
    """Phonetic code of each attribute."""
    return _key([F.soundex(c) for c in _many(cols)])


@component("key", "numeric_bucket")
def numeric_bucket(cols, width: float = 10) -> Column:
    """Number of the bucket of the given width."""
    return _key([F.floor(c / width) for c in _many(cols)])


@component("key", "date")
def date_key(cols, form: str = "yyyyMM") -> Column:
    """Date cut to a format."""
    return _key([F.date_format(c, form) for c in _many(cols)])


@component("key", "regexp")
def regexp_key(cols, pattern: str = "(.*)", group: int = 1) -> Column:
    """Part of each attribute that a pattern's group matches."""
    return _key([F.lower(F.regexp_extract(c, pattern, group)) for c in _many(cols)])


@component("key", "tokens")
def token_keys(cols, pattern: str = r"\s+") -> Column:
    """A set of keys: one for each token."""
    sets = [F.split(F.lower(F.coalesce(c.cast("string"), F.lit(""))), pattern) for c in _many(cols)]
    return F.array_distinct(F.filter(F.flatten(F.array(*sets)), lambda t: t != ""))


@component("key", "least_ngrams")
def least_ngrams(cols, n: int = 4, k: int = 2) -> Column:
    """A set of keys: the k character n-grams of least hash (a small sketch of the text)."""
    grams = ngram_set(F.coalesce(_many(cols)[0].cast("string"), F.lit("")), n)
    ordered = F.array_sort(F.transform(grams, lambda g: F.struct(F.xxhash64(g).alias("h"), g.alias("g"))))
    return F.transform(F.slice(ordered, 1, k), lambda x: x["g"])


@component("key", "sorted_ngrams")
def sorted_ngram_key(cols, n: int = 2) -> Column:
    """The distinct n-grams of the letters and digits in alphabetical order: words may swap places or come twice."""
    parts = [F.regexp_replace(F.lower(F.coalesce(c.cast("string"), F.lit(""))), r"[^\p{L}\p{N}]", "") for c in _many(cols)]
    return _key([F.array_join(F.array_sort(ngram_set(p, n)), "") for p in parts])


@component("key", "minhash_bands")
def minhash_bands(cols, n: int = 4, bands: int = 4, rows: int = 2) -> Column:
    """A set of keys: for each band the least hashes of the text's n-grams under ``rows`` seeds.

    Two texts of Jaccard similarity s share a band with a probability of 1 - (1 - s^rows)^bands.
    """
    whole = F.arrow_udf(minhash.keys_of(n, bands, rows), "array<string>")
    return whole(F.lower(F.coalesce(_many(cols)[0].cast("string"), F.lit(""))))


@component("key", "constant")
def constant_key(cols=()) -> Column:
    """One block for everything: all pairs, to be split."""
    return F.lit("*")
