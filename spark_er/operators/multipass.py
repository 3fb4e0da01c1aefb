"""Several keys for each entity, and ways to compare each pair once.

An entity's keys are a sorted array without nulls. Under each key a copy is emitted with the set of
the entity's *smaller* keys; a pair is compared under a key only if the two smaller-key sets are
disjoint, which holds for the smallest common key alone. The test is part of the join condition:
no shuffle of pairs, no similarity for pairs that fail it.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from spark_er.operators.components import connected_components
from spark_er.plans.registry import component
from spark_er.sources.shared import hot_keys, skew_join, staged


def _tag(number: int):
    # a function of one argument: transform() takes a second one for the element's place
    return lambda v: F.struct(F.lit(number).alias("pass"), v.alias("key"))


def key_array(keys: Sequence[Column], *, shared_namespace: bool = False, sets: bool = False) -> Column:
    """Sorted distinct keys. Unless the namespace is shared, equal texts of two passes are two keys.

    With ``sets`` each of ``keys`` is itself an array of keys.
    """
    if sets:
        flat = [k if shared_namespace else F.transform(k, _tag(p)) for p, k in enumerate(keys)]
        whole = F.flatten(F.array(*flat))
    else:
        whole = F.array(*(k if shared_namespace else F.when(k.isNotNull(), F.struct(F.lit(p).alias("pass"), k.alias("key"))) for p, k in enumerate(keys)))
    return F.array_sort(F.array_distinct(F.array_compact(whole)))


def with_rare_keys(ents: DataFrame, keys: Column, most: int) -> DataFrame:
    """``ents`` with ``rare``: those of an array of keys that 2 to ``most`` entities hold, sorted.

    A key that no other entity has makes no pair, and a common one too many.
    """
    each = ents.select("eid", F.explode(F.array_distinct(keys)).alias("k"))
    few = each.groupBy("k").agg(F.count("*").alias("n")).where(F.col("n").between(2, most))
    held = each.join(few, "k").groupBy("eid").agg(F.array_sort(F.collect_set("k")).alias("rare"))
    return ents.join(held, "eid", "left").withColumn("rare", F.coalesce("rare", F.array().cast("array<string>")))


def emit(ents: DataFrame, keys: Column, keep: Sequence[str] = ()) -> DataFrame:
    """A copy of each entity under each of its keys: ``bkey, eid, smaller, keys`` and kept attributes."""
    rows = ents.select("eid", keys.alias("keys"), *keep)
    # explode_outer: a plain explode makes Catalyst evaluate the key expressions a second time for a size filter
    out = rows.withColumn("bkey", F.explode_outer("keys")).where(F.col("bkey").isNotNull())
    return out.withColumn("smaller", F.filter("keys", lambda k: k < F.col("bkey")))


@component("blocking", "multipass")
def multipass_pairs(ents: DataFrame, keys: Column, *, redundancy: str = "smallest_key", keep: Sequence[str] = (), right: DataFrame | None = None, right_keys: Column | None = None) -> DataFrame:
    """Union of the blocks of all keys.

    ``redundancy``: 'smallest_key' (smaller-key sets disjoint), 'min_common' (the block is the least common
    key; the same pairs), 'distinct' (all pairs, then a distinct), 'none' (all pairs, repeated).
    """
    a = emit(ents, keys, keep)
    b = a if right is None else emit(right, right_keys if right_keys is not None else keys, keep)
    a = a.select("bkey", F.col("eid").alias("left_id"), F.col("smaller").alias("sa"), F.col("keys").alias("ka"), *(F.col(c).alias(f"left_{c}") for c in keep))
    b = b.select("bkey", F.col("eid").alias("right_id"), F.col("smaller").alias("sb"), F.col("keys").alias("kb"), *(F.col(c).alias(f"right_{c}") for c in keep))
    pairs = (a.hint("merge") if right is None else a).join(b, "bkey")
    if right is None:
        pairs = pairs.where("left_id < right_id")
    if redundancy == "smallest_key":
        pairs = pairs.where(~F.arrays_overlap("sa", "sb"))
    elif redundancy == "min_common":
        pairs = pairs.where(F.col("bkey") == F.array_min(F.array_intersect("ka", "kb")))
    elif redundancy not in ("none", "distinct"):
        raise ValueError(f"redundancy is {redundancy!r}")
    pairs = pairs.select("left_id", "right_id", *(f"{s}_{c}" for c in keep for s in ("left", "right")))
    return pairs.dropDuplicates(["left_id", "right_id"]) if redundancy == "distinct" else pairs


MOST_BANDS = 8


def band_links(ents: DataFrame, keys: Column, bands: int) -> DataFrame:
    """``eid, component, links, keys`` of each entity: the pairs of the blocks of ``bands`` keys, without making one.

    ``keys`` is an array of ``bands`` keys, one for each band at the band's place and different between bands, or empty. Two
    entities with a common key are linked; ``links`` counts the other entities that one is linked with, ``component`` is the least id
    reachable by links. Of the entities that share some key with one, inclusion and exclusion count each once: those with equal keys in
    every one of a set of bands add for sets of odd size and take away for even ones. So the work is 2^bands - 1 rows for each entity,
    whatever the size of a block.
    """
    if not 1 <= bands <= MOST_BANDS:
        raise ValueError(f"{bands} bands: 1 to {MOST_BANDS} can be counted")
    rows = staged(ents.select("eid", keys.alias("keys")), "band-keys")
    subsets = [[b for b in range(bands) if m >> b & 1] for m in range(1, 2**bands)]
    # 128 bits stand for the keys of a set of bands, which are long texts
    unit = lambda s: F.struct(F.md5(F.concat_ws("\x1f", *(F.col("keys")[b] for b in s))).alias("k"), F.lit(1 if len(s) % 2 else -1).alias("sign"), F.lit(len(s) == 1).alias("own"))
    each = rows.where(F.size("keys") > 0).select("eid", F.explode(F.array(*map(unit, subsets))).alias("u")).select("eid", "u.*")
    counted = staged(each.groupBy("k").agg(F.count("*").alias("n"), F.min("eid").alias("first")).where("n > 1"), "band-counts")
    met = skew_join(each, counted, "k", hot_keys(counted, "k", counted.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]))
    firsts = F.collect_set(F.when(F.col("own") & (F.col("first") < F.col("eid")), F.col("first")))
    # entities alone with their keys in a set of bands are left out, so the entity itself is taken away once for each set
    held = staged(met.groupBy("eid").agg(F.sum(F.col("sign") * (F.col("n") - 1)).alias("links"), firsts.alias("firsts")), "band-links")
    classes = connected_components(held.select(F.col("eid").alias("left_id"), F.explode("firsts").alias("right_id")))
    out = rows.join(held.select("eid", "links"), "eid", "left").join(classes, "eid", "left")
    return out.select("eid", F.coalesce("component", "eid").alias("component"), F.coalesce("links", F.lit(0)).cast("long").alias("links"), "keys")


def redundancy_report(ents: DataFrame, keys: Column) -> DataFrame:
    """``emitted, distinct_pairs, saved``: comparisons with and without repeated pairs."""
    counted = lambda how, name: multipass_pairs(ents, keys, redundancy=how).agg(F.count("*").alias(name))
    both = counted("none", "emitted").crossJoin(counted("smallest_key", "distinct_pairs"))
    return both.withColumn("saved", F.col("emitted") - F.col("distinct_pairs"))
