"""Candidate pairs from blocks of equal keys.

A pair is ``left_id, right_id``: inside one source ``left_id < right_id``; between two sources the id
of R, then that of S. ``keep`` names attributes that travel along as ``left_x`` and ``right_x``; nothing
else is shuffled.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from spark_er.plans.registry import component


def side(ents: DataFrame, key: Column | None, name: str, keep: Sequence[str] = ()) -> DataFrame:
    """``bkey, <name>_id, <name>_attributes``."""
    cols = [F.col("eid").alias(f"{name}_id"), *(F.col(c).alias(f"{name}_{c}") for c in keep)]
    return ents.select(*([key.alias("bkey")] if key is not None else []), *cols)


def with_null_policy(ents: DataFrame, key: Column, null_keys: str) -> tuple[DataFrame, Column]:
    if null_keys == "drop":
        return ents.where(key.isNotNull()), key
    if null_keys in ("single_block", "compare_all"):
        return ents, F.coalesce(key, F.lit("\0null"))
    raise ValueError(f"null_keys is {null_keys!r}")


@component("blocking", "standard")
def standard_pairs(ents: DataFrame, key: Column, *, keep: Sequence[str] = (), null_keys: str = "drop") -> DataFrame:
    """All pairs inside each block of one source.

    ``null_keys``: 'drop' leaves entities without key out, 'single_block' compares them with each other,
    'compare_all' also compares them with every other entity, which costs entities without key times all entities: it is
    meant for a few of them.
    """
    rows, block = with_null_policy(ents, key, null_keys)
    a, b = side(rows, block, "left", keep), side(rows, block, "right", keep)
    # a merge join: both sides are one exchange, used twice, so features are made once, and pairs, which are the
    # work, are spread by key instead of staying where the input happened to lie
    pairs = a.hint("merge").join(b, "bkey").where("left_id < right_id").drop("bkey")
    if null_keys != "compare_all":
        return pairs
    lost = side(ents.where(key.isNull()), None, "left", keep)
    kept = side(ents.where(key.isNotNull()), None, "right", keep)
    cross = lost.crossJoin(kept)
    swap = F.col("left_id") > F.col("right_id")
    cols = []
    for c in ("id", *keep):
        cols += [F.when(swap, F.col(f"right_{c}")).otherwise(F.col(f"left_{c}")).alias(f"left_{c}"), F.when(swap, F.col(f"left_{c}")).otherwise(F.col(f"right_{c}")).alias(f"right_{c}")]
    return pairs.unionByName(cross.select(*cols))


@component("blocking", "standard_link")
def standard_link(left: DataFrame, right: DataFrame, key_left: Column, key_right: Column, *, keep: Sequence[str] = ()) -> DataFrame:
    """All pairs of R and S with a common key. Spark broadcasts S where its size allows."""
    a = side(left.where(key_left.isNotNull()), key_left, "left", keep)
    b = side(right.where(key_right.isNotNull()), key_right, "right", keep)
    return a.join(b, "bkey").drop("bkey")


@component("blocking", "cartesian")
def cartesian_pairs(ents: DataFrame, *, keep: Sequence[str] = ()) -> DataFrame:
    """Exhaustive comparison, the baseline. For large inputs split a constant key instead."""
    return side(ents, None, "left", keep).crossJoin(side(ents, None, "right", keep)).where("left_id < right_id")
