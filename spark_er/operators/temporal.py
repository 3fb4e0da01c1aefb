"""Joins on ranges and time: range, interval and as-of."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def range_join(left: DataFrame, right: DataFrame, value: str, width: float, *, left_id: str = "eid", right_id: str = "eid") -> DataFrame:
    """``left_id, right_id`` of rows whose values differ by at most ``width``: an equi-join on buckets of that width.

    A left row goes to its own bucket and both neighbours, so no pair is missed and the join has a key.
    """
    bucket = F.floor(F.col(value) / width)
    a = left.select(F.col(left_id).alias("left_id"), F.col(value).alias("va"), F.explode(F.array(bucket - 1, bucket, bucket + 1)).alias("bucket"))
    b = right.select(F.col(right_id).alias("right_id"), F.col(value).alias("vb"), bucket.alias("bucket"))
    return a.join(b, "bucket").where(F.abs(F.col("va") - F.col("vb")) <= width).select("left_id", "right_id")


def interval_join(first: DataFrame, then: DataFrame, key: str, time: str, seconds: int, ident: str) -> DataFrame:
    """``first_id, then_id``: rows of one key with the second up to ``seconds`` after the first.

    The time is cut into slots of that length and is part of the equi-key, so a key with many rows is spread over its slots.
    """
    at = lambda c: F.unix_micros(F.col(c).cast("timestamp"))
    micros = seconds * 1_000_000
    slot = F.floor(F.col("t") / micros)
    a = first.select(F.col(ident).alias("first_id"), F.col(key), at(time).alias("t")).select("first_id", key, F.col("t").alias("ta"), F.explode(F.array(slot, slot + 1)).alias("slot"))
    b = then.select(F.col(ident).alias("then_id"), F.col(key), at(time).alias("t")).select("then_id", key, F.col("t").alias("tb"), slot.alias("slot"))
    return a.join(b, [key, "slot"]).where((F.col("tb") >= F.col("ta")) & (F.col("tb") - F.col("ta") <= micros)).select("first_id", "then_id")


def as_of_join(left: DataFrame, right: DataFrame, keys: Sequence[str], time: str, value: str) -> DataFrame:
    """``left`` with ``asof_<value>`` of the latest row of ``right`` at or before its time, of equal keys.

    One union and one window: a side is sorted once, and no pair of rows is made.
    """
    rows = left.withColumn("__side", F.lit(1)).unionByName(right.select(*keys, time, F.col(value).alias("__value"), F.lit(0).alias("__side")), allowMissingColumns=True)
    order = Window.partitionBy(*keys).orderBy(time, "__side").rowsBetween(Window.unboundedPreceding, 0)
    out = rows.withColumn(f"asof_{value}", F.last("__value", ignorenulls=True).over(order)).where("__side = 1")
    return out.drop("__side", "__value")
