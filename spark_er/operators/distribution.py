"""The analysis job: how many entities each block has in each input partition, and what follows from it.

The block distribution is kept in long form (block_key, part_no, n), so its size follows the data and not
blocks times partitions. Pair totals are decimals: 10^12 entities have more pairs than 64 bits hold.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import DecimalType

WIDE = DecimalType(38, 0)


def block_distribution(ents: DataFrame, key: Column, *, min_block: int = 1) -> DataFrame:
    """``block_key, part_no, n`` over the logical partitions of ``ents``.

    ``min_block=2`` leaves single-entity blocks out: they make no pair, and with nearly unique keys they are
    most of the matrix.
    """
    counted = ents.where(key.isNotNull()).groupBy(key.alias("block_key"), "part_no").agg(F.count("*").alias("n"))
    if min_block < 2:
        return counted
    total = F.sum("n").over(Window.partitionBy("block_key"))
    return counted.withColumn("total", total).where(F.col("total") >= min_block).drop("total")


def block_distribution_linked(left: DataFrame, right: DataFrame, key_left: Column, key_right: Column) -> DataFrame:
    """``block_key, part_no, n_left, n_right`` of two sources."""
    both = left.where(key_left.isNotNull()).select(key_left.alias("block_key"), "part_no", F.lit(1).alias("l"), F.lit(0).alias("r")).unionByName(
        right.where(key_right.isNotNull()).select(key_right.alias("block_key"), "part_no", F.lit(0).alias("l"), F.lit(1).alias("r"))
    )
    return both.groupBy("block_key", "part_no").agg(F.sum("l").alias("n_left"), F.sum("r").alias("n_right"))


def distribution_matrix(bdm: DataFrame, partitions: int) -> DataFrame:
    """The wide form, for display: a column p0, p1, ... for each partition."""
    cols = [F.sum(F.when(F.col("part_no") == p, F.col("n")).otherwise(0)).alias(f"p{p}") for p in range(partitions)]
    return bdm.groupBy("block_key").agg(*cols)


def block_stats(bdm: DataFrame) -> DataFrame:
    """``block_key, n, pairs`` of each block."""
    n = F.col("n").cast(WIDE)
    return bdm.groupBy("block_key").agg(F.sum("n").alias("n")).withColumn("pairs", (n * (n - 1) / 2).cast(WIDE))


def block_stats_linked(bdm: DataFrame) -> DataFrame:
    """``block_key, n_left, n_right, pairs``."""
    summed = bdm.groupBy("block_key").agg(F.sum("n_left").alias("n_left"), F.sum("n_right").alias("n_right"))
    return summed.withColumn("pairs", (F.col("n_left").cast(WIDE) * F.col("n_right").cast(WIDE)).cast(WIDE))


def enumerate_blocks(stats: DataFrame) -> DataFrame:
    """``block_no`` from 0, dense, in key order, and ``pair_offset``: pairs in the blocks before."""
    from spark_er.sources.shared import staged

    placed = staged(stats.repartitionByRange("block_key").withColumn("range_no", F.spark_partition_id()), "blocks")
    before = Window.orderBy("range_no").rowsBetween(Window.unboundedPreceding, -1)  # one row for each partition
    sums = placed.groupBy("range_no").agg(F.count("*").alias("k"), F.sum("pairs").alias("p")).select(
        "range_no", F.coalesce(F.sum("k").over(before), F.lit(0)).alias("k0"), F.coalesce(F.sum("p").over(before), F.lit(0)).alias("p0")
    )
    inside = Window.partitionBy("range_no").orderBy("block_key")
    earlier = inside.rowsBetween(Window.unboundedPreceding, -1)
    local = placed.withColumn("k1", F.row_number().over(inside) - 1).withColumn("p1", F.coalesce(F.sum("pairs").over(earlier), F.lit(0)))
    out = local.join(F.broadcast(sums), "range_no")
    return out.select("block_key", "n", "pairs", (F.col("k0") + F.col("k1")).alias("block_no"), (F.col("p0") + F.col("p1")).cast(WIDE).alias("pair_offset"))


def enumerate_entities(ents: DataFrame, key: Column, bdm: DataFrame, keep: tuple[str, ...] = ()) -> DataFrame:
    """``block_key, part_no, eid, pos``: position of each entity in its block, from 0.

    Partitions before it in the block come from the distribution, the place inside a partition from a row number.
    """
    earlier = Window.partitionBy("block_key").orderBy("part_no").rowsBetween(Window.unboundedPreceding, -1)
    offsets = bdm.select("block_key", "part_no", F.coalesce(F.sum("n").over(earlier), F.lit(0)).alias("offset"))
    rows = ents.where(key.isNotNull()).select(key.alias("block_key"), "part_no", "eid", *keep)
    local = rows.withColumn("local", F.row_number().over(Window.partitionBy("block_key", "part_no").orderBy("eid")))
    return local.join(offsets, ["block_key", "part_no"]).select("block_key", "part_no", "eid", (F.col("offset") + F.col("local") - 1).alias("pos"), *keep)


def pair_no(i: Column, j: Column, n: Column) -> Column:
    """Number of the pair of positions i < j in a block of n, from 0, row by row."""
    i, j, n = (c.cast(WIDE) for c in (i, j, n))
    return (i * n - i * (i + 1) / 2 + (j - i - 1)).cast(WIDE)


def skew_report(stats: DataFrame) -> DataFrame:
    """One row: blocks, entities, pairs, largest block, its share of all pairs, variation and Gini index of block sizes.

    The Gini index is taken from counts of equal block sizes, so no total order of the blocks is needed.
    """
    base = stats.agg(
        F.count("*").alias("blocks"), F.sum("n").alias("entities"), F.sum("pairs").alias("pairs"), F.max("n").alias("largest"),
        F.try_divide(F.max("pairs").cast("double"), F.sum("pairs").cast("double")).alias("largest_share"), F.try_divide(F.stddev_pop("n"), F.avg("n")).alias("variation"),
    )
    sizes = stats.groupBy("n").agg(F.count("*").alias("c"))  # distinct sizes: few
    before = Window.orderBy("n").rowsBetween(Window.unboundedPreceding, -1)
    ranked = sizes.withColumn("before", F.coalesce(F.sum("c").over(before), F.lit(0)))
    weighted = ranked.agg(F.sum(F.col("n") * F.col("c") * (2 * F.col("before") + F.col("c"))).alias("w"), F.sum("c").alias("k"), F.sum(F.col("n") * F.col("c")).alias("s"))
    gini = weighted.select((F.try_divide(F.col("w").cast("double"), (F.col("k") * F.col("s")).cast("double")) - 1).alias("gini"))
    return base.crossJoin(gini)
