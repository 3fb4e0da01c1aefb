"""Sorted neighborhood: pairs at a rank distance below the window size, in the order of a sort key.

Ranks come without a single-partition window: rows are range-partitioned by (key, source, id) and written
once, so partition numbers are fixed; each partition ranks its own rows, and the partitions' counts, a number
for each, are added up in front. Ranks are then cut into buckets of at least window - 1 rows, usually 8 times as many: rows of
a bucket are all looked at in pairs, and one in eight is copied to the next bucket. With
replication the last window - 1 rows of a bucket are also sent to the next one, which is enough
because no bucket is shorter; a pair is made in the bucket of its later row.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from spark_er.plans.registry import component
from spark_er.sources.shared import staged


def global_rank(ents: DataFrame, key: Column, *, partitions: int | None = None, keep: Sequence[str] = ()) -> DataFrame:
    """``src, eid, rank`` (from 0) and kept attributes, in the order of key, src, eid."""
    rows = ents.select("src", "eid", key.alias("sort_key"), *keep)
    order = ["sort_key", "src", "eid"]
    placed = rows.repartitionByRange(partitions, *order) if partitions else rows.repartitionByRange(*order)
    placed = staged(placed.withColumn("range_no", F.spark_partition_id()), "ranges")
    before = Window.orderBy("range_no").rowsBetween(Window.unboundedPreceding, -1)  # over one count for each partition
    counts = placed.groupBy("range_no").agg(F.count("*").alias("n"))
    counts = counts.select("range_no", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("offset"))
    local = placed.withColumn("local", F.row_number().over(Window.partitionBy("range_no").orderBy(*order)))
    ranked = local.join(F.broadcast(counts), "range_no")
    return ranked.select("src", "eid", (F.col("offset") + F.col("local") - 1).alias("rank"), *keep)


def _bucket(rows: int | None, window: int) -> int:
    return max(8 * (window - 1), 64) if rows is None else max(rows, window - 1, 1)


def _slide(left: DataFrame, right: DataFrame, window: int, keep: Sequence[str]) -> DataFrame:
    # buckets are equal and comparing them is the work, so they go to all tasks however few bytes they have
    tasks = int(left.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    a = left.select("bucket", *(F.col(c).alias(f"a_{c}") for c in ("src", "eid", "rank", *keep))).repartition(tasks, "bucket")
    b = right.select("bucket", *(F.col(c).alias(f"b_{c}") for c in ("src", "eid", "rank", *keep))).repartition(tasks, "bucket")
    near = a.join(b, "bucket").where((F.col("b_rank") - F.col("a_rank")).between(1, window - 1))
    return near.drop("bucket")


def _pairs(near: DataFrame, keep: Sequence[str], linked: bool) -> DataFrame:
    """Order of ids: the lesser first inside one source, R first between two."""
    if linked:
        near = near.where("a_src <> b_src")
        first = F.col("a_src") < F.col("b_src")
    else:
        first = F.col("a_eid") < F.col("b_eid")
    cols = []
    for c, name in (("eid", "id"), *((k, k) for k in keep)):
        cols += [F.when(first, F.col(f"a_{c}")).otherwise(F.col(f"b_{c}")).alias(f"left_{name}"), F.when(first, F.col(f"b_{c}")).otherwise(F.col(f"a_{c}")).alias(f"right_{name}")]
    return near.select(*cols)


@component("blocking", "neighborhood")
def neighborhood_pairs(
    ents: DataFrame, key: Column, window: int, *, strategy: str = "replicate", bucket_rows: int | None = None, partitions: int | None = None, linked: bool = False, keep: Sequence[str] = ()
) -> DataFrame:
    """Pairs of the sliding window.

    ``strategy``: 'replicate' (boundary rows also go to the next bucket: exact), 'second_pass' (isolated buckets and
    an extra join of the rows at boundaries: exact), 'isolated' (buckets alone: pairs across boundaries are
    lost). ``linked`` keeps pairs of different sources only.
    """
    if window < 1:
        raise ValueError("window is less than 1")
    size = _bucket(bucket_rows, window)
    ranked = global_rank(ents, key, partitions=partitions, keep=keep)
    home = ranked.withColumn("bucket", F.floor(F.col("rank") / size))
    last = (F.col("rank") % size) >= size - (window - 1)
    if strategy == "replicate":
        copies = F.when(last, F.array("bucket", F.col("bucket") + 1)).otherwise(F.array("bucket"))
        near = _slide(home.withColumn("bucket", F.explode(copies)), home, window, keep)
    elif strategy == "isolated":
        near = _slide(home, home, window, keep)
    elif strategy == "second_pass":
        tail = home.where(last).withColumn("bucket", F.col("bucket") + 1)
        head = home.where((F.col("rank") % size) < window - 1)
        near = _slide(home, home, window, keep).unionByName(_slide(tail, head, window, keep))
    else:
        raise ValueError(f"strategy is {strategy!r}")
    return _pairs(near, keep, linked)


@component("blocking", "neighborhood_link")
def neighborhood_link(left: DataFrame, right: DataFrame, key: Column, window: int, **options) -> DataFrame:
    """Sorted neighborhood over both sources mixed; pairs of one source are left out."""
    return neighborhood_pairs(left.unionByName(right, allowMissingColumns=True), key, window, linked=True, **options)


@component("blocking", "multipass_neighborhood")
def multipass_neighborhood(ents: DataFrame, keys: Sequence[Column], window: int, *, bucket_rows: int | None = None) -> DataFrame:
    """Union of the windows of several sort keys, each pair once.

    Every row carries its rank in every order; a pair is kept in the first order in which it is near.
    """
    base = ents.select("src", "eid")
    for p, key in enumerate(keys):
        ranks = global_rank(ents, key).select("src", "eid", F.col("rank").alias(f"r{p}"))
        base = base.join(ranks, ["src", "eid"])
    base = staged(base, "orders")
    out = None
    size = _bucket(bucket_rows, window)
    names = [f"r{p}" for p in range(len(keys))]
    for p, r in enumerate(names):
        home = base.withColumn("bucket", F.floor(F.col(r) / size))
        copies = F.when((F.col(r) % size) >= size - (window - 1), F.array("bucket", F.col("bucket") + 1)).otherwise(F.array("bucket"))
        a = home.withColumn("bucket", F.explode(copies)).select("bucket", *(F.col(c).alias(f"a_{c}") for c in ("eid", *names)))
        b = home.select("bucket", *(F.col(c).alias(f"b_{c}") for c in ("eid", *names)))
        near = a.join(b, "bucket").where((F.col(f"b_{r}") - F.col(f"a_{r}")).between(1, window - 1))
        for q in names[:p]:
            near = near.where(F.abs(F.col(f"b_{q}") - F.col(f"a_{q}")) >= window)
        pairs = near.select(F.least("a_eid", "b_eid").alias("left_id"), F.greatest("a_eid", "b_eid").alias("right_id"))
        out = pairs if out is None else out.unionByName(pairs)
    return out


def neighborhood_load(ents: DataFrame, key: Column, window: int, *, bucket_rows: int | None = None, partitions: int | None = None) -> DataFrame:
    """``bucket, n, pairs``: entities and comparisons of each rank bucket, which is a reducer's work.

    A pair is made in the bucket of its later row, and the row of rank n has min(n, window - 1) before it: all buckets but
    the first and the last have equal loads, so no balancing strategy is needed.
    """
    size = _bucket(bucket_rows, window)
    ranked = global_rank(ents, key, partitions=partitions)
    return ranked.groupBy(F.floor(F.col("rank") / size).alias("bucket")).agg(F.count("*").alias("n"), F.sum(F.least("rank", F.lit(window - 1))).alias("pairs"))


def expected_pairs(n: int, window: int) -> int:
    """Number of pairs of the exact window over n rows."""
    w = min(window, n) if n else 0
    return n * (w - 1) - w * (w - 1) // 2 if w > 1 else 0
