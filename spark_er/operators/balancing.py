"""Even work for all reducers: match tasks from the block distribution, assigned largest first.

Plans. A block whose pairs stay below the limit (all pairs / reducers, unless given) is one task. A larger block is
cut into sub-blocks - by input partition, or into as many as its size asks for - each of which is a task of its
own, and every two of them are a task of cross pairs. A task knows its comparison count.

Assignment is greedy: the largest task goes to the least loaded reducer. Up to ``BLOCKS`` tasks are assigned one by one.
Beyond that only tasks of large blocks are, and fewer than r blocks can be large; small blocks go by a hash of their
key into 64 r virtual buckets whose summed loads join the list. Sub-blocks by input partition are m (m + 1) / 2 tasks for each
large block, so a plan of more than ``TASK_ROWS`` such tasks is refused: sub-blocks by size stay near 2 r.

Execution. The task table is broadcast behind a size check, each entity is copied to the tasks of its sub-block, and
``repartitionById`` puts reducer t's copies in partition t. The join on (reducer, task) keeps that
partitioning, so nothing else is shuffled.
"""

from __future__ import annotations

import heapq
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Row
from pyspark.sql import functions as F

from spark_er.operators.distribution import WIDE, block_distribution, block_stats, enumerate_entities, pair_no
from spark_er.plans.registry import component
from spark_er.sources.shared import local_table, small, staged

VIRTUAL = 64
BLOCKS = 20_000
TASK_ROWS = 2_000_000
WHOLE = -1  # sub-block numbers of an unsplit block


def total_pairs(bdm: DataFrame, linked: bool = False) -> int:
    from spark_er.operators.distribution import block_stats_linked

    return int((block_stats_linked(bdm) if linked else block_stats(bdm)).agg(F.sum("pairs")).first()[0] or 0)


def pair_limit(total: int, reducers: int, max_task_pairs: int | None) -> float:
    return max_task_pairs if max_task_pairs is not None else total / reducers


def plan_match_tasks(bdm: DataFrame, reducers: int, *, max_task_pairs: int | None = None, linked: bool = False) -> DataFrame:
    """``block_key, i, j, cmp``: i and j are null for an unsplit block; tasks without comparisons are left out.

    ``linked``: the distribution has n_left and n_right, and only products of a left and a right sub-block are made.
    """
    limit = pair_limit(total_pairs(bdm, linked), reducers, max_task_pairs)
    if linked:
        sums = bdm.groupBy("block_key").agg(F.sum("n_left").alias("nl"), F.sum("n_right").alias("nr")).withColumn("cmp", F.col("nl") * F.col("nr"))
        a = bdm.where("n_left > 0").select("block_key", F.col("part_no").alias("i"), "n_left")
        b = bdm.where("n_right > 0").select("block_key", F.col("part_no").alias("j"), "n_right")
        split = a.join(b, "block_key").withColumn("cmp", F.col("n_left") * F.col("n_right"))
    else:
        sums = bdm.groupBy("block_key").agg(F.sum("n").alias("n")).withColumn("cmp", F.expr("n * (n - 1) div 2"))
        a = bdm.select("block_key", F.col("part_no").alias("i"), F.col("n").alias("ni"))
        b = bdm.select("block_key", F.col("part_no").alias("j"), F.col("n").alias("nj"))
        split = a.join(b, "block_key").where("i <= j").withColumn("cmp", F.expr("case when i = j then ni * (ni - 1) div 2 else ni * nj end"))
    # with n < 2^31 a block's pairs fit 63 bits; totals over blocks are decimals
    whole = sums.where((F.col("cmp") <= limit) & (F.col("cmp") > 0)).select("block_key", F.lit(None).cast("int").alias("i"), F.lit(None).cast("int").alias("j"), "cmp")
    large = sums.where(F.col("cmp") > limit).select("block_key")
    few = F.broadcast(large) if max_task_pairs is None else small(large, TASK_ROWS)  # fewer than r blocks exceed 1 / r of all pairs
    parts = split.join(few, "block_key", "left_semi").where("cmp > 0").select("block_key", "i", "j", "cmp")
    return whole.unionByName(parts)


def greedy(sizes: Sequence[int], reducers: int) -> list[int]:
    """Reducer of each size; sizes are given largest first."""
    heap = [(0, r) for r in range(reducers)]
    out = []
    for s in sizes:
        load, r = heapq.heappop(heap)
        out.append(r)
        heapq.heappush(heap, (load + s, r))
    return out


def virtual_bucket(key: Column, reducers: int) -> Column:
    return F.pmod(F.xxhash64(key), F.lit(VIRTUAL * reducers)).cast("int")


def assign_greedy(tasks: DataFrame, reducers: int, *, blocks: int = BLOCKS) -> tuple[DataFrame, DataFrame]:
    """Two tables for the driver's plan: ``block_key, i, j, cmp, reducer`` of tasks, and ``bucket, cmp, reducer``.

    Up to ``blocks`` tasks all are in the first table, with i = j = -1 for unsplit blocks, and the second is empty.
    Reducers are numbered by falling load, so Spark, which starts partitions in order, starts the heaviest first.
    """
    spark = tasks.sparkSession
    tasks = staged(tasks, "tasks")
    counts = tasks.agg(F.count("*").alias("all"), F.count("i").alias("split")).first()
    if counts["split"] > TASK_ROWS:
        raise ValueError(f"{counts['split']} tasks of sub-blocks are too many to plan: use fewer input partitions, or sub-blocks by size (adaptive)")
    one_by_one = tasks if counts["all"] <= blocks else tasks.where(F.col("i").isNotNull())
    items = [(-r["cmp"], 0, r["block_key"], WHOLE if r["i"] is None else r["i"], WHOLE if r["j"] is None else r["j"]) for r in one_by_one.collect()]
    if counts["all"] > blocks:  # 64 r buckets at most
        rest = tasks.where(F.col("i").isNull()).groupBy(virtual_bucket(F.col("block_key"), reducers).alias("bucket")).agg(F.sum("cmp").alias("cmp"))
        items += [(-r["cmp"], 1, r["bucket"], 0, 0) for r in rest.collect()]
    items.sort(key=lambda t: (t[0], t[1], str(t[2]), t[3], t[4]))
    placed = greedy([-t[0] for t in items], reducers)
    load = [0] * reducers
    for t, r in zip(items, placed):
        load[r] -= t[0]
    order = {r: n for n, r in enumerate(sorted(range(reducers), key=lambda r: (-load[r], r)))}
    rows = [(t, order[r]) for t, r in zip(items, placed)]
    key_type = tasks.schema["block_key"].dataType.simpleString()
    keyed = lambda k: k.asDict() if isinstance(k, Row) else k
    by_task = local_table(spark, [(keyed(t[2]), t[3], t[4], -t[0], r) for t, r in rows if t[1] == 0], f"block_key {key_type}, i int, j int, cmp long, reducer int")
    by_bucket = local_table(spark, [(t[2], -t[0], r) for t, r in rows if t[1] == 1], "bucket int, cmp long, reducer int")
    return by_task, by_bucket


def planned_load(by_task: DataFrame, by_bucket: DataFrame) -> DataFrame:
    """``reducer, tasks, pairs_planned``."""
    both = by_task.select("reducer", "cmp").unionByName(by_bucket.select("reducer", "cmp"))
    return both.groupBy("reducer").agg(F.count("*").alias("tasks"), F.sum("cmp").alias("pairs_planned"))


def route(rows: DataFrame, by_task: DataFrame, by_bucket: DataFrame, reducers: int, role: str) -> DataFrame:
    """Copies of ``rows`` (block_key, part_no, ...) for one side of the comparison: + ``reducer, i, j``."""
    own = "i" if role == "left" else "j"
    tasks = by_task.drop("cmp")  # TASK_ROWS at most, as the plan has made sure
    t = F.broadcast(tasks.where(F.col("i") != WHOLE))
    split = rows.join(t, (rows["block_key"] == t["block_key"]) & (rows["part_no"] == t[own])).drop(t["block_key"])
    out = split.unionByName(rows.join(F.broadcast(tasks.where(F.col("i") == WHOLE)), "block_key").select(split.columns))
    if by_bucket.isEmpty():
        return out
    rest = rows.join(F.broadcast(tasks.select("block_key").distinct()), "block_key", "left_anti").withColumn("bucket", virtual_bucket(F.col("block_key"), reducers))
    rest = rest.join(F.broadcast(by_bucket.drop("cmp")), "bucket").drop("bucket").withColumn("i", F.lit(WHOLE)).withColumn("j", F.lit(WHOLE))
    return out.unionByName(rest.select(split.columns))


def route_once(rows: DataFrame, by_task: DataFrame, by_bucket: DataFrame, reducers: int) -> DataFrame:
    """``rows`` (block_key, part_no, ...) of one source once for each of their tasks: + ``reducer, i, j``, where the plan says, sorted by task."""
    copies = route(rows, by_task, by_bucket, reducers, "left").unionByName(route(rows, by_task, by_bucket, reducers, "right").where("i <> j"))
    return copies.repartitionById(reducers, "reducer").sortWithinPartitions("reducer", "block_key", "i", "j")


def execute_match_tasks(
    ents: DataFrame, key: Column, by_task: DataFrame, by_bucket: DataFrame, reducers: int, *, keep: Sequence[str] = (), right: DataFrame | None = None, right_key: Column | None = None,
    tasks: bool = False,
) -> DataFrame:
    """``reducer, left_id, right_id`` and kept attributes: every comparison of the plan, where the plan says.

    ``tasks`` adds the task: ``block_key, i, j``.
    """
    task = ["block_key", "i", "j"] if tasks else []
    rows = ents.where(key.isNotNull()).select(key.alias("block_key"), "part_no", "eid", *keep)
    others = rows if right is None else right.where(right_key.isNotNull()).select(right_key.alias("block_key"), "part_no", "eid", *keep)
    copies = []
    for side, frame in (("left", rows), ("right", others)):
        c = route(frame, by_task, by_bucket, reducers, side)
        c = c.select("reducer", "block_key", "i", "j", F.col("eid").alias(f"{side}_id"), *(F.col(k).alias(f"{side}_{k}") for k in keep))
        copies.append(c.repartitionById(reducers, "reducer"))
    pairs = copies[0].join(copies[1], ["reducer", "block_key", "i", "j"])
    if right is not None:
        return pairs.select("reducer", *task, "left_id", "right_id", *(f"{s}_{k}" for k in keep for s in ("left", "right")))
    pairs = pairs.where("i <> j or left_id < right_id")
    swap = F.col("left_id") > F.col("right_id")
    cols = []
    for k in ("id", *keep):
        cols += [F.when(swap, F.col(f"right_{k}")).otherwise(F.col(f"left_{k}")).alias(f"left_{k}"), F.when(swap, F.col(f"left_{k}")).otherwise(F.col(f"right_{k}")).alias(f"right_{k}")]
    return pairs.select("reducer", *task, *cols)


@component("balance", "split")
def split_pairs(ents: DataFrame, key: Column, reducers: int, *, max_task_pairs: int | None = None, keep: Sequence[str] = ()) -> DataFrame:
    """Standard blocking with sub-blocks by input partition and greedy assignment."""
    bdm = staged(block_distribution(ents, key), "bdm")
    plan = assign_greedy(plan_match_tasks(bdm, reducers, max_task_pairs=max_task_pairs), reducers)
    return execute_match_tasks(ents, key, *plan, reducers, keep=keep)


@component("balance", "split_link")
def split_link(left: DataFrame, right: DataFrame, key_left: Column, key_right: Column, reducers: int, *, max_task_pairs: int | None = None, keep: Sequence[str] = ()) -> DataFrame:
    """Two sources, with products of R and S sub-blocks."""
    from spark_er.operators.distribution import block_distribution_linked

    bdm = staged(block_distribution_linked(left, right, key_left, key_right), "bdm")
    plan = assign_greedy(plan_match_tasks(bdm, reducers, max_task_pairs=max_task_pairs, linked=True), reducers)
    return execute_match_tasks(left, key_left, *plan, reducers, keep=keep, right=right, right_key=key_right)


def _sized_parts(ents: DataFrame, key: Column, large: DataFrame) -> DataFrame:
    """``ents`` with part_no from a hash of the id, over the number of sub-blocks that ``large`` (fewer than r blocks) has."""
    joined = ents.join(F.broadcast(large), key == F.col("__block"), "left")
    return joined.withColumn("part_no", F.pmod(F.xxhash64("eid"), F.coalesce("__parts", F.lit(1))).cast("int")).drop("__block", "__parts")


def adaptive_parts(ents: DataFrame, key: Column, reducers: int, *, fine: int = 2, bdm: DataFrame | None = None) -> DataFrame:
    """``ents`` with part_no set so that a block of n entities has about n * sqrt(fine * r / P) sub-blocks.

    A product of two sub-blocks then stays near P / (fine * r) pairs, however large the block. ``bdm`` is
    the block distribution, if it is at hand.
    """
    stats = block_stats(block_distribution(ents, key) if bdm is None else bdm)
    total = int(stats.agg(F.sum("pairs")).first()[0] or 0)
    if not total:
        return ents
    parts = F.greatest(F.ceil(F.col("n") * (fine * reducers / total) ** 0.5), F.lit(1)).cast("int")
    large = stats.where(F.col("pairs") > total / reducers).select(F.col("block_key").alias("__block"), parts.alias("__parts"))
    return _sized_parts(ents, key, staged(large, "large"))


def adaptive_parts_linked(
    left: DataFrame, right: DataFrame, key_left: Column, key_right: Column, reducers: int, *, fine: int = 2, bdm: DataFrame | None = None
) -> tuple[DataFrame, DataFrame]:
    """The same for two sources: each side's sub-blocks by its own size in the block."""
    from spark_er.operators.distribution import block_distribution_linked, block_stats_linked

    stats = block_stats_linked(block_distribution_linked(left, right, key_left, key_right) if bdm is None else bdm)
    total = int(stats.agg(F.sum("pairs")).first()[0] or 0)
    if not total:
        return left, right
    parts = lambda n: F.greatest(F.ceil(F.col(n) * (fine * reducers / total) ** 0.5), F.lit(1)).cast("int").alias("__parts")
    large = staged(stats.where(F.col("pairs") > total / reducers), "large")
    own = lambda n: large.select(F.col("block_key").alias("__block"), parts(n))
    return _sized_parts(left, key_left, own("n_left")), _sized_parts(right, key_right, own("n_right"))


@component("balance", "adaptive")
def adaptive_pairs(ents: DataFrame, key: Column, reducers: int, *, keep: Sequence[str] = ()) -> DataFrame:
    """Sub-blocks by block size instead of by input partition."""
    return split_pairs(staged(adaptive_parts(ents, key, reducers), "parts"), key, reducers, keep=keep)


@component("balance", "adaptive_link")
def adaptive_link(left: DataFrame, right: DataFrame, key_left: Column, key_right: Column, reducers: int, *, keep: Sequence[str] = ()) -> DataFrame:
    """Two sources, sub-blocks by size."""
    sides = adaptive_parts_linked(left, right, key_left, key_right, reducers)
    return split_link(*(staged(x, "parts") for x in sides), key_left, key_right, reducers, keep=keep)


@component("balance", "none")
def unbalanced_pairs(
    ents: DataFrame, key: Column, reducers: int, *, keep: Sequence[str] = (), right: DataFrame | None = None, right_key: Column | None = None
) -> DataFrame:
    """The baseline: blocks go to reducers by a hash of the key."""
    from spark_er.operators.blocking import side

    at = lambda e, k, s: side(e.where(k.isNotNull()), k, s, keep).withColumn("reducer", F.pmod(F.hash("bkey"), F.lit(reducers))).repartitionById(reducers, "reducer")
    if right is not None:
        return at(ents, key, "left").join(at(right, right_key, "right"), ["reducer", "bkey"]).drop("bkey")
    return at(ents, key, "left").join(at(ents, key, "right"), ["reducer", "bkey"]).where("left_id < right_id").drop("bkey")


@component("balance", "aqe")
def aqe_pairs(ents: DataFrame, key: Column, reducers: int = 0, *, keep: Sequence[str] = ()) -> DataFrame:
    """The baseline of Spark itself: a plain join; adaptive execution splits by bytes, not by pairs.

    ``reducer`` is the partition in which Spark made the pair.
    """
    from spark_er.operators.blocking import standard_pairs

    return standard_pairs(ents, key, keep=keep).withColumn("reducer", F.spark_partition_id())


def _range_of(offset: Column, number: Column, reducers: int, total: int) -> Column:
    # div, as a decimal quotient is rounded to six digits and so lifts the last pairs of a range into the next one
    return F.call_function("div", (offset + number).cast(WIDE) * reducers, F.lit(total).cast(WIDE)).cast("int")


@component("balance", "pair_range")
def pair_range_pairs(ents: DataFrame, key: Column, reducers: int) -> DataFrame:
    """Equal ranges of enumerated pairs: reducer = pair number * r / P. Loads differ by one pair at most.

    Pairs are numbered row by row, so the ranges of an entity's row, and of its column, lie between those of their
    first and last pairs; the entity is copied to these.
    """
    from spark_er.operators.distribution import enumerate_blocks

    bdm = staged(block_distribution(ents, key, min_block=2), "bdm")
    total = total_pairs(bdm)
    if not total:
        return local_table(ents.sparkSession, [], "reducer int, left_id long, right_id long")
    blocks = staged(enumerate_blocks(block_stats(bdm)), "blocks")
    rows = enumerate_entities(ents, key, bdm).join(blocks.select("block_key", "n", "pair_offset"), "block_key")
    rows = staged(rows.select("block_key", "eid", "pos", "n", "pair_offset"), "positions")
    at = lambda i, j: _range_of(F.col("pair_offset"), pair_no(i, j, F.col("n")), reducers, total)
    pos, n = F.col("pos"), F.col("n")
    none = F.array().cast("array<int>")
    row = F.when(pos < n - 1, F.sequence(at(pos, pos + 1), at(pos, n - 1))).otherwise(none)
    column = F.when(pos > 0, F.sequence(at(F.lit(0), pos), at(pos - 1, pos))).otherwise(none)
    left = rows.select("block_key", "n", "pair_offset", F.col("eid").alias("a"), F.col("pos").alias("i"), F.explode(row).alias("reducer"))
    right = rows.select("block_key", F.col("eid").alias("b"), F.col("pos").alias("j"), F.explode(column).alias("reducer"))
    a, b = left.repartitionById(reducers, "reducer"), right.repartitionById(reducers, "reducer")
    pairs = a.join(b, ["reducer", "block_key"]).where("i < j")
    pairs = pairs.where(F.col("reducer") == at(F.col("i"), F.col("j")))
    return pairs.select("reducer", F.least("a", "b").alias("left_id"), F.greatest("a", "b").alias("right_id"))


@component("balance", "pair_range_link")
def pair_range_link(left: DataFrame, right: DataFrame, key_left: Column, key_right: Column, reducers: int) -> DataFrame:
    """Two sources: pair (i, j) of a block has number i * n_right + j."""
    from spark_er.operators.distribution import block_distribution_linked, block_stats_linked, enumerate_blocks

    bdm = staged(block_distribution_linked(left, right, key_left, key_right), "bdm")
    total = total_pairs(bdm, linked=True)
    if not total:
        return local_table(left.sparkSession, [], "reducer int, left_id long, right_id long")
    stats = block_stats_linked(bdm).where("pairs > 0")
    numbered = enumerate_blocks(stats.select("block_key", F.col("n_left").alias("n"), "pairs")).select("block_key", "pair_offset")
    blocks = staged(numbered.join(stats, "block_key"), "blocks")
    place = lambda e, k, n: enumerate_entities(e, k, bdm.select("block_key", "part_no", F.col(n).alias("n"))).join(blocks, "block_key")
    at = lambda i, j: _range_of(F.col("pair_offset"), i.cast(WIDE) * F.col("n_right") + j, reducers, total)
    a, b = place(left, key_left, "n_left"), place(right, key_right, "n_right")
    pos = F.col("pos")
    row, column = F.sequence(at(pos, F.lit(0)), at(pos, F.col("n_right") - 1)), F.sequence(at(F.lit(0), pos), at(F.col("n_left") - 1, pos))
    a = a.select("block_key", "pair_offset", "n_right", F.col("eid").alias("left_id"), pos.alias("i"), F.explode(row).alias("reducer"))
    b = b.select("block_key", F.col("eid").alias("right_id"), pos.alias("j"), F.explode(column).alias("reducer"))
    pairs = a.repartitionById(reducers, "reducer").join(b.repartitionById(reducers, "reducer"), ["reducer", "block_key"])
    return pairs.where(F.col("reducer") == at(F.col("i"), F.col("j"))).select("reducer", "left_id", "right_id")


def pair_range_load(total: int, reducers: int) -> list[int]:
    """Pairs of each range, in closed form."""
    cuts = [-(-total * r // reducers) for r in range(reducers + 1)]
    return [b - a for a, b in zip(cuts, cuts[1:])]


def multipass_copies(ents: DataFrame, keys: Column, keep: Sequence[str] = ()) -> DataFrame:
    """A copy of each entity under each key: ``bkey, eid, part_no, smaller`` and kept attributes."""
    from spark_er.operators.multipass import emit

    return emit(ents, keys, ["part_no", *keep]).select("bkey", "eid", "part_no", "smaller", *keep)


@component("balance", "multipass")
def balanced_multipass(
    ents: DataFrame, keys: Column, reducers: int, *, balance: str = "adaptive", keep: Sequence[str] = (), right: DataFrame | None = None, right_keys: Column | None = None,
    tasks: bool = False,
) -> DataFrame:
    """Blocks of several keys on balanced match tasks, each pair compared once.

    The blocks of all keys are planned together. Copies carry their smaller keys into the tasks, and a pair whose
    smaller keys overlap falls out of the task's join: planned comparisons count it, actual ones do not. ``balance`` is 'split'
    or 'adaptive'. With ``tasks`` pairs come with the task that made them.
    """
    from spark_er.operators.distribution import block_distribution_linked

    if balance not in ("split", "adaptive"):
        raise ValueError(f"balance is {balance!r}")
    key = F.col("bkey")
    a = staged(multipass_copies(ents, keys, keep), "copies")
    b = None if right is None else staged(multipass_copies(right, keys if right_keys is None else right_keys, keep), "copies")
    if balance == "adaptive":
        if b is None:
            a = staged(adaptive_parts(a, key, reducers), "parts")
        else:
            a, b = (staged(x, "parts") for x in adaptive_parts_linked(a, b, key, key, reducers))
    bdm = staged(block_distribution(a, key) if b is None else block_distribution_linked(a, b, key, key), "bdm")
    plan = assign_greedy(plan_match_tasks(bdm, reducers, linked=b is not None), reducers)
    pairs = execute_match_tasks(a, key, *plan, reducers, keep=[*keep, "smaller"], right=b, right_key=None if b is None else key, tasks=tasks)
    return pairs.where(~F.arrays_overlap("left_smaller", "right_smaller")).drop("left_smaller", "right_smaller")


def multipass_task_load(ents: DataFrame, keys: Column, reducers: int) -> DataFrame:
    """``pass, key, i, j, pairs_planned, pairs_actual`` of each match task of several keys split by input partition.

    The difference is what the smaller-key test saves. i = j = -1 is an unsplit block.
    """
    copies = staged(multipass_copies(ents, keys), "copies")
    tasks = plan_match_tasks(staged(block_distribution(copies, F.col("bkey")), "bdm"), reducers)
    planned = tasks.select("block_key", F.coalesce("i", F.lit(WHOLE)).alias("i"), F.coalesce("j", F.lit(WHOLE)).alias("j"), F.col("cmp").alias("pairs_planned"))
    made = balanced_multipass(ents, keys, reducers, balance="split", tasks=True).groupBy("block_key", "i", "j").agg(F.count("*").alias("pairs_actual"))
    both = planned.join(made, ["block_key", "i", "j"], "left").fillna(0, ["pairs_actual"])
    return both.select("block_key.pass", "block_key.key", "i", "j", "pairs_planned", "pairs_actual")


def actual_load(pairs: DataFrame) -> DataFrame:
    """``reducer, pairs_actual`` of executed pairs."""
    return pairs.groupBy("reducer").agg(F.count("*").alias("pairs_actual"))


def load_summary(load: DataFrame, column: str, reducers: int) -> DataFrame:
    """One row: busy reducers, largest and mean load, and their ratio (1 is perfect)."""
    c = F.col(column).cast("double")
    return load.agg(F.count(F.when(c > 0, 1)).alias("busy"), F.max(c).alias("largest"), (F.sum(c) / reducers).alias("mean"), F.try_divide(F.max(c), F.sum(c) / reducers).alias("imbalance"))


def replication(bdm: DataFrame, reducers: int) -> DataFrame:
    """``entities, records, replication``: records that the plan's match tasks read, for each entity that has a comparison."""
    tasks = staged(plan_match_tasks(bdm, reducers), "tasks")
    sizes = bdm.groupBy("block_key").agg(F.sum("n").alias("size"))
    compared = tasks.select("block_key").distinct().join(sizes, "block_key").agg(F.sum("size").alias("entities"))
    whole = tasks.where("i is null").join(sizes, "block_key").select(F.col("size").alias("read"))
    part = lambda side, on: tasks.where(on).join(bdm.withColumnRenamed("part_no", side), ["block_key", side]).select(F.col("n").alias("read"))
    read = whole.unionByName(part("i", "i is not null")).unionByName(part("j", "i < j")).agg(F.sum("read").alias("records"))
    return compared.crossJoin(read).withColumn("replication", F.try_divide(F.col("records").cast("double"), F.col("entities")))  # one row each


def plan_study(bdm: DataFrame, *, split: bool = True, blocks: int = BLOCKS) -> DataFrame:
    """``case, balance, reducers, busy, imbalance`` of several cases in one pass, without comparing anything.

    ``bdm`` is a block distribution with the columns case and reducers. 'none' deals blocks out by a hash of their key;
    'split' is the greedy plan of its match tasks. Imbalance is the largest over the mean load.
    """
    sums = staged(bdm.groupBy("case", "reducers", "block_key").agg(F.sum("n").alias("n")).withColumn("pairs", F.expr("n * (n - 1) div 2")).where("pairs > 0"), "sums")
    totals = F.broadcast(staged(sums.groupBy("case").agg(F.sum(F.col("pairs").cast("decimal(38,0)")).cast("double").alias("total"), F.count("*").alias("blocks")), "totals"))
    dealt = F.pmod(F.conv(F.substring(F.md5("block_key"), 1, 8), 16, 10).cast("long"), F.col("reducers"))
    plain = sums.groupBy("case", "reducers", dealt.alias("reducer")).agg(F.sum("pairs").alias("load")).groupBy("case", "reducers")
    none = plain.agg(F.count("*").alias("busy"), F.max("load").alias("largest"), F.sum("load").alias("all"))
    none = none.select("case", F.lit("none").alias("balance"), "reducers", "busy", (F.col("largest") * F.col("reducers") / F.col("all")).alias("imbalance"))
    if not split:
        return none
    large = F.col("pairs") * F.col("reducers") > F.col("total")
    known = sums.join(totals, "case")
    # more blocks than are assigned one by one go in virtual buckets
    bucket = F.when(F.col("blocks") > blocks, F.concat(F.lit("#"), F.pmod(F.xxhash64("block_key"), VIRTUAL * F.col("reducers")))).otherwise(F.col("block_key"))
    small_ones = known.where(~large).groupBy("case", "reducers", bucket.alias("item")).agg(F.sum("pairs").alias("cmp")).drop("item")
    parts = bdm.join(known.where(large).select("case", "block_key"), ["case", "block_key"])
    a = parts.select("case", "reducers", "block_key", F.col("part_no").alias("i"), F.col("n").alias("ni"))
    b = parts.select("case", "block_key", F.col("part_no").alias("j"), F.col("n").alias("nj"))
    tasks = a.join(b, ["case", "block_key"]).where("i <= j").select("case", "reducers", F.expr("case when i = j then ni * (ni - 1) div 2 else ni * nj end").alias("cmp")).where("cmp > 0")
    listed: dict[tuple, list[int]] = {}
    for r in small_ones.unionByName(tasks).groupBy("case", "reducers", "cmp").agg(F.count("*").alias("times")).collect():
        listed.setdefault((r["case"], r["reducers"]), []).extend([r["cmp"]] * r["times"])
    rows = []
    for (case, reducers), sizes in listed.items():
        sizes.sort(reverse=True)
        load = [0] * reducers
        for s, r in zip(sizes, greedy(sizes, reducers)):
            load[r] += s
        rows.append((case, "split", reducers, sum(x > 0 for x in load), max(load) * reducers / sum(load)))
    case_type = bdm.schema["case"].dataType.simpleString()
    return none.unionByName(local_table(bdm.sparkSession, rows, f"case {case_type}, balance string, reducers int, busy long, imbalance double"))
