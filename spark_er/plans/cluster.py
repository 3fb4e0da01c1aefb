"""Execution times of reduce tasks next to their work, from a running session or from Spark's event log."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spark_er.sources.shared import local_table

EVENTS = (
    "Event string, `Stage ID` int, `Task Info` struct<`Index`:int,`Launch Time`:bigint,`Finish Time`:bigint,`Failed`:boolean>, "
    "`Task Metrics` struct<`Executor Run Time`:bigint,`Executor CPU Time`:bigint,`Memory Bytes Spilled`:bigint,"
    "`Shuffle Read Metrics`:struct<`Total Records Read`:bigint>,`Shuffle Write Metrics`:struct<`Shuffle Records Written`:bigint>>, "
    "`Properties` map<string,string>"
)


def task_times(spark: SparkSession, event_log: str) -> DataFrame:
    """``stage, reducer, millis, cpu_millis, records, spilled`` of every finished task of an event log (file or folder)."""
    ends = spark.read.schema(EVENTS).json(event_log).where("Event = 'SparkListenerTaskEnd' and not `Task Info`.Failed")
    m = F.col("Task Metrics")
    return ends.select(
        F.col("Stage ID").alias("stage"), F.col("Task Info")["Index"].alias("reducer"), (F.col("Task Info")["Finish Time"] - F.col("Task Info")["Launch Time"]).alias("millis"),
        (m["Executor CPU Time"] / 1_000_000).cast("long").alias("cpu_millis"), m["Shuffle Read Metrics"]["Total Records Read"].alias("records"), m["Memory Bytes Spilled"].alias("spilled"),
    )


def stage_balance(times: DataFrame) -> DataFrame:
    """``stage, tasks, longest, mean, imbalance`` of task times."""
    out = times.groupBy("stage").agg(F.count("*").alias("tasks"), F.max("millis").alias("longest"), F.avg("millis").alias("mean"))
    return out.withColumn("imbalance", F.try_divide(F.col("longest"), F.col("mean")))


def live_task_times(spark: SparkSession, group: str) -> list[tuple[int, int, int]]:
    """(stage, task, milliseconds) of the finished tasks of a job group, from the session's own status store."""
    sc = spark.sparkContext
    store, tracker, out = sc._jsc.sc().statusStore(), sc.statusTracker(), []
    stages = {s for job in tracker.getJobIdsForGroup(group) for s in (tracker.getJobInfo(job).stageIds if tracker.getJobInfo(job) else ())}
    for stage in sorted(stages):
        info = tracker.getStageInfo(stage)
        if not info or not info.numCompletedTasks:
            continue
        tasks = store.taskList(stage, info.currentAttemptId, info.numTasks)
        for n in range(tasks.size()):
            t = tasks.apply(n)
            if t.status() == "SUCCESS" and t.duration().isDefined():
                out.append((stage, t.index(), int(t.duration().get())))
    return out


def measured_load(pairs: DataFrame, work, reducers: int) -> DataFrame:
    """``reducer, pairs_actual, millis`` of comparing ``pairs`` (with column reducer).

    ``work`` is what a comparison costs, a numeric column; its sum is aggregated in the task that makes the pairs. The times
    are those of the stage with the most task time; tasks are matched to reducers by number, as ``repartitionById`` puts
    reducer t in partition t.
    """
    spark = pairs.sparkSession
    group = f"load-{uuid.uuid4().hex[:8]}"
    before = spark.conf.get("spark.sql.adaptive.coalescePartitions.enabled")
    spark.sparkContext.setJobGroup(group, "measured load")
    try:
        spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")  # one task for each reducer
        counted = pairs.groupBy("reducer").agg(F.count("*").alias("pairs_actual"), F.sum(work).alias("__work")).collect()  # one row for each reducer
    finally:
        spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", before)
        spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    by_stage: dict[int, dict[int, int]] = {}
    for stage, task, millis in live_task_times(spark, group):
        by_stage.setdefault(stage, {})[task] = millis
    comparing = max((t for t in by_stage.values() if len(t) == reducers), key=lambda t: sum(t.values()), default={})
    made = {r["reducer"]: r["pairs_actual"] for r in counted}
    return local_table(spark, [(r, made.get(r, 0), comparing.get(r)) for r in range(reducers)], "reducer int, pairs_actual long, millis long")


def load_report(planned: DataFrame, actual: DataFrame, times: DataFrame | None = None) -> DataFrame:
    """``reducer, pairs_planned`` next to the columns of ``actual`` and, with the comparing stage's ``times``, ``millis``."""
    out = actual.join(planned.select("reducer", "pairs_planned"), "reducer", "left").fillna(0, ["pairs_planned"])
    return out if times is None else out.join(times.select("reducer", "millis"), "reducer", "left")
