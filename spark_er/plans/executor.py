"""A queue of workflows for one session (one cluster), run side by side, with progress to poll."""

from __future__ import annotations

import threading
import uuid
from concurrent.futures import Future, ThreadPoolExecutor
from dataclasses import dataclass, field

from pyspark.sql import SparkSession

from spark_er.plans.planner import WorkflowResult, execute, plan
from spark_er.plans.workflow import Workflow


@dataclass
class Handle:
    """A submitted workflow."""

    spark: SparkSession
    group: str
    steps: list[str]
    future: Future | None = None
    step: str = "queued"
    lock: threading.Lock = field(default_factory=threading.Lock)

    def status(self) -> str:
        if self.future is None or not (self.future.running() or self.future.done()):
            return "queued"
        if self.future.running():
            return "running"
        return "failed" if self.future.exception() else "done"

    def progress(self) -> dict[str, object]:
        """Status, the step under way, and finished and all tasks of the workflow's jobs."""
        tracker = self.spark.sparkContext.statusTracker()
        done = total = 0
        for job in tracker.getJobIdsForGroup(self.group):
            info = tracker.getJobInfo(job)
            for stage in info.stageIds if info else ():
                s = tracker.getStageInfo(stage)
                if s:
                    done, total = done + s.numCompletedTasks, total + s.numTasks
        return {"status": self.status(), "step": self.step, "steps": self.steps, "tasks_done": done, "tasks": total}

    def result(self, timeout: float | None = None) -> WorkflowResult:
        return self.future.result(timeout)


class WorkflowExecutor:
    """``submit`` returns at once; up to ``parallel`` workflows share the session's executors."""

    def __init__(self, spark: SparkSession, parallel: int = 2) -> None:
        self.spark = spark
        self.pool = ThreadPoolExecutor(parallel)

    def submit(self, w: Workflow, ctx: dict | None = None) -> Handle:
        handle = Handle(self.spark, f"{w.name}-{uuid.uuid4().hex[:8]}", plan(w).names())

        def run() -> WorkflowResult:
            self.spark.sparkContext.setJobGroup(handle.group, w.name)

            def on_step(name: str) -> None:
                with handle.lock:
                    handle.step = name

            out = execute(self.spark, w, ctx, on_step)
            on_step("finished")
            return out

        handle.future = self.pool.submit(run)
        return handle

    def close(self) -> None:
        self.pool.shutdown(wait=True)
