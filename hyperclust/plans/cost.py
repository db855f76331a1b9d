"""What a method costs the engine: jobs, stages, tasks and bytes."""

from __future__ import annotations

import time
import uuid
from collections.abc import Callable
from typing import TypeVar

from pyspark.sql import SparkSession

T = TypeVar("T")


def cost_probe(spark: SparkSession, run: Callable[[], T]) -> tuple[T, dict[str, float]]:
    """What ``run()`` gives, and the cost of the jobs it started in this thread.

    ``seconds, jobs, stages, tasks, read_bytes, shuffle_bytes, spilled_bytes``;
    a stage that Spark skipped, as its output was there, counts for nothing.
    A lazy result costs only what ``run`` itself makes Spark do.
    """
    sc, group = spark.sparkContext, f"cost-{uuid.uuid4().hex}"
    before = sc.getLocalProperty("spark.jobGroup.id")
    began = time.perf_counter()
    sc.setJobGroup(group, "cost probe")
    try:
        out = run()
    finally:
        sc.setLocalProperty("spark.jobGroup.id", before)
    cost = {"seconds": time.perf_counter() - began}
    sc._jsc.sc().listenerBus().waitUntilEmpty()
    tracker, store = sc.statusTracker(), sc._jsc.sc().statusStore()
    jobs = tracker.getJobIdsForGroup(group)
    infos = [info for job in jobs if (info := tracker.getJobInfo(job)) is not None]
    stages = {stage for info in infos for stage in info.stageIds if tracker.getStageInfo(stage) is not None}
    ran = [data for data in (store.lastStageAttempt(stage) for stage in sorted(stages)) if data.numCompleteTasks() > 0]
    return out, cost | {
        "jobs": len(jobs), "stages": len(ran), "tasks": sum(d.numCompleteTasks() for d in ran), "read_bytes": sum(d.inputBytes() for d in ran),
        "shuffle_bytes": sum(d.shuffleWriteBytes() for d in ran), "spilled_bytes": sum(d.diskBytesSpilled() for d in ran),
    }
