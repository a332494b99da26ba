"""What a query costs the cluster: jobs, tasks, executor time, bytes read and shuffled, as the session's own status store counts them."""

from __future__ import annotations

import time
import uuid
from collections.abc import Callable
from dataclasses import dataclass
from typing import Any

from pyspark.sql import SparkSession

TOTALS = {"task_ms": "totalDuration", "gc_ms": "totalGCTime", "bytes_read": "totalInputBytes", "shuffle_read": "totalShuffleRead", "shuffle_written": "totalShuffleWrite"}


@dataclass
class SparkCost:
    jobs: int
    tasks: int
    seconds: float
    task_ms: int
    gc_ms: int
    bytes_read: int
    shuffle_read: int
    shuffle_written: int


def _totals(spark: SparkSession) -> dict[str, int]:
    context = spark.sparkContext._jsc.sc()
    context.listenerBus().waitUntilEmpty()
    own = context.statusStore().executorList(False)
    return {name: sum(int(getattr(own.apply(i), field)()) for i in range(own.size())) for name, field in TOTALS.items()}


def measure(spark: SparkSession, run: Callable[[], Any]) -> tuple[Any, SparkCost]:
    """The result of run() and what it cost; nothing else may run in the session meanwhile."""
    context, group = spark.sparkContext, uuid.uuid4().hex
    before, began = _totals(spark), time.perf_counter()
    context.setJobGroup(group, "measured")
    try:
        result = run()
    finally:
        context.setLocalProperty("spark.jobGroup.id", None)
    seconds = time.perf_counter() - began
    after, tracker = _totals(spark), context.statusTracker()
    jobs = tracker.getJobIdsForGroup(group)
    stages = {s for j in jobs if (info := tracker.getJobInfo(j)) for s in info.stageIds}
    tasks = sum(info.numCompletedTasks for s in stages if (info := tracker.getStageInfo(s)))
    return result, SparkCost(len(jobs), tasks, seconds, **{k: after[k] - before[k] for k in TOTALS})
