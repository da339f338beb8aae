"""What a piece of work costs Spark: jobs (round trips of the driver), stages, tasks, bytes shuffled and read."""

from __future__ import annotations

import time
import uuid
from collections.abc import Callable
from dataclasses import asdict, dataclass

from pyspark.sql import DataFrame, SparkSession


@dataclass
class Cost:
    ms: float
    jobs: int
    stages: int
    tasks: int
    shuffle_bytes: int
    input_bytes: int
    rounds: int = 0


def measured(spark: SparkSession, work: Callable[[], object]) -> tuple[object, Cost]:
    """(result, cost) of work done on this thread; stages that Spark skipped, having their output, don't count."""
    sc, group = spark.sparkContext, f"dagview-{uuid.uuid4().hex}"
    was = sc.getLocalProperty("spark.jobGroup.id")
    sc.setJobGroup(group, "dagview cost")
    at = time.perf_counter()
    try:
        out = work()
    finally:
        ms = round((time.perf_counter() - at) * 1000, 1)
        sc.setLocalProperty("spark.jobGroup.id", was)
    tracker, status = sc.statusTracker(), sc._jsc.sc().statusStore()
    jobs = list(tracker.getJobIdsForGroup(group))
    seen, tasks, moved, read = set(), 0, 0, 0
    for j in jobs:
        info = tracker.getJobInfo(j)
        for s in info.stageIds if info else []:
            if s in seen:
                continue
            try:
                stage = status.lastStageAttempt(s)
            except Exception:  # noqa: BLE001  the listener's store drops old stages
                continue
            if stage.status().toString() == "SKIPPED":
                continue
            seen.add(s)
            tasks += stage.numCompleteTasks()
            moved += stage.shuffleWriteBytes()
            read += stage.inputBytes()
    return out, Cost(ms, len(jobs), len(seen), tasks, moved, read)


def cost_row(spark: SparkSession, name: str, cost: Cost) -> DataFrame:
    row = asdict(cost)
    return spark.createDataFrame([(name, *row.values())], "name string, ms double, jobs int, stages int, tasks int, shuffle_bytes long, input_bytes long, rounds int")
