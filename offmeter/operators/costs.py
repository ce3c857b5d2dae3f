"""Cost measures: what each stage of a job took, from the session's own status store."""

from __future__ import annotations

import time
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

SCHEMA = "stage long, name string, tasks long, run_ms long, cpu_ms long, gc_ms long, rows_in long, rows_out long, shuffle_read long, shuffle_written long, spilled long"


def stage_costs(spark: SparkSession, work: Callable[[], object], wait_s: float = 5.0) -> DataFrame:
    """A row for each stage that `work` ran: tasks, run and CPU time, rows, shuffled and spilled bytes.

    Stages are known by a job group of their own.  The status store follows the jobs a moment later, so finished stages are
    waited for up to wait_s.
    """
    context, group = spark.sparkContext, uuid.uuid4().hex
    before = context.getLocalProperty("spark.jobGroup.id"), context.getLocalProperty("spark.job.description")
    context.setJobGroup(group, "stage costs")
    try:
        work()
    finally:
        context.setLocalProperty("spark.jobGroup.id", before[0])
        context.setLocalProperty("spark.job.description", before[1])
    store, tracker, rows = context._jsc.sc().statusStore(), context.statusTracker(), []
    ids = sorted({s for j in tracker.getJobIdsForGroup(group) for s in tracker.getJobInfo(j).stageIds})
    for stage in ids:
        stop = time.time() + wait_s
        while (data := store.lastStageAttempt(stage)).status().toString() in ("ACTIVE", "PENDING") and time.time() < stop:
            time.sleep(0.05)
        if data.status().toString() == "SKIPPED":
            continue
        rows.append((
            stage, data.name(), data.numCompleteTasks(), data.executorRunTime(), data.executorCpuTime() // 1_000_000, data.jvmGcTime(), data.inputRecords() + data.shuffleReadRecords(),
            data.outputRecords() + data.shuffleWriteRecords(), data.shuffleReadBytes(), data.shuffleWriteBytes(), data.diskBytesSpilled(),
        ))
    return spark.createDataFrame(rows, SCHEMA)
