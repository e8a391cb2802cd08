"""Cost of a piece of work as Spark counts it: CPU time, shuffle, spill, peak memory and skew of its tasks."""

from __future__ import annotations

import time
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import SparkSession


def _stages(spark: SparkSession) -> list:
    jvm, gateway = spark.sparkContext._jvm, spark.sparkContext._gateway
    none = jvm.java.util.ArrayList
    found = spark.sparkContext._jsc.sc().statusStore().stageList(none(), False, False, gateway.new_array(jvm.double, 0), none())
    return [found.apply(i) for i in range(found.size())]


def _jobs(spark: SparkSession, after: int = -1) -> list:
    """Jobs numbered beyond ``after``, the newest first."""
    found, out = spark.sparkContext._jsc.sc().statusStore().jobsList(None), []
    for i in range(found.size()):
        job = found.apply(i)
        if job.jobId() <= after:
            break
        out.append(job)
    return out


def _stages_of(jobs: list, group: str) -> set[int]:
    out = set()
    for job in jobs:
        if job.jobGroup().isDefined() and job.jobGroup().get() == group:
            ids = job.stageIds()
            out |= {ids.apply(i) for i in range(ids.size())}
    return out


def _tasks(spark: SparkSession, stages: list) -> Iterator:
    store = spark.sparkContext._jsc.sc().statusStore()
    for s in stages:
        found = store.taskList(s.stageId(), s.attemptId(), 100_000)
        for i in range(found.size()):
            metrics = found.apply(i).taskMetrics()
            if metrics.isDefined():
                yield s.stageId(), metrics.get()


@contextmanager
def counted(spark: SparkSession) -> Iterator[dict]:
    """A dict that holds, after the block, seconds, CPU seconds, MB shuffled and spilled, the highest MB of a task, numbers of stages and
    tasks, and ``rows_skew``: the most rows a task read from a shuffle over the mean of its stage, of stages that read 1,000 rows or more.

    Only jobs of the block's own thread count, so blocks may run beside each other; their seconds are then those of a shared machine."""
    context, key, group = spark.sparkContext, "spark.jobGroup.id", uuid.uuid4().hex
    outer = context.getLocalProperty(key)
    before = max((j.jobId() for j in _jobs(spark)[:1]), default=-1)
    context.setLocalProperty(key, group)
    out: dict = {}
    began = time.time()
    try:
        yield out
    finally:
        seconds = time.time() - began
        context.setLocalProperty(key, outer)
        mine = _stages_of(_jobs(spark, before), group)
        own = [s for s in _stages(spark) if s.stageId() in mine]
        total = lambda what: sum(getattr(s, what)() for s in own)
        peak, rows = 0, {}
        for stage, m in _tasks(spark, own):
            peak = max(peak, m.peakExecutionMemory())
            rows.setdefault(stage, []).append(m.shuffleReadMetrics().recordsRead())
        skews = [max(v) * len(v) / sum(v) for v in rows.values() if sum(v) >= 1_000]
        out |= {
            "seconds": seconds,
            "cpu_s": total("executorCpuTime") / 1e9,
            "shuffle_mb": total("shuffleWriteBytes") / 1e6,
            "spill_mb": (total("memoryBytesSpilled") + total("diskBytesSpilled")) / 1e6,
            "peak_mb": peak / 1e6,
            "rows_skew": max(skews, default=1.0),
            "stages": len(own),
            "tasks": total("numTasks"),
        }
