"""Measured counters of a run: time, stages, tasks, shuffle and spill, beside the cost model's counts."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession


@dataclass
class Ledger:
    seconds: float = 0.0
    rows: int = 0
    stages: int = 0
    tasks: int = 0
    shuffle_bytes: int = 0
    shuffle_records: int = 0
    spill_bytes: int = 0
    peak_memory: int = 0
    items: int = 0
    rounds: int = 0
    flushes: int = 0
    extra: dict = field(default_factory=dict)


def run(spark: SparkSession, make, log: dict | None = None, **extra) -> Ledger:
    """Run what ``make`` returns into nothing and read the status store; only sums reach the driver.

    log: what the method counted while it ran (items, rounds, flushes).
    """
    out = Ledger(extra=extra)
    group = f"ledger-{time.monotonic_ns()}"
    spark.sparkContext.setJobGroup(group, group)
    start = time.monotonic()
    df: DataFrame = make()
    from pyspark.sql import Observation
    from pyspark.sql import functions as F

    seen = Observation("ledger")
    df.observe(seen, F.count(F.lit(1)).alias("rows")).write.format("noop").mode("overwrite").save()
    out.seconds, out.rows = time.monotonic() - start, int(seen.get.get("rows", 0))
    sc = spark.sparkContext._jsc.sc()
    sc.listenerBus().waitUntilEmpty()
    store, tracker = sc.statusStore(), spark.sparkContext.statusTracker()
    for job in tracker.getJobIdsForGroup(group):
        info = tracker.getJobInfo(job)
        for stage in info.stageIds if info else ():
            try:
                data = store.lastStageAttempt(stage)
            except Exception:  # a skipped stage has no attempt
                continue
            if not data.numCompleteTasks():
                continue
            out.stages += 1
            out.tasks += data.numCompleteTasks()
            out.shuffle_bytes += data.shuffleWriteBytes()
            out.shuffle_records += data.shuffleWriteRecords()
            out.spill_bytes += data.diskBytesSpilled()
            out.peak_memory = max(out.peak_memory, data.peakExecutionMemory())
    spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    for k in ("items", "rounds", "flushes"):
        setattr(out, k, int((log or {}).get(k, 0)))
    return out
