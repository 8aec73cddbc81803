"""What a differential costs when it runs: seconds, CPU of the JVM and of Python workers, bytes read, exchanged and spilled."""

from __future__ import annotations

import os
import time
import uuid
from collections.abc import Callable
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession


def read_only(prev: DataFrame, cur: DataFrame) -> None:
    """Baseline: scan both snapshots and do nothing with them."""
    for df in (prev, cur):
        df.write.format("noop").mode("overwrite").save()


def python_worker_cpu(spark: SparkSession) -> float | None:
    """CPU seconds so far of the Python processes below this machine's JVM; None where /proc does not show them (executors elsewhere)."""
    try:
        top = int(spark._jvm.java.lang.ProcessHandle.current().pid())
        total, left = 0, [int(p) for t in Path(f"/proc/{top}/task").iterdir() for p in (t / "children").read_text().split()]
        while left:
            pid = left.pop()
            fields = Path(f"/proc/{pid}/stat").read_text().rpartition(")")[2].split()
            # Own time, and that of children that have ended.
            total += sum(int(x) for x in fields[11:15])
            left += [int(p) for t in Path(f"/proc/{pid}/task").iterdir() for p in (t / "children").read_text().split()]
        return total / os.sysconf("SC_CLK_TCK")
    except (OSError, ValueError):
        return None


def stage_totals(spark: SparkSession, group: str) -> dict[str, float]:
    """Sums over the stages of a job group, from Spark's own status store."""
    context = spark.sparkContext
    context._jsc.sc().listenerBus().waitUntilEmpty()
    tracker, store = context.statusTracker(), context._jsc.sc().statusStore()
    stages = {s for job in tracker.getJobIdsForGroup(group) if (info := tracker.getJobInfo(job)) for s in info.stageIds}
    out = dict.fromkeys(("task_s", "jvm_cpu_s", "bytes_read", "shuffle_bytes", "spill_bytes"), 0.0)
    for stage in stages:
        try:
            found = store.lastStageAttempt(stage)
        except Exception:  # noqa: BLE001  a stage that was skipped has no attempt
            continue
        out["task_s"] += found.executorRunTime() / 1e3
        out["jvm_cpu_s"] += found.executorCpuTime() / 1e9
        out["bytes_read"] += found.inputBytes()
        out["shuffle_bytes"] += found.shuffleWriteBytes()
        out["spill_bytes"] += found.diskBytesSpilled()
    return out


def measure(make: Callable[[], DataFrame | None], spark: SparkSession | None = None) -> dict[str, float]:
    """One full run into the noop sink (or whatever ``make`` runs itself, if it gives no frame)."""
    spark = spark or SparkSession.getActiveSession()
    group = f"measure-{uuid.uuid4().hex}"
    spark.sparkContext.setJobGroup(group, "measured run")
    python, wall = python_worker_cpu(spark), time.time()
    found = make()
    if found is not None:
        found.write.format("noop").mode("overwrite").save()
    out = {"wall_s": time.time() - wall} | stage_totals(spark, group)
    spark.sparkContext.setJobGroup("", "")
    after = python_worker_cpu(spark)
    out["python_cpu_s"] = max(0.0, after - python) if after is not None and python is not None else float("nan")
    out["cpu_s"] = out["jvm_cpu_s"] + (0.0 if out["python_cpu_s"] != out["python_cpu_s"] else out["python_cpu_s"])
    return out


def folder_bytes(spark: SparkSession, path: str) -> int:
    """Bytes under a path of any file system that Spark can open."""
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    return where.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(where).getLength()


def compression_factor(row_bytes: float, key_bytes: float, bits: int = 64, locator_bytes: float = 0) -> float:
    return row_bytes / (key_bytes + bits / 8 + locator_bytes)
