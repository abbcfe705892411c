"""What running a plan really costs: rows, files and bytes read, bytes shuffled, jobs and seconds, from Spark's own metrics."""

from __future__ import annotations

import time
import uuid

from pyspark.sql import DataFrame


def _plans(plan) -> list:
    """All operators of an executed plan, those of adaptive stages and reused exchanges included."""
    name, out = plan.getClass().getSimpleName(), [plan]
    if name == "AdaptiveSparkPlanExec":
        return [*out, *_plans(plan.executedPlan())]
    if name.endswith("QueryStageExec"):
        return [*out, *_plans(plan.plan())]
    children = plan.children()
    for k in range(children.size()):
        out += _plans(children.apply(k))
    return out


def _metric(plan, name: str) -> int:
    found = plan.metrics().get(name)
    return int(found.get().value()) if found.isDefined() else 0


def run_cost(df: DataFrame) -> dict[str, float]:
    """Run ``df`` once, to the end, and return rows_out, rows_read, files_read, bytes_read, shuffle_bytes, jobs and seconds.

    Jobs that were run while the DataFrame was made (a scan that chooses its radius) are not in it.
    """
    sc = df.sparkSession.sparkContext
    group = f"proxscan-cost-{uuid.uuid4().hex}"
    sc.setJobGroup(group, "run_cost")
    start = time.time()
    try:
        execution = df._jdf.queryExecution()
        rows_out = execution.toRdd().count()
        seconds = time.time() - start
        jobs = len(sc.statusTracker().getJobIdsForGroup(group))
        plans = _plans(execution.executedPlan())
    finally:
        sc.setLocalProperty("spark.jobGroup.id", None)
    scans = [p for p in plans if p.getClass().getSimpleName() == "FileSourceScanExec"]
    total = lambda of, name: sum(_metric(p, name) for p in of)
    return {
        "rows_out": rows_out, "rows_read": total(scans, "numOutputRows"), "files_read": total(scans, "numFiles"), "bytes_read": total(scans, "filesSize"),
        "shuffle_bytes": total([p for p in plans if p.getClass().getSimpleName() == "ShuffleExchangeExec"], "shuffleBytesWritten"), "jobs": jobs, "seconds": round(seconds, 3),
    }
