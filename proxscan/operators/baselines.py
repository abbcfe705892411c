"""What the scans are compared with: sorting everything, a bounded heap, growing range queries, and
nearest neighbours on an in-memory k-d tree with balls and bounds."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..objects import PointSpec
from ..plans.ranks import ranked
from ..sources.shared import written


def sort_all(df: DataFrame, spec: PointSpec, p: Sequence[float]) -> DataFrame:
    """Distance of every row, one global sort, ranks by place in it."""
    rows = df.where(spec.usable()).withColumn("dist", spec.distance(p))
    return ranked(rows, "dist", spec.id)


def top_k(df: DataFrame, spec: PointSpec, p: Sequence[float], k: int) -> DataFrame:
    """Distance of every row, a heap of k rows in every task, one merge."""
    rows = df.where(spec.usable()).withColumn("dist", spec.distance(p)).orderBy("dist", spec.id).limit(k)
    return rows.withColumn("scan_rank", F.row_number().over(Window.orderBy("dist", spec.id)).cast("bigint"))


def growing_range(df: DataFrame, spec: PointSpec, p: Sequence[float], k: int, r0: float, factor: float = 2.0) -> DataFrame:
    """Range queries with a growing radius, each from the start, until k rows are inside (or all rows are)."""
    rows = df.where(spec.usable())
    total, radius = rows.count(), r0
    while True:
        inside = rows.where(spec.window(p, radius)).withColumn("dist", spec.distance(p)).where(F.col("dist") <= F.lit(radius))
        n = inside.count()
        if n >= min(k, total):
            return top_k(inside.drop("dist"), spec, p, k)
        radius *= factor


def _tree(x: np.ndarray, leaf: int) -> list:
    """Nodes (rows | split) of a balanced k-d tree: medians of the widest dimension."""

    def build(rows: np.ndarray) -> tuple:
        lo, hi = x[rows].min(axis=0), x[rows].max(axis=0)
        if len(rows) <= leaf or (lo == hi).all():
            return ("leaf", rows, lo, hi)
        d = int(np.argmax(hi - lo))
        order = rows[np.argsort(x[rows, d], kind="stable")]
        m = len(order) // 2
        return ("node", d, float(x[order[m], d]), build(order[:m]), build(order[m:]), lo, hi)

    return build(np.arange(len(x)))


def k_nearest_by_balls(x: np.ndarray, ids: np.ndarray, p: np.ndarray, k: int, refined: bool, leaf: int = 10) -> tuple[list[tuple[float, int]], int]:
    """The k nearest rows, and how many were looked at.

    Depth first towards p; on the way back a half is entered only if the ball of the k-th distance
    crosses its border. ``refined``: borders are those of the points really stored, and only squared distances are compared.
    """
    import heapq

    best: list[tuple[float, int]] = []  # (-squared distance, -id)
    looked = 0

    def near(lo: np.ndarray, hi: np.ndarray) -> float:
        gap = np.maximum(np.maximum(lo - p, p - hi), 0)
        return float((gap * gap).sum())

    def visit(node: tuple, bound: float) -> None:
        nonlocal looked
        if len(best) == k and bound > -best[0][0]:
            return
        if node[0] == "leaf":
            for r in node[1]:
                looked += 1
                gap = x[r] - p
                item = (-float((gap * gap).sum()), -int(ids[r]))
                if len(best) < k:
                    heapq.heappush(best, item)
                elif item > best[0]:
                    heapq.heapreplace(best, item)
            return
        _, d, at, left, right, _, _ = node
        first, second = (left, right) if p[d] <= at else (right, left)
        visit(first, near(first[-2], first[-1]) if refined else bound)
        visit(second, near(second[-2], second[-1]) if refined else max(bound, float((p[d] - at) ** 2)))

    if len(x):
        visit(_tree(x, leaf), 0.0)
    return sorted((-a, -b) for a, b in best), looked


def kd_ball(df: DataFrame, spec: PointSpec, p: Sequence[float], k: int, refined: bool = False) -> DataFrame:
    """k nearest rows, and in ``looked`` how many rows were looked at by all tasks: every task builds one tree over all rows of
    its partition and gives its k best, then one merge."""
    rows = df.where(spec.usable()).select(F.col(spec.id).cast("bigint"), *[F.col(c).cast("double") for c in spec.coords])
    at = np.array(p, float)
    search = k_nearest_by_balls

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [b for b in batches if len(b)]
        if held:
            x = np.concatenate([np.column_stack([c.to_numpy() for c in b.columns[1:]]) for b in held])
            found, looked = search(x, np.concatenate([b.column(0).to_numpy() for b in held]), at, k, refined)
            yield pa.RecordBatch.from_arrays([pa.array([i for _, i in found], pa.int64()), pa.array([s**0.5 for s, _ in found], pa.float64()), pa.array([looked] + [0] * (len(found) - 1), pa.int64())], [spec.id, "dist", "own"])

    found = written(rows.mapInArrow(run, f"{spec.id} long, dist double, own long"), "kd-best")  # at most k rows a task
    best = found.orderBy("dist", spec.id).limit(k).withColumn("scan_rank", F.row_number().over(Window.orderBy("dist", spec.id)).cast("bigint"))
    return best.drop("own").crossJoin(F.broadcast(found.agg(F.sum("own").alias("looked"))))
