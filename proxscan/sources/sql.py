"""Distance functions for SQL: session functions that Catalyst inlines."""

from __future__ import annotations

from pyspark.sql import SparkSession

_FUNCTIONS = {
    "euclid2d(x DOUBLE, y DOUBLE, px DOUBLE, py DOUBLE)": "sqrt((x - px) * (x - px) + (y - py) * (y - py))",
    "box_mindist2d(lo0 DOUBLE, lo1 DOUBLE, hi0 DOUBLE, hi1 DOUBLE, px DOUBLE, py DOUBLE)": (
        "sqrt(greatest(lo0 - px, px - hi0, 0D) * greatest(lo0 - px, px - hi0, 0D) + greatest(lo1 - py, py - hi1, 0D) * greatest(lo1 - py, py - hi1, 0D))"
    ),
    "box_maxdist2d(lo0 DOUBLE, lo1 DOUBLE, hi0 DOUBLE, hi1 DOUBLE, px DOUBLE, py DOUBLE)": (
        "sqrt(greatest(abs(px - lo0), abs(px - hi0)) * greatest(abs(px - lo0), abs(px - hi0)) + greatest(abs(py - lo1), abs(py - hi1)) * greatest(abs(py - lo1), abs(py - hi1)))"
    ),
}


def register(spark: SparkSession) -> None:
    for head, body in _FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURNS DOUBLE RETURN {body}")


class _Nearest:
    """SELECT * FROM nearest_objects(TABLE(...) PARTITION BY ..., px, py, k): of each partition the k rows nearest to a point."""

    def __init__(self) -> None:
        self.held: list[tuple[float, int]] = []  # (-distance, -id), the farthest first
        self.k = 0

    def eval(self, row, px: float, py: float, k: int) -> None:
        import heapq
        import math

        self.k = k
        if row["x"] is None or row["y"] is None or math.isnan(row["x"]) or math.isnan(row["y"]):
            return
        gx, gy = row["x"] - px, row["y"] - py
        item = (-math.sqrt(gx * gx + gy * gy), -row["id"])
        if len(self.held) < k:
            heapq.heappush(self.held, item)
        elif self.held and item > self.held[0]:
            heapq.heapreplace(self.held, item)

    def terminate(self):
        for d, i in sorted(self.held, reverse=True):
            yield -i, -d


def register_table_functions(spark: SparkSession) -> None:
    """nearest_objects: a table argument with id, x and y; each of its partitions gives at most k rows (id, dist), to be merged by ORDER BY ... LIMIT."""
    from pyspark import cloudpickle
    import sys

    from pyspark.sql.functions import udtf

    cloudpickle.register_pickle_by_value(sys.modules[__name__])  # workers need no copy of this package
    spark.udtf.register("nearest_objects", udtf(_Nearest, returnType="id bigint, dist double"))
