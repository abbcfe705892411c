"""Distance joins of two tables: k nearest, within a distance, nearest in time, having or lacking a neighbour.

Points are dealt to grid cells; a query point meets the points of cells around it in an equi-join on the cell, never all points.
"""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.geometry import euclid
from ..sources.shared import written


def _cells(df: DataFrame, x: str, y: str, width: float, reach: int = 0) -> DataFrame:
    """``df`` with its cell (_cx, _cy), once for every cell up to ``reach`` away."""
    cx, cy = F.floor(F.col(x) / width).cast("bigint"), F.floor(F.col(y) / width).cast("bigint")
    if not reach:
        return df.withColumn("_cx", cx).withColumn("_cy", cy)
    around = F.sequence(F.lit(-reach), F.lit(reach))
    return df.withColumn("_dx", F.explode(around)).withColumn("_dy", F.explode(around)).withColumn("_cx", cx + F.col("_dx")).withColumn("_cy", cy + F.col("_dy")).drop("_dx", "_dy")


def within_distance_join(queries: DataFrame, points: DataFrame, radius: float, qx: str = "qx", qy: str = "qy", x: str = "x", y: str = "y") -> DataFrame:
    """Pairs at most ``radius`` apart, with ``dist``; every pair once."""
    pairs = _cells(queries, qx, qy, radius, 1).join(_cells(points, x, y, radius), ["_cx", "_cy"])
    return pairs.withColumn("dist", euclid([x, y], [F.col(qx), F.col(qy)])).where(F.col("dist") <= F.lit(radius)).drop("_cx", "_cy")


def knn_join(queries: DataFrame, points: DataFrame, k: int, total: int, qid: str = "qid", pid: str = "id", qx: str = "qx", qy: str = "qy", x: str = "x", y: str = "y") -> DataFrame:
    """The k nearest points of every query (by dist, id), with dist and nn_rank; all ``total`` points if they are fewer.

    Cells hold about k points at first. A query that finds k points in its cell and those around knows a bound of its k-th
    distance; where the bound reaches farther than what it has seen, it looks again, once, at all cells within it. Queries
    that find fewer go on with cells twice as wide. Points and queries only ever meet by cell; hot cells are left to AQE's skew join.
    """
    k = min(k, total)
    if not k:
        return queries.limit(0).join(points, F.lit(False)).withColumns({"dist": F.lit(0.0), "nn_rank": F.lit(0).cast("bigint")})
    width, order = math.sqrt(max(k, 1) / max(total, 1)), Window.partitionBy(qid).orderBy("dist", pid)

    def nearest(some: DataFrame, reach: int, within: str | None = None) -> DataFrame:
        near = _cells(some, qx, qy, width, reach).join(_cells(points, x, y, width), ["_cx", "_cy"]).drop("_cx", "_cy")
        near = near.withColumn("dist", euclid([x, y], [F.col(qx), F.col(qy)]))
        near = near if within is None else near.where(F.col("dist") <= F.col(within)).drop(within)
        return near.withColumn("nn_rank", F.row_number().over(order).cast("bigint")).where(F.col("nn_rank") <= k)

    # everything nearer than the border of the ring of cells has been seen
    border = lambda: F.least(*[F.least(F.col(c) - (F.floor(F.col(c) / width) - 1) * width, (F.floor(F.col(c) / width) + 2) * width - F.col(c)) for c in (qx, qy)])
    done, left = [], queries
    while True:
        top = written(nearest(left, 1), "knn-cells")
        kth = written(top.groupBy(qid).agg(F.count("*").alias("_n"), F.max("dist").alias("_last"), F.first(border()).alias("_border")).where(F.col("_n") == k), "knn-bounds")
        sure = F.col("_last") < F.col("_border")
        done.append(top.join(kth.where(sure).select(qid), qid, "left_semi"))
        # a bound is at most the diagonal of the three by three cells, 4.25 widths
        again = left.join(kth.where(~sure).select(qid, F.col("_last").alias("_within")), qid)
        done.append(nearest(again, 5, "_within"))
        left = written(left.join(kth.select(qid), qid, "left_anti"), "knn-left")
        if left.isEmpty():
            return reduce(DataFrame.unionByName, done)
        width *= 2


def has_neighbour(queries: DataFrame, points: DataFrame, radius: float, qid: str = "qid") -> DataFrame:
    """Queries with a point within the radius."""
    return queries.join(within_distance_join(queries, points, radius).select(qid).distinct(), qid, "left_semi")


def no_neighbour(queries: DataFrame, points: DataFrame, radius: float, qid: str = "qid") -> DataFrame:
    """Queries without a point within the radius."""
    return queries.join(within_distance_join(queries, points, radius).select(qid).distinct(), qid, "left_anti")


def asof_join(left: DataFrame, right: DataFrame, by: str, at: str, right_at: str, value: str, direction: str = "backward", bucket_seconds: int = 3600) -> DataFrame:
    """``left`` with the ``value`` of the right row of the same ``by`` that is latest at or before ``at`` (backward), earliest
    at or after (forward), or nearest (ties: backward).

    One union, no pairs. Rows are ordered within a bucket of time of their ``by``; what comes from other buckets is each bucket's last and first
    right row, carried over a table of one line a bucket. So the rows of one ``by``, however many, are spread over its buckets.
    """
    rows = left.withColumn("_left", F.lit(1)).withColumn("_at", F.col(at)).withColumn("_v", F.lit(None).cast(right.schema[value].dataType)).withColumn("_t", F.lit(None).cast(right.schema[right_at].dataType))
    other = right.select(F.col(by), F.col(right_at).alias("_at"), F.col(value).alias("_v"), F.col(right_at).alias("_t"), F.lit(0).alias("_left"))
    both = rows.unionByName(other, allowMissingColumns=True).withColumn("_bucket", F.floor(F.unix_micros(F.col("_at").cast("timestamp")) / (1_000_000 * bucket_seconds)).cast("bigint"))
    item = F.when(F.col("_left") == 0, F.struct(F.col("_t").alias("t"), F.col("_v").alias("v")))
    key = [by, "_bucket"]
    back = Window.partitionBy(*key).orderBy("_at", "_left", "_v").rowsBetween(Window.unboundedPreceding, 0)
    ahead = Window.partitionBy(*key).orderBy(F.col("_at").desc(), "_left", F.col("_v").desc()).rowsBetween(Window.unboundedPreceding, 0)
    both = both.withColumn("_b", F.last(item, ignorenulls=True).over(back)).withColumn("_f", F.last(item, ignorenulls=True).over(ahead)).where("_left = 1")
    ends = other.withColumn("_bucket", F.floor(F.unix_micros(F.col("_at").cast("timestamp")) / (1_000_000 * bucket_seconds)).cast("bigint"))
    pair = F.struct(F.col("_t").alias("t"), F.col("_v").alias("v"))
    ends = ends.groupBy(*key).agg(F.max(pair).alias("_latest"), F.min(pair).alias("_earliest"))
    lines = ends.unionByName(left.select(by, F.floor(F.unix_micros(F.col(at).cast("timestamp")) / (1_000_000 * bucket_seconds)).cast("bigint").alias("_bucket")).distinct(), allowMissingColumns=True)
    lines = lines.groupBy(*key).agg(F.max("_latest").alias("_latest"), F.min("_earliest").alias("_earliest"))
    before = Window.partitionBy(by).orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    after = Window.partitionBy(by).orderBy(F.col("_bucket").desc()).rowsBetween(Window.unboundedPreceding, -1)
    carried = lines.select(F.col(by).alias("_by"), F.col("_bucket").alias("_in"), F.last("_latest", ignorenulls=True).over(before).alias("_cb"), F.last("_earliest", ignorenulls=True).over(after).alias("_cf"))
    both = both.join(carried, both[by].eqNullSafe(carried["_by"]) & both["_bucket"].eqNullSafe(carried["_in"]), "left").drop("_by", "_in")
    both = both.withColumns({"_b": F.coalesce("_b", "_cb"), "_f": F.coalesce("_f", "_cf")})
    if direction == "backward":
        found = F.col("_b")
    elif direction == "forward":
        found = F.col("_f")
    else:
        gap = lambda s: F.abs(F.unix_micros(F.col("_at").cast("timestamp")) - F.unix_micros(F.col(f"{s}.t").cast("timestamp")))
        found = F.when(F.col("_f").isNull() | (gap("_b") <= gap("_f")), F.col("_b")).otherwise(F.col("_f"))
    return both.withColumn("_found", found).withColumn("matched_at", F.col("_found.t")).withColumn("matched", F.col("_found.v")).drop("_left", "_at", "_v", "_t", "_b", "_f", "_cb", "_cf", "_bucket", "_found")


def interval_overlap_join(a: DataFrame, b: DataFrame, width: float) -> DataFrame:
    """Pairs of closed intervals (a_id, a_lo, a_hi), (b_id, b_lo, b_hi) that meet; each is dealt to the cells it covers, a pair counts in the first common one."""
    cells = lambda df, n: df.withColumn("_first", F.floor(F.col(f"{n}_lo") / width).cast("bigint")).withColumn("_cell", F.explode(F.sequence(F.col("_first"), F.floor(F.col(f"{n}_hi") / width).cast("bigint")))).withColumnRenamed("_first", f"_{n}")
    pairs = cells(a, "a").join(cells(b, "b"), "_cell").where((F.col("a_lo") <= F.col("b_hi")) & (F.col("b_lo") <= F.col("a_hi")) & (F.col("_cell") == F.greatest("_a", "_b")))
    return pairs.drop("_cell", "_a", "_b")
