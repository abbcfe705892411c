"""Global ranks and running sums without sending all rows through one task.

Rows are sorted into ranges of the whole order (its ties too, so equal first columns can be parted) and written once with their
place; a range's offset is a running sum over the small table of ranges.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..sources.shared import written

_LOCAL_BITS = 33  # monotonically_increasing_id keeps a row's place in its partition in these


def in_order(df: DataFrame, key: str, *ties: str) -> DataFrame:
    """``df`` sorted by ranges, with _range and _place (0, 1, ... in its range). The ranges are as many as the session's shuffle partitions, or fewer where those would be small."""
    rows = df.repartitionByRange(key, *ties).sortWithinPartitions(key, *ties).withColumn("_place", F.monotonically_increasing_id())
    return written(rows, "in-order").withColumn("_range", F.shiftright("_place", _LOCAL_BITS)).withColumn("_place", F.col("_place").bitwiseAND((1 << _LOCAL_BITS) - 1))


def ranked(df: DataFrame, key: str, *ties: str, name: str = "scan_rank") -> DataFrame:
    """``df`` with its rank (1, 2, ...) in the order of ``key``, then ``ties``: its place, and what is in the ranges before."""
    rows = in_order(df, key, *ties)
    sizes = rows.groupBy("_range").agg(F.count("*").alias("_n"))
    before = sizes.select("_range", F.coalesce(F.sum("_n").over(Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_before"))
    return rows.join(F.broadcast(before), "_range").withColumn(name, (F.col("_place") + F.col("_before") + 1).cast("bigint")).drop("_range", "_place", "_before")


def running(df: DataFrame, key: str, ties: list[str], values: dict[str, Column]) -> DataFrame:
    """``df`` with running totals, the row included, of the given columns in the order of ``key``, then ``ties``."""
    rows = in_order(df.withColumns({f"_v_{n}": c for n, c in values.items()}), key, *ties)
    sums = rows.groupBy("_range").agg(*[F.sum(f"_v_{n}").alias(f"_s_{n}") for n in values])
    w = Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)
    before = sums.select("_range", *[F.coalesce(F.sum(f"_s_{n}").over(w), F.lit(0)).alias(f"_b_{n}") for n in values])
    own = Window.partitionBy("_range").orderBy("_place").rowsBetween(Window.unboundedPreceding, 0)
    out = rows.withColumns({n: F.sum(f"_v_{n}").over(own) for n in values}).join(F.broadcast(before), "_range")
    return out.withColumns({n: (F.col(n) + F.col(f"_b_{n}")).cast("bigint") for n in values}).drop("_range", "_place", *[f"_v_{n}" for n in values], *[f"_b_{n}" for n in values])
