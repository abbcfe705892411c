"""The order in which regions open and the radius up to which results are then final.

Both follow from the directory and the query point alone, before any object is read: regions open by
least distance, and when a region opens all objects nearer than the next one are known.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.geometry import maxdist, mindist
from .ranks import ranked, running


def opening_order(buckets: DataFrame, p: Sequence[float], lo: Sequence[str], hi: Sequence[str], safe_radius: str = "frontier") -> DataFrame:
    """``buckets`` with mind, maxd, step (1, 2, ...) and safe: the radius final after that step (null: everything).

    ``frontier``: the distance of the nearest region still closed. ``last_opened``: the distance of
    the region just opened; never more than the other, so as safe, a step later.
    """
    b = buckets.withColumn("mind", mindist(lo, hi, p)).withColumn("maxd", maxdist(lo, hi, p))
    b = ranked(b, "mind", "bucket_id", name="step")
    after = b.select((F.col("step") - 1).alias("step"), F.col("mind").alias("_next"))
    b = b.join(after, "step", "left")
    if safe_radius == "frontier":
        return b.withColumnRenamed("_next", "safe")
    if safe_radius == "last_opened":
        return b.withColumn("safe", F.when(F.col("_next").isNotNull(), F.col("mind"))).drop("_next")
    raise ValueError(safe_radius)


def radius_for(buckets: DataFrame, p: Sequence[float], count: int, lo: Sequence[str], hi: Sequence[str]) -> float | None:
    """The least radius within which whole regions hold ``count`` objects; None if all hold fewer.

    One number comes back to the driver; the regions' rows are added up in order of their greatest distance.
    """
    b = buckets.select("n_rows", "bucket_id", maxdist(lo, hi, p).alias("maxd"))
    total = running(b, "maxd", ["bucket_id"], {"upto": F.col("n_rows")})
    return total.where(F.col("upto") >= count).agg(F.min("maxd")).first()[0]


def opened_share(buckets: DataFrame, p: Sequence[float], radius: float, lo: Sequence[str], hi: Sequence[str]) -> float:
    """Share of the regions that a ball meets; near 1 the directory doesn't help."""
    hit, n = buckets.agg(F.sum((mindist(lo, hi, p) <= F.lit(radius)).cast("int")), F.count("*")).first()
    return (hit or 0) / n if n else 0.0
