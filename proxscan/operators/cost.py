"""Cost counters of a distance scan without running its queues, and the analytic model.

A scan opens regions in the order of their distances. After a step, exactly the objects within the
safe radius are delivered, and the objects of opened regions that are farther wait. So all counters
at every number n of delivered objects follow from two running counts over distances.
"""

from __future__ import annotations

import math
from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import geometry as g
from ..plans.opening import opening_order
from ..plans.ranks import running
from ..sources.shared import written

CHECKPOINTS = (1, 16, 256, 4096, 16384, 65536)


def steps(buckets: DataFrame, objects: DataFrame, p: Sequence[float], lo: Sequence[str], hi: Sequence[str], safe_radius: str = "frontier") -> DataFrame:
    """One row for each opened region: step, bucket_id, n_rows, mind, safe, examined (objects of opened regions),
    delivered (objects final after the step), waiting (objects held just before delivery).

    ``objects`` has one column, dist.
    """
    order = opening_order(buckets, p, lo, hi, safe_radius).select("step", "bucket_id", "n_rows", "mind", "safe")
    order = written(running(order, "step", [], {"examined": F.col("n_rows")}), "opening")
    # objects within a safe radius: a running count over objects and radii together, objects first where equal
    marks = objects.select("dist", F.lit(0).alias("kind"), F.lit(None).cast("bigint").alias("step")).unionByName(
        order.where("safe IS NOT NULL").select(F.col("safe").alias("dist"), F.lit(1).alias("kind"), "step")
    )
    counted = running(marks, "dist", ["kind", "step"], {"delivered": F.when(F.col("kind") == 0, 1).otherwise(0)})
    final = counted.where("kind = 1").select("step", "delivered")
    rows = order.join(final, "step", "left").withColumn("delivered", F.coalesce("delivered", "examined"))
    before = rows.select((F.col("step") + 1).alias("step"), F.col("delivered").alias("_gone"))
    return rows.join(before, "step", "left").withColumn("waiting", F.col("examined") - F.coalesce("_gone", F.lit(0))).drop("_gone")


def checkpoints(total: int, at: Sequence[int] = CHECKPOINTS) -> list[int]:
    return sorted({n for n in at if n < total} | {total}) if total else []


def trace(made: DataFrame, total: int, at: Sequence[int] = CHECKPOINTS) -> DataFrame:
    """n, bucket_accesses (regions opened until n objects are final), max_candidates (most objects waiting until
    then) and examined (n and those still waiting), from ``steps``."""
    points = made.sparkSession.createDataFrame([(n,) for n in checkpoints(total, at)], "n long")
    opened = made.crossJoin(F.broadcast(points)).where("delivered >= n").groupBy("n").agg(F.min("step").alias("bucket_accesses"))
    # a handful of checkpoints against the table of regions
    upto = made.crossJoin(F.broadcast(opened)).where("step <= bucket_accesses").groupBy("n", "bucket_accesses").agg(F.max("waiting").alias("max_candidates"), F.max("examined").alias("seen"))
    return upto.select("n", F.col("bucket_accesses").cast("bigint"), F.col("max_candidates").cast("bigint"), F.greatest("seen", "n").cast("bigint").alias("examined"))


def replay(order: DataFrame, objects: DataFrame) -> DataFrame:
    """``order`` (the events of a region queue, from ``plans.nodes``) with delivered and waiting.

    ``objects`` has one column, dist. After an opened bucket the objects up to the distance of the queue's next region are
    delivered; waiting are those of opened buckets that were not delivered before. Both are null where an inner node is taken.
    """
    marks = objects.select("dist", F.lit(0).alias("kind"), F.lit(None).cast("bigint").alias("step")).unionByName(
        order.where("bucket_id IS NOT NULL AND next_d IS NOT NULL").select(F.col("next_d").alias("dist"), F.lit(1).alias("kind"), "step")
    )
    counted = running(marks, "dist", ["kind", "step"], {"delivered": F.when(F.col("kind") == 0, 1).otherwise(0)})
    opened = order.where("bucket_id IS NOT NULL").join(counted.where("kind = 1").select("step", "delivered"), "step", "left")
    opened = opened.select("step", "opened", "examined", F.coalesce("delivered", "examined").alias("delivered"))
    before = opened.select((F.col("opened") + 1).alias("opened"), F.col("delivered").alias("gone"))
    held = opened.join(before, "opened", "left").select("step", "delivered", (F.col("examined") - F.coalesce("gone", F.lit(0))).alias("waiting"))
    return order.join(held, "step", "left")


def queue_trace(made: DataFrame, total: int, at: Sequence[int] = CHECKPOINTS) -> DataFrame:
    """n, max_candidates, max_regions, bucket_accesses, page_accesses and examined until n objects are final, from ``replay``."""
    points = made.sparkSession.createDataFrame([(n,) for n in checkpoints(total, at)], "n long")
    # a handful of checkpoints against the events
    last = made.crossJoin(F.broadcast(points)).where("delivered >= n").groupBy("n").agg(F.min("step").alias("last"))
    upto = made.crossJoin(F.broadcast(last)).where("step <= last").groupBy("n").agg(
        *[F.max(c).cast("bigint").alias(name) for c, name in (("waiting", "max_candidates"), ("queue", "max_regions"), ("opened", "bucket_accesses"), ("loaded", "page_accesses"), ("examined", "seen"))]
    )
    return upto.select("n", "max_candidates", "max_regions", "bucket_accesses", "page_accesses", F.greatest("seen", "n").alias("examined"))


# --- the model: N uniform objects in the unit square, regions an equal grid, utilisation u -----------------------------
LN2 = math.log(2.0)


def cell_edge(total: int, capacity: int) -> float:
    return math.sqrt(capacity * LN2 / total)


def scan_radius(total: int, n: int) -> float:
    return math.sqrt(n / (total * math.pi))


def crossed_regions(total: int, capacity: int, n: int) -> int:
    """Most grid cells that the edge of the scanned circle's enclosing square meets."""
    return 4 * (math.floor(2 * scan_radius(total, n) / cell_edge(total, capacity)) + 1)


def candidate_bound(capacity: int, n: int) -> float:
    """Expected objects waiting after n are delivered: half of every crossed region's objects, closed form."""
    return 1.88 * math.sqrt(capacity * n) + 1.39 * capacity


def candidate_bound_stepped(total: int, capacity: int, n: int) -> float:
    return capacity * LN2 / 2 * crossed_regions(total, capacity, n)


def effort(capacity: int, n: int) -> float:
    """Objects examined times the logarithm of those waiting (up to a constant)."""
    bound = candidate_bound(capacity, n)
    return (n + bound) * math.log(bound)


def effort_k(n: int, k: int) -> float:
    """Average effort in k dimensions up to a constant: n * ln n^((k-1)/k)."""
    return n * math.log(n) * (k - 1) / k if n > 1 else 0.0


# --- what the model estimates, counted on real objects -----------------------------------------------------------------
#: Rings of distance in a unit, a power of two so that a ring's border is exact.
_RINGS = 65536


def radii(objects: DataFrame, at: Sequence[int]) -> DataFrame:
    """n and r, the distance of the n-th object, for each n of ``at`` up to their number. ``objects`` has dist, never null.

    Objects are counted by rings of distance; only in the rings that hold an n-th object their distances are told apart. So the order is
    exact, without a sort of all objects, and equal distances are one row.
    """
    ring = F.floor(F.col("dist") * float(_RINGS))
    places = F.broadcast(objects.sparkSession.createDataFrame([(n,) for n in at], "n long"))
    covers = (F.col("n") <= F.col("upto")) & (F.col("n") > F.col("upto") - F.col("n_rows"))
    rings = objects.groupBy(ring.alias("ring")).agg(F.count("*").alias("n_rows"))
    rings = written(running(rings, "ring", [], {"upto": F.col("n_rows")}), "rings")
    hit = F.broadcast(rings.join(places, covers, "left_semi").select("ring"))
    apart = objects.select("dist", ring.alias("ring")).join(hit, "ring").groupBy("dist").agg(F.count("*").alias("n_rows"))
    whole = rings.join(hit, "ring", "left_anti").select((F.col("ring") / F.lit(float(_RINGS))).alias("dist"), "n_rows")
    return running(apart.unionByName(whole), "dist", [], {"upto": F.col("n_rows")}).join(places, covers).select("n", F.col("dist").alias("r"))


def grid_cells(objects: DataFrame, coords: Sequence[str], p: Sequence[float], edge: float) -> DataFrame:
    """The model's regions: one row for each cell of an equal grid that holds objects, with n_rows, near and far.

    ``objects``: the coordinates and dist. Near and far take in the objects too, as a cell's rounded bounds may lie beside the outermost ones.
    """
    k = range(len(coords))
    cells = objects.groupBy(*[F.floor(F.col(c) / F.lit(edge)).alias(f"cell{d}") for d, c in enumerate(coords)]).agg(F.count("*").alias("n_rows"), F.min("dist").alias("first"), F.max("dist").alias("last"))
    lo, hi = [F.col(f"cell{d}") * F.lit(edge) for d in k], [(F.col(f"cell{d}") + 1) * F.lit(edge) for d in k]
    return cells.select("n_rows", F.least(g.mindist(lo, hi, p), "first").alias("near"), F.greatest(g.maxdist(lo, hi, p), "last").alias("far"))


def on_grid(cells: DataFrame, found: DataFrame) -> DataFrame:
    """n, crossed (regions that the edge of the circle of radius r meets), examined (objects of all regions that the circle reaches) and
    waiting (examined, but not among the first n), from ``grid_cells`` and ``radii``."""
    # a handful of radii against the table of regions
    rows = cells.crossJoin(F.broadcast(found))
    crossed = (F.col("near") < F.col("r")) & (F.col("far") >= F.col("r"))
    sums = rows.groupBy("n").agg(F.sum(crossed.cast("bigint")).alias("crossed"), F.sum(F.when(F.col("near") <= F.col("r"), F.col("n_rows")).otherwise(0)).alias("examined"))
    return sums.withColumn("waiting", F.col("examined") - F.col("n"))
