"""Distance scans and closest queries.

A scan delivers objects in ascending distance, bounded by distance, by count, by the user, or not at all,
under predicates and regions. All strategies give the same rows:

brute      distance of every row; bounded counts end in a top-k that never shuffles rows
one_shot   the directory's counts give a radius that holds enough objects; one read inside it
two_touch  the query point's own bucket gives the radius
waves      rings of growing radius until enough objects pass the predicate (selectivity unknown)
rings      full order: rings of about equal size, ranked ring by ring
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.geometry import mindist
from ..functions.regions import Rect, Region
from ..objects import IntervalSpec, PointSpec, ShapeSpec, VectorSpec
from ..plans.directory import SplitDirectory
from ..plans.opening import opened_share, radius_for
from ..plans.ranks import ranked
from ..sources.shared import bounded

Spec = PointSpec | IntervalSpec | ShapeSpec | VectorSpec
#: Above this share of opened regions a directory is no help and the scan reads everything.
MOST_OPENED = 0.5
GROWTH = 2.0
#: Parts of a saved index that a plan names one by one.
PARTS_NAMED = 4_096


@dataclass(frozen=True)
class Source:
    """Objects with their spec, and a directory over them if there is one."""

    data: DataFrame
    spec: Spec
    directory: SplitDirectory | None = None
    tight: bool = True


def source(src: DataFrame | SplitDirectory | Source, spec: Spec | None = None) -> Source:
    if isinstance(src, Source):
        return src
    if isinstance(src, SplitDirectory):
        return Source(src.data, spec or src.spec, src)
    if spec is None:
        raise ValueError("a DataFrame needs a spec")
    return Source(src, spec)


def _where(where: Column | str | None) -> Column | None:
    return F.expr(where) if isinstance(where, str) else where


def _inside(spec: Spec, within: Region | None) -> Column | None:
    """Whether an object itself meets the region; comparisons with a box around the region come first, as those prune files."""
    if within is None:
        return None
    around = within.bounds()
    if isinstance(spec, PointSpec):
        test = within.rows(spec.coords)
        return test if around is None or isinstance(within, Rect) else Rect(*around).rows(spec.coords) & test
    if isinstance(spec, IntervalSpec | ShapeSpec):
        test = within.boxes(spec.lo, spec.hi)
        if around is not None and not isinstance(within, Rect):
            test = Rect(*around).boxes(spec.lo, spec.hi) & test
        return test & spec.inside(within) if isinstance(spec, ShapeSpec) else test
    raise ValueError("vectors have no regions")


def _parts(s: Source, p: Sequence[float], within: Region | None, radius: float | None) -> DataFrame:
    """The data; of a saved index only the parts with a bucket that may be opened, if these are not too many to be named."""
    if s.directory is None or "part" not in s.directory.buckets.columns or radius is None and within is None:
        return s.data
    found = _opening(s, p, within, radius).select("part").distinct().limit(PARTS_NAMED + 1).collect()
    return s.data if len(found) > PARTS_NAMED else s.data.where(F.col("part").isin([r[0] for r in found]))


def candidates(s: Source, p: Sequence[float], where: Column | None = None, within: Region | None = None, radius: float | None = None, distance: Column | None = None) -> DataFrame:
    """Qualifying rows with ``dist``; a radius also becomes comparisons on the key that prune files and row groups."""
    rows = _parts(s, p, within, radius)
    spec = replace(s.spec, size=len(p)) if isinstance(s.spec, VectorSpec) else s.spec
    rows = rows.where(spec.usable())
    if where is not None:
        rows = rows.where(where)
    if radius is not None:
        rows = rows.where(s.spec.window(p, radius))
    inside = _inside(s.spec, within)
    if inside is not None:
        rows = rows.where(inside)
    rows = rows.withColumn("dist", spec.distance(p) if distance is None else distance)
    if distance is not None:
        rows = rows.where(F.col("dist").isNotNull() & ~F.isnan("dist"))
    return rows if radius is None else rows.where(F.col("dist") <= F.lit(float(radius)))


def _bounded(rows: DataFrame, ids: Sequence[str], count: int, with_ties: bool) -> DataFrame:
    """The first ``count`` rows by (dist, id) with their rank; with ties, all rows of the last distance."""
    order = [F.col("dist"), *[F.col(i) for i in ids]]
    top = rows.orderBy(*order).limit(count)
    if with_ties:
        last = top.agg(F.max("dist").alias("_last"))
        top = rows.join(F.broadcast(last), F.col("dist") <= F.col("_last")).drop("_last")
        return ranked(top, "dist", *ids)
    # at most ``count`` rows are left
    return top.withColumn("scan_rank", F.row_number().over(Window.orderBy(*order)).cast("bigint"))


def distance_scan(
    src: DataFrame | SplitDirectory | Source, p: Sequence[float], *, spec: Spec | None = None, max_distance: float | None = None, max_objects: int | None = None,
    where: Column | str | None = None, within: Region | None = None, with_ties: bool = False, strategy: str = "auto", ties: Sequence[str] = (), distance: Column | None = None,
) -> DataFrame:
    """Rows in ascending distance from ``p``: all columns, dist and scan_rank (by dist, then the id and ``ties``).

    ``max_distance`` includes its bound; ``max_objects`` counts qualifying rows only. Rows with null or NaN
    keys never qualify. ``distance`` replaces the spec's (another metric; brute strategy only).
    """
    s = source(src, spec)
    where = _where(where)
    ids = [s.spec.id, *ties]
    if strategy == "auto":
        plain = where is None and within is None
        strategy = "brute" if s.directory is None or distance is not None or max_objects is None else "one_shot" if plain else "waves"
    radius = max_distance
    if max_objects is not None and s.directory is not None and strategy != "brute":
        if strategy == "one_shot":
            found = _enough(s, p, max_objects)
        elif strategy == "two_touch":
            found = _probe(s, p, max_objects)
        else:
            found = _wave_radius(s, p, max_objects, where, within, max_distance)
        if found is not None:
            radius = found if radius is None else min(radius, found)
    rows = candidates(s, p, where, within, radius, distance)
    if max_objects is not None:
        return _bounded(rows, ids, max_objects, with_ties)
    return ranked(rows, "dist", *ids)


def _opening(s: Source, p: Sequence[float], within: Region | None, max_distance: float | None = None) -> DataFrame:
    """The buckets that a scan may open: those that meet the region and are within the greatest distance."""
    lo, hi = s.directory.region(s.tight)
    buckets = s.directory.buckets
    if within is not None:
        buckets = buckets.where(within.boxes(lo, hi))
    return buckets if max_distance is None else buckets.where(mindist(lo, hi, p) <= F.lit(float(max_distance)))


def _enough(s: Source, p: Sequence[float], count: int, buckets: DataFrame | None = None) -> float | None:
    """The least radius within which whole buckets hold ``count`` objects; None if the scan had better read everything."""
    lo, hi = s.directory.region(s.tight)
    own = s.directory.buckets if buckets is None else buckets
    radius = radius_for(own, p, count, lo, hi)
    if radius is None or opened_share(s.directory.buckets, p, radius, lo, hi) > MOST_OPENED:
        return None
    return radius


def _probe(s: Source, p: Sequence[float], count: int) -> float | None:
    """The distance of the count-th object among the nearest buckets that hold as many."""
    from ..plans.opening import opening_order
    from ..plans.ranks import running

    lo, hi = s.directory.region(s.tight)
    order = running(opening_order(s.directory.buckets, p, lo, hi), "step", [], {"upto": F.col("n_rows")})
    first = order.where(F.col("upto") - F.col("n_rows") < count).select("bucket_id")
    near = s.data.join(bounded(first, 16), "bucket_id").where(s.spec.usable()).select(s.spec.distance(p).alias("dist")).orderBy("dist").limit(count)
    n, last = near.agg(F.count("*"), F.max("dist")).first()
    return last if n >= count else None


def _wave_radius(s: Source, p: Sequence[float], count: int, where: Column | None, within: Region | None, max_distance: float | None = None) -> float | None:
    """Grow the radius by what the last one let through, until enough rows qualify or all regions that qualify are open."""
    asked = count
    buckets = _opening(s, p, within, max_distance)
    total = buckets.agg(F.sum("n_rows")).first()[0] or 0
    while asked < total:
        radius = _enough(s, p, asked, buckets)
        if radius is None or max_distance is not None and radius >= max_distance:
            return None
        found = candidates(s, p, where, within, radius).count()
        if found >= count:
            return radius
        asked = int(max(GROWTH * asked, asked * min(1000.0, 1.5 * count / max(found, 0.5))))
    return None


def closest(src, p: Sequence[float], *, spec: Spec | None = None, where: Column | str | None = None, within: Region | None = None) -> DataFrame:
    """All qualifying rows at the least distance, with ``dist``."""
    s = source(src, spec)
    where, radius = _where(where), None
    if s.directory is not None:
        radius = _enough(s, p, 1) if where is None and within is None else _wave_radius(s, p, 1, where, within)
    rows = candidates(s, p, where, within, radius)
    least = rows.agg(F.min("dist").alias("_least"))
    return rows.join(F.broadcast(least), F.col("dist") == F.col("_least")).drop("_least")


@dataclass
class ScanCursor:
    """A scan that is read ring by ring; each ring is one job that starts only when it is asked for."""

    src: Source
    p: Sequence[float]
    where: Column | None = None
    within: Region | None = None
    first: int = 64
    rings_read: int = 0
    rows_read: int = 0
    stopped: bool = False

    def radii(self) -> Iterator[float | None]:
        """Outer radii of the rings; the last one is open."""
        asked = self.first
        total = self.src.directory.buckets.agg(F.sum("n_rows")).first()[0] or 0
        lo, hi = self.src.directory.region(self.src.tight)
        while asked < total:
            radius = radius_for(self.src.directory.buckets, self.p, asked, lo, hi)
            if radius is None:
                break
            yield radius
            asked = int(asked * GROWTH) + 1
        yield None

    def rings(self) -> Iterator[DataFrame]:
        """Each ring's rows in order, as a DataFrame."""
        below = -1.0
        for radius in self.radii():
            if self.stopped:
                return
            rows = candidates(self.src, self.p, self.where, self.within, radius).where(F.col("dist") > F.lit(below))
            self.rings_read += 1
            yield rows.orderBy("dist", self.src.spec.id)
            if radius is None:
                return
            below = radius

    def __iter__(self) -> Iterator:
        for ring in self.rings():
            for row in ring.toLocalIterator():
                if self.stopped:
                    return
                self.rows_read += 1
                yield row

    def stop(self) -> None:
        self.stopped = True

    def cost(self) -> dict[str, int]:
        return {"rings": self.rings_read, "rows": self.rows_read}


def open_cursor(directory: SplitDirectory, p: Sequence[float], *, where: Column | str | None = None, within: Region | None = None, first: int = 64) -> ScanCursor:
    return ScanCursor(source(directory), p, _where(where), within, first)


def explain_scan(src, p: Sequence[float], *, spec: Spec | None = None, max_objects: int | None = None, **options) -> str:
    """The chosen radius and share of opened regions, and Spark's plan."""
    s = source(src, spec)
    lines = []
    if s.directory is not None and max_objects is not None:
        lo, hi = s.directory.region(s.tight)
        radius = radius_for(s.directory.buckets, p, max_objects, lo, hi)
        share = None if radius is None else opened_share(s.directory.buckets, p, radius, lo, hi)
        lines.append(f"radius {radius}, share of regions opened {share}" + ("; reads everything" if share is None or share > MOST_OPENED else ""))
    df = distance_scan(s, p, max_objects=max_objects, **options)
    return "\n".join([*lines, df._jdf.queryExecution().executedPlan().toString()])
