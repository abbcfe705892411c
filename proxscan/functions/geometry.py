"""Distances of points, boxes and vectors as columns.

All are built-in expressions in one fixed order of operations, so that a box's least distance is
never above, and its greatest never below, the distance of a point inside, in floating point too.
"""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F


def _sum(parts: Sequence[Column]) -> Column:
    return reduce(lambda a, b: a + b, parts)


def _col(c: str | Column) -> Column:
    return F.col(c) if isinstance(c, str) else c


def _lit(v: float | Column) -> Column:
    return v if isinstance(v, Column) else F.lit(float(v))


def euclid2(coords: Sequence[str | Column], p: Sequence[float | Column]) -> Column:
    """Squared Euclidean distance."""
    gaps = [_col(c) - _lit(v) for c, v in zip(coords, p)]
    return _sum([g * g for g in gaps])


def euclid(coords: Sequence[str | Column], p: Sequence[float | Column]) -> Column:
    return F.sqrt(euclid2(coords, p))


def l1(coords, p) -> Column:
    return _sum([F.abs(_col(c) - _lit(v)) for c, v in zip(coords, p)])


def linf(coords, p) -> Column:
    gaps = [F.abs(_col(c) - _lit(v)) for c, v in zip(coords, p)]
    return F.greatest(*gaps) if len(gaps) > 1 else gaps[0]


def weighted(coords, p, weights: Sequence[float]) -> Column:
    gaps = [_col(c) - _lit(v) for c, v in zip(coords, p)]
    return F.sqrt(_sum([F.lit(float(w)) * g * g for g, w in zip(gaps, weights)]))


def haversine(lat: str | Column, lon: str | Column, at: tuple[float, float], radius: float = 6371.0) -> Column:
    """Great-circle distance; degrees in, units of ``radius`` out."""
    a, b = F.radians(_col(lat)), F.radians(_lit(at[0]))
    s, t = F.sin((a - b) / 2.0), F.sin((F.radians(_col(lon)) - F.radians(_lit(at[1]))) / 2.0)
    return 2.0 * radius * F.asin(F.least(F.lit(1.0), F.sqrt(s * s + F.cos(a) * F.cos(b) * t * t)))


def box_gaps(lo: Sequence[str | Column], hi: Sequence[str | Column], p: Sequence[float | Column]) -> list[Column]:
    return [F.greatest(_col(a) - _lit(v), _lit(v) - _col(b), F.lit(0.0)) for a, b, v in zip(lo, hi, p)]


def mindist(lo, hi, p) -> Column:
    """Distance of a point to the nearest point of a box; 0 inside."""
    return F.sqrt(_sum([g * g for g in box_gaps(lo, hi, p)]))


def maxdist(lo, hi, p) -> Column:
    """Distance of a point to the farthest corner of a box."""
    far = [F.greatest(F.abs(_lit(v) - _col(a)), F.abs(_lit(v) - _col(b))) for a, b, v in zip(lo, hi, p)]
    return F.sqrt(_sum([g * g for g in far]))


def vector_euclid(v: Column, q: Sequence[float]) -> Column:
    """Euclidean distance of array columns of any length."""
    at = F.array(*[F.lit(float(x)) for x in q])
    return F.sqrt(F.aggregate(F.zip_with(v, at, lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda s, x: s + x))


def vector_dot(v: Column, q: Sequence[float]) -> Column:
    at = F.array(*[F.lit(float(x)) for x in q])
    return F.aggregate(F.zip_with(v, at, lambda a, b: a * b), F.lit(0.0), lambda s, x: s + x)


def segment_distance(ax: Column, ay: Column, bx: Column, by: Column, p: Sequence[float]) -> Column:
    """Distance of a point to a line segment (a segment of no length is its point)."""
    ux, uy, wx, wy = bx - ax, by - ay, F.lit(float(p[0])) - ax, F.lit(float(p[1])) - ay
    n = ux * ux + uy * uy
    t = F.when(n > 0, F.greatest(F.lit(0.0), F.least(F.lit(1.0), (wx * ux + wy * uy) / n))).otherwise(F.lit(0.0))
    gx, gy = wx - t * ux, wy - t * uy
    return F.sqrt(gx * gx + gy * gy)


def multipoint_distance(parts: Column, p: Sequence[float]) -> Column:
    """Least distance of a point to the points of array<struct<x, y>>."""
    return F.array_min(F.transform(parts, lambda s: euclid([s["x"], s["y"]], p)))


def edges(parts: Column, closed: bool = False) -> Column:
    """Segments between consecutive points of array<struct<x, y>> as structs ax, ay, bx, by; ``closed``: and from the last to the first. One point: a segment of no length."""
    n = F.size(parts)
    firsts = parts if closed else F.when(n > 1, F.slice(parts, F.lit(1), F.greatest(n - 1, F.lit(0)))).otherwise(parts)
    rest = F.when(n > 1, F.slice(parts, F.lit(2), F.greatest(n - 1, F.lit(0)))).otherwise(parts)
    lasts = F.when(n > 1, F.concat(rest, F.slice(parts, F.lit(1), F.lit(1)))).otherwise(parts) if closed else rest
    return F.zip_with(firsts, lasts, lambda a, b: F.struct(a["x"].alias("ax"), a["y"].alias("ay"), b["x"].alias("bx"), b["y"].alias("by")))


def polyline_distance(parts: Column, p: Sequence[float]) -> Column:
    """Least distance of a point to the segments between consecutive points; one point: its distance."""
    return F.array_min(F.transform(edges(parts), lambda e: segment_distance(e["ax"], e["ay"], e["bx"], e["by"], p)))


def holds(parts: Column, p: Sequence[float]) -> Column:
    """Whether the ring of the points holds a point: a ray to the right crosses its edges an odd number of times."""
    x, y = F.lit(float(p[0])), F.lit(float(p[1]))

    def crossed(e: Column) -> Column:
        spans = (e["ay"] > y) != (e["by"] > y)
        return spans & (x < F.coalesce(F.try_divide((e["bx"] - e["ax"]) * (y - e["ay"]), e["by"] - e["ay"]) + e["ax"], F.lit(float("-inf"))))

    return F.size(F.filter(edges(parts, True), crossed)) % 2 == 1


def polygon_distance(parts: Column, p: Sequence[float]) -> Column:
    """0 inside the ring of the points, else the least distance to its edges."""
    ring = F.array_min(F.transform(edges(parts, True), lambda e: segment_distance(e["ax"], e["ay"], e["bx"], e["by"], p)))
    return F.when(holds(parts, p), F.lit(0.0)).otherwise(ring)


def published(dist: Column) -> Column:
    """A distance in whole millionths, for results that must be equal between engines."""
    return F.floor(dist * 1000000.0).cast("bigint")
