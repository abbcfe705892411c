"""What is stored: which columns are the geometric key, and the fixed data space."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .functions.geometry import edges, euclid, holds, maxdist, mindist, multipoint_distance, polygon_distance, polyline_distance, vector_euclid
from .functions.regions import Region


@dataclass(frozen=True)
class PointSpec:
    """Points: ``coords`` inside the closed box ``lo`` .. ``hi`` (literals, never the data's own bounds)."""

    id: str
    coords: tuple[str, ...]
    lo: tuple[float, ...] = ()
    hi: tuple[float, ...] = ()

    def __post_init__(self) -> None:
        k = len(self.coords)
        object.__setattr__(self, "lo", tuple(self.lo) or (0.0,) * k)
        object.__setattr__(self, "hi", tuple(self.hi) or (1.0,) * k)

    @property
    def k(self) -> int:
        return len(self.coords)

    def distance(self, p: Sequence[float]) -> Column:
        return euclid(self.coords, p)

    def usable(self) -> Column:
        """Neither null nor NaN in any coordinate."""
        return reduce(lambda a, b: a & b, [F.col(c).isNotNull() & ~F.isnan(F.col(c).cast("double")) for c in self.coords])

    def window(self, p: Sequence[float], radius: float) -> Column:
        """A box around the ball, as comparisons that reach the scan's statistics."""
        return reduce(lambda a, b: a & b, [F.col(c).between(float(v) - radius, float(v) + radius) for c, v in zip(self.coords, p)])

    def unit(self) -> list[Column]:
        return [(F.col(c) - F.lit(float(a))) / F.lit(float(b - a)) if (a, b) != (0.0, 1.0) else F.col(c) for c, a, b in zip(self.coords, self.lo, self.hi)]


@dataclass(frozen=True)
class IntervalSpec:
    """Closed axis-parallel boxes: lower and upper bound columns of each dimension."""

    id: str
    lo: tuple[str, ...]
    hi: tuple[str, ...]

    @property
    def k(self) -> int:
        return len(self.lo)

    def distance(self, p: Sequence[float]) -> Column:
        return mindist(self.lo, self.hi, p)

    def usable(self) -> Column:
        return reduce(lambda a, b: a & b, [F.col(c).isNotNull() & ~F.isnan(F.col(c).cast("double")) for c in (*self.lo, *self.hi)])

    def window(self, p: Sequence[float], radius: float) -> Column:
        return reduce(lambda a, b: a & b, [(F.col(a) <= float(v) + radius) & (F.col(b) >= float(v) - radius) for a, b, v in zip(self.lo, self.hi, p)])


@dataclass(frozen=True)
class ShapeSpec:
    """Shapes of array<struct<x, y>> with a bounding box; the box prunes, the shape's own distance orders.

    kind: ``multipoint``; ``polyline`` through the points in order; ``polygon``, the ring of the points in order with what is inside by the
    even-odd rule (distance 0 there).
    """

    id: str
    parts: str
    kind: str = "multipoint"
    lo: tuple[str, ...] = ("x_lo", "y_lo")
    hi: tuple[str, ...] = ("x_hi", "y_hi")

    def distance(self, p: Sequence[float]) -> Column:
        return {"multipoint": multipoint_distance, "polyline": polyline_distance, "polygon": polygon_distance}[self.kind](F.col(self.parts), p)

    def inside(self, region: Region) -> Column:
        """Whether the shape itself, not only its box, meets a region."""
        parts = F.col(self.parts)
        if self.kind == "multipoint":
            return F.exists(parts, lambda s: region.rows([s["x"], s["y"]]))
        meets = F.exists(edges(parts, self.kind == "polygon"), lambda e: region.segments([e["ax"], e["ay"]], [e["bx"], e["by"]]))
        # a region inside a polygon meets no edge of it
        return meets | holds(parts, region.witness()) if self.kind == "polygon" else meets

    def usable(self) -> Column:
        """At least one point, and no coordinate that is null or NaN."""
        bad = lambda v: v.isNull() | F.isnan(v)
        return F.coalesce((F.size(self.parts) > 0) & ~F.exists(F.col(self.parts), lambda s: s.isNull() | bad(s["x"].cast("double")) | bad(s["y"].cast("double"))), F.lit(False))

    def window(self, p: Sequence[float], radius: float) -> Column:
        return IntervalSpec(self.id, self.lo, self.hi).window(p, radius)


@dataclass(frozen=True)
class VectorSpec:
    """Array columns of many dimensions; no directory prunes these."""

    id: str
    column: str
    size: int | None = None

    def distance(self, p: Sequence[float]) -> Column:
        return vector_euclid(F.col(self.column), p)

    def usable(self) -> Column:
        """Not null, without null or NaN elements, and of the given size (if any; scans take the query point's)."""
        v = F.col(self.column)
        whole = v.isNotNull() & ~F.exists(v, lambda x: x.isNull() | F.isnan(x.cast("double")))
        return F.coalesce(whole if self.size is None else whole & (F.size(v) == self.size), F.lit(False))

    def window(self, p, radius) -> Column:
        return F.lit(True)


def to_center_half(df: DataFrame, spec: IntervalSpec) -> DataFrame:
    """Each box as a point of 2k dimensions: center0, half0, center1, half1, ..."""
    return df.withColumns(
        {f"center{d}": (F.col(a) + F.col(b)) / 2.0 for d, (a, b) in enumerate(zip(spec.lo, spec.hi))}
        | {f"half{d}": (F.col(b) - F.col(a)) / 2.0 for d, (a, b) in enumerate(zip(spec.lo, spec.hi))}
    )


def from_center_half(df: DataFrame, k: int) -> DataFrame:
    """The boxes back: back_lo0, back_hi0, ..."""
    return df.withColumns({f"back_lo{d}": F.col(f"center{d}") - F.col(f"half{d}") for d in range(k)} | {f"back_hi{d}": F.col(f"center{d}") + F.col(f"half{d}") for d in range(k)})


def back_project(df: DataFrame, k: int, lo: str = "image_lo", hi: str = "image_hi") -> DataFrame:
    """k-dimensional regions space_lo0, space_hi0, ... that hold every box whose image is in the 2k-dimensional
    region of the array columns ``lo`` and ``hi`` (center and half in turn): centers widened by the greatest half extension."""
    return df.withColumns(
        {f"space_lo{d}": F.col(lo)[2 * d] - F.col(hi)[2 * d + 1] for d in range(k)} | {f"space_hi{d}": F.col(hi)[2 * d] + F.col(hi)[2 * d + 1] for d in range(k)}
    )


__all__ = ["IntervalSpec", "PointSpec", "ShapeSpec", "VectorSpec", "back_project", "from_center_half", "maxdist", "to_center_half"]
