"""Query regions: exact tests of points, of closed boxes and of line segments.

A box test is exact, so it serves as the test of a stored box and for pruning alike; ``bounds`` is a box around the region for
comparisons that reach a scan's statistics.
"""

from __future__ import annotations

import math
from collections.abc import Sequence
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

from .geometry import euclid, mindist, segment_distance

Coord = str | Column


def _all(tests: Sequence[Column]) -> Column:
    return reduce(lambda a, b: a & b, tests)


def _any(tests: Sequence[Column]) -> Column:
    return reduce(lambda a, b: a | b, tests)


def _c(x: Coord) -> Column:
    return F.col(x) if isinstance(x, str) else x


def _l(v: float) -> Column:
    return F.lit(float(v))


def _slabs(lo: Sequence[Column], hi: Sequence[Column], start: Sequence[Column], step: Sequence[Column]) -> tuple[Column, Column, Column]:
    """Of the line start + t * step: the least and the greatest t inside the box, and whether those dimensions in which it doesn't move allow it.

    Where a step is 0 its dimension sets no bound to t."""
    enter, leave, level = [], [], []
    for a, b, s, d in zip(lo, hi, start, step):
        t, u = F.try_divide(a - s, d), F.try_divide(b - s, d)  # null if d is 0
        enter.append(F.coalesce(F.least(t, u), _l(-math.inf)))
        leave.append(F.coalesce(F.greatest(t, u), _l(math.inf)))
        level.append((d != _l(0.0)) | ((a <= s) & (s <= b)))
    one = lambda f, xs: f(*xs) if len(xs) > 1 else xs[0]
    return one(F.greatest, enter), one(F.least, leave), _all(level)


class Region:
    def rows(self, coords: Sequence[Coord]) -> Column:
        """Whether a point is inside."""
        raise NotImplementedError

    def boxes(self, lo: Sequence[Coord], hi: Sequence[Coord]) -> Column:
        """Whether a closed box meets the region."""
        raise NotImplementedError

    def segments(self, a: Sequence[Column], b: Sequence[Column]) -> Column:
        """Whether the segment from a to b (two dimensions) meets the region."""
        raise NotImplementedError

    def bounds(self) -> tuple[tuple[float, ...], tuple[float, ...]] | None:
        """A box around the region; None if it is unbounded."""
        return None

    def witness(self) -> tuple[float, ...]:
        """Some point of the region."""
        raise NotImplementedError


@dataclass(frozen=True)
class Rect(Region):
    """Closed axis-parallel box."""

    lo: tuple[float, ...]
    hi: tuple[float, ...]

    def rows(self, coords):
        return _all([_c(c).between(a, b) for c, a, b in zip(coords, self.lo, self.hi)])

    def boxes(self, lo, hi):
        return _all([(_c(a) <= F.lit(v)) & (_c(b) >= F.lit(u)) for a, b, u, v in zip(lo, hi, self.lo, self.hi)])

    def segments(self, a, b):
        enter, leave, level = _slabs([_l(v) for v in self.lo], [_l(v) for v in self.hi], a, [y - x for x, y in zip(a, b)])
        return level & (F.greatest(enter, _l(0.0)) <= F.least(leave, _l(1.0)))

    def bounds(self):
        return self.lo, self.hi

    def witness(self):
        return self.lo


@dataclass(frozen=True)
class Ball(Region):
    """Closed ball."""

    center: tuple[float, ...]
    radius: float

    def rows(self, coords):
        return euclid(coords, self.center) <= F.lit(self.radius)

    def boxes(self, lo, hi):
        return mindist(lo, hi, self.center) <= F.lit(self.radius)

    def segments(self, a, b):
        return segment_distance(*a, *b, self.center) <= F.lit(self.radius)

    def bounds(self):
        return tuple(c - self.radius for c in self.center), tuple(c + self.radius for c in self.center)

    def witness(self):
        return self.center


@dataclass(frozen=True)
class Polygon(Region):
    """Simple polygon in two dimensions; a point is inside if a ray to the right crosses its edges an odd number of times."""

    vertices: tuple[tuple[float, float], ...]

    def _edges(self):
        return zip(self.vertices, self.vertices[1:] + self.vertices[:1])

    def rows(self, coords):
        x, y = _c(coords[0]), _c(coords[1])
        crossed = F.lit(0)
        for (ax, ay), (bx, by) in self._edges():
            if ay == by:
                continue
            spans = (_l(ay) > y) != (_l(by) > y)
            at = _l(bx - ax) * (y - _l(ay)) / _l(by - ay) + _l(ax)
            crossed = crossed + F.when(spans & (x < at), 1).otherwise(0)
        return crossed % 2 == 1

    def boxes(self, lo, hi):
        """An edge meets the box, or the box lies inside altogether."""
        lo, hi = [_c(x) for x in lo], [_c(x) for x in hi]
        tests = [self.rows(lo)]
        for (ax, ay), (bx, by) in self._edges():
            enter, leave, level = _slabs(lo, hi, [_l(ax), _l(ay)], [_l(bx - ax), _l(by - ay)])
            tests.append(level & (F.greatest(enter, _l(0.0)) <= F.least(leave, _l(1.0))))
        return _any(tests)

    def segments(self, a, b):
        """An end is inside, or an edge is crossed or touched."""
        side = lambda px, py, qx, qy, x, y: F.signum((qx - px) * (y - py) - (qy - py) * (x - px))
        tests = [self.rows(a)]
        for (ux, uy), (vx, vy) in self._edges():
            ends = [_l(ux), _l(uy), _l(vx), _l(vy)]
            across = side(*ends, *a) * side(*ends, *b) <= 0
            along = side(*a, *b, *ends[:2]) * side(*a, *b, *ends[2:]) <= 0
            near = _all([(F.least(p, q) <= _l(max(u, v))) & (F.greatest(p, q) >= _l(min(u, v))) for p, q, u, v in zip(a, b, (ux, uy), (vx, vy))])
            tests.append(across & along & near)
        return _any(tests)

    def bounds(self):
        xs, ys = zip(*self.vertices)
        return (min(xs), min(ys)), (max(xs), max(ys))

    def witness(self):
        return self.vertices[0]


@dataclass(frozen=True)
class Sector(Region):
    """Points seen from ``apex`` in directions from angle ``start`` to ``stop`` (degrees, counter-clockwise, at most 180 apart), within ``radius`` if given."""

    apex: tuple[float, float]
    start: float
    stop: float
    radius: float | None = None

    def _sides(self) -> list[tuple[float, float]]:
        """Inner normals (a, b) of the two edges: a * dx + b * dy >= 0 inside."""
        u, v = math.radians(self.start), math.radians(self.stop)
        return [(-math.sin(u), math.cos(u)), (math.sin(v), -math.cos(v))]

    def _within(self, x: Column, y: Column) -> Column:
        """Whether a point is between the two edges, however far."""
        dx, dy = x - _l(self.apex[0]), y - _l(self.apex[1])
        return _all([_l(a) * dx + _l(b) * dy >= _l(0.0) for a, b in self._sides()])

    def _rays(self) -> list[tuple[float, float]]:
        return [(math.cos(math.radians(t)), math.sin(math.radians(t))) for t in (self.start, self.stop)]

    def rows(self, coords):
        x, y = _c(coords[0]), _c(coords[1])
        test = self._within(x, y)
        return test if self.radius is None else test & (euclid([x, y], self.apex) <= _l(self.radius))

    def boxes(self, lo, hi):
        """The nearest point of box and sector's angle together is the box's nearest point to the apex, if that is between the
        edges, and else where one of the two edges enters the box."""
        lo, hi = [_c(x) for x in lo], [_c(x) for x in hi]
        reach = _l(math.inf if self.radius is None else self.radius)
        near = [F.greatest(a, F.least(b, _l(v))) for a, b, v in zip(lo, hi, self.apex)]
        tests = [self._within(*near) & (mindist(lo, hi, self.apex) <= reach)]
        for ray in self._rays():
            enter, leave, level = _slabs(lo, hi, [_l(v) for v in self.apex], [_l(v) for v in ray])
            first = F.greatest(enter, _l(0.0))
            tests.append(level & (first <= leave) & (first <= reach))
        return _any(tests)

    def segments(self, a, b):
        """The part of the segment between the edges is near enough to the apex."""
        first, last, level = [_l(0.0)], [_l(1.0)], []
        for u, v in self._sides():
            f = _l(u) * (a[0] - _l(self.apex[0])) + _l(v) * (a[1] - _l(self.apex[1]))
            g = _l(u) * (b[0] - a[0]) + _l(v) * (b[1] - a[1])
            t = F.try_divide(-f, g)
            first.append(F.when(g > 0, t).otherwise(_l(0.0)))
            last.append(F.when(g < 0, t).otherwise(_l(1.0)))
            level.append((g != _l(0.0)) | (f >= _l(0.0)))
        t, u = F.greatest(*first), F.least(*last)
        test = _all(level) & (t <= u)
        if self.radius is None:
            return test
        at = lambda w: [p + w * (q - p) for p, q in zip(a, b)]
        return test & (segment_distance(*at(t), *at(u), self.apex) <= _l(self.radius))

    def bounds(self):
        return None if self.radius is None else (tuple(v - self.radius for v in self.apex), tuple(v + self.radius for v in self.apex))

    def witness(self):
        return self.apex


@dataclass(frozen=True)
class Ray(Region):
    """Half-line from ``origin`` along ``direction``; meant for boxes, a point is inside only if exactly on it."""

    origin: tuple[float, ...]
    direction: tuple[float, ...]

    def boxes(self, lo, hi):
        enter, leave, level = [F.lit(0.0)], [], []
        for a, b, o, d in zip(lo, hi, self.origin, self.direction):
            if d == 0:
                level.append((_c(a) <= _l(o)) & (_c(b) >= _l(o)))
                continue
            near, far = (_c(a), _c(b)) if d > 0 else (_c(b), _c(a))
            enter.append((near - _l(o)) / _l(d))
            leave.append((far - _l(o)) / _l(d))
        hit = F.greatest(*enter) <= (F.least(*leave) if len(leave) > 1 else leave[0])
        return _all([hit, *level])

    def rows(self, coords):
        return self.boxes(coords, coords)

    def segments(self, a, b):
        """The ends are not on one side of the ray's line, and the crossing is not behind the origin (a segment along the line: neither end is the nearer one behind)."""
        (ox, oy), (dx, dy) = self.origin, self.direction
        side = [_l(dx) * (p[1] - _l(oy)) - _l(dy) * (p[0] - _l(ox)) for p in (a, b)]
        along = [_l(dx) * (p[0] - _l(ox)) + _l(dy) * (p[1] - _l(oy)) for p in (a, b)]
        t = F.try_divide(side[0], side[0] - side[1])
        crossing = F.when(t.isNull(), F.greatest(*along)).otherwise(along[0] + t * (along[1] - along[0]))
        return (side[0] * side[1] <= 0) & (crossing >= 0)

    def witness(self):
        return self.origin
