"""Boxes and shapes: encodings, regions, scans by box distance and by the shape's own distance."""

from __future__ import annotations

from functools import partial

from pyspark.sql import functions as F

from ..functions import geometry as g
from ..functions.regions import Polygon, Rect, Sector
from ..objects import IntervalSpec, ShapeSpec, from_center_half, to_center_half
from ..operators.scan import distance_scan, source
from ..plans.directory import interval_directory, packed_boxes, region_codes
from ..plans.opening import radius_for
from ..sources import inputs as i
from . import duck as d
from . import query
from .scans import BOX_DIST, BOXES, P, _out, _polygon_sql


def _u(*columns):
    return [g.published(F.col(c)).alias(f"{c}_u") for c in columns]


@query(f"SELECT id, {', '.join(d.pub(e) + f' AS {n}_u' for n, e in (('center0', '(lo0 + hi0) / 2'), ('half0', '(hi0 - lo0) / 2'), ('center1', '(lo1 + hi1) / 2'), ('half1', '(hi1 - lo1) / 2')))}, true AS same FROM {d.boxes()}")
def center_half_roundtrip(spark, sf_dir):
    df = from_center_half(to_center_half(i.uniform_boxes(spark, sf_dir), BOXES), 2)
    same = (F.abs(F.col("back_lo0") - F.col("lo0")) < 1e-12) & (F.abs(F.col("back_hi1") - F.col("hi1")) < 1e-12)
    return df.select("id", *_u("center0", "half0", "center1", "half1"), same.alias("same"))


# --- one level of the interval directory, in SQL: the cheaper of the two cuts, by the summed area of the sons' tight regions
_SIDE = "(max(hi0) FILTER ({0}) - min(lo0) FILTER ({0})) * (max(hi1) FILTER ({0}) - min(lo1) FILTER ({0}))"
_SONS = f"""b AS MATERIALIZED (SELECT *, (lo0 + hi0) / 2 AS c0, (hi0 - lo0) / 2 AS h0, (lo1 + hi1) / 2 AS c1, (hi1 - lo1) / 2 AS h1 FROM {d.boxes()}),
m AS (SELECT *, avg(h0) OVER () AS mean, max(h0) OVER () AS top0, max(h1) OVER () AS top1 FROM b),
pick AS (SELECT {_SIDE.format('c0 <= 0.5')} + {_SIDE.format('c0 > 0.5')} <= {_SIDE.format('h0 <= mean')} + {_SIDE.format('h0 > mean')} AS use_c FROM m),
side AS (SELECT m.*, use_c, CASE WHEN use_c THEN c0 <= 0.5 ELSE h0 <= mean END AS l FROM m, pick),
sons AS (SELECT CASE WHEN l THEN 2 ELSE 3 END AS bucket_id, count(*) AS n_rows, min(lo0) AS tight_lo0, max(hi0) AS tight_hi0, min(lo1) AS tight_lo1, max(hi1) AS tight_hi1,
  min(least(c0, CASE WHEN use_c AND NOT l THEN 0.5 ELSE 0 END)) - max(CASE WHEN NOT use_c AND l THEN mean ELSE top0 END) AS lo0, max(greatest(c0, CASE WHEN use_c AND l THEN 0.5 ELSE 1 END)) + max(CASE WHEN NOT use_c AND l THEN mean ELSE top0 END) AS hi0,
  min(least(c1, 0)) - max(top1) AS lo1, max(greatest(c1, 1)) + max(top1) AS hi1 FROM side GROUP BY ALL)"""


def _sons(spark, sf_dir):
    """The root's two sons in the directory of all boxes, each taken as a bucket."""
    return interval_directory(i.uniform_boxes(spark, sf_dir), BOXES, 10, max_levels=1)


def _us(*columns):
    return ", ".join(f"{d.pub(c)} AS {c}_u" for c in columns)


@query(f"WITH {_SONS} SELECT bucket_id, CAST(n_rows AS BIGINT) AS n_rows FROM sons")
def interval_split_level0(spark, sf_dir):
    """How the interval rule parts all boxes at the root."""
    return _sons(spark, sf_dir).buckets.select("bucket_id", "n_rows")


@query(f"WITH {_SONS} SELECT bucket_id, {_us('lo0', 'hi0', 'lo1', 'hi1')} FROM sons")
def back_project_regions(spark, sf_dir):
    """Regions in space of the directory's regions of images: centers, widened by the greatest half extension."""
    return _sons(spark, sf_dir).buckets.select("bucket_id", *_u("lo0", "hi0", "lo1", "hi1"))


@query(f"WITH {_SONS} SELECT bucket_id, {_us('tight_lo0', 'tight_hi0', 'tight_lo1', 'tight_hi1')} FROM sons")
def tight_regions(spark, sf_dir):
    return _sons(spark, sf_dir).buckets.select("bucket_id", *_u("tight_lo0", "tight_hi0", "tight_lo1", "tight_hi1"))


@query(f"WITH {_SONS} SELECT bucket_id, " + ", ".join(f"CAST(floor((tight_lo{x} - lo{x}) / (hi{x} - lo{x}) * 255) AS BIGINT) AS code_lo{x}, CAST(ceil((tight_hi{x} - lo{x}) / (hi{x} - lo{x}) * 255) AS BIGINT) AS code_hi{x}" for x in (0, 1)) + " FROM sons")
def region_code(spark, sf_dir):
    """Tight regions as 8-bit steps of the computed region, rounded outwards."""
    return region_codes(_sons(spark, sf_dir)).select("bucket_id", "code_lo0", "code_hi0", "code_lo1", "code_hi1")


_TRIANGLE = ((0.1, 0.1), (0.9, 0.2), (0.4, 0.8))


def _clip_sql(lo, hi, start, step) -> tuple[str, str, str]:
    """Least and greatest t of start + t * step inside a box, and the test of dimensions without a step (literals)."""
    enter, leave, level = [], [], []
    for a, b, s, v in zip(lo, hi, start, step):
        if v == 0:
            level.append(f"{a} <= {d.d(s)} AND {d.d(s)} <= {b}")
            continue
        t, u = f"({a} - {d.d(s)}) / {d.d(v)}", f"({b} - {d.d(s)}) / {d.d(v)}"
        enter.append(f"least({t}, {u})")
        leave.append(f"greatest({t}, {u})")
    return ", ".join(enter), ", ".join(leave), " AND ".join(level) or "true"


def _polygon_boxes_sql(vertices, lo, hi) -> str:
    tests = [_polygon_sql(vertices).replace("> y", f"> {lo[1]}").replace("x <", f"{lo[0]} <").replace("(y -", f"({lo[1]} -")]
    for (ax, ay), (bx, by) in zip(vertices, vertices[1:] + vertices[:1]):
        enter, leave, level = _clip_sql(lo, hi, (ax, ay), (bx - ax, by - ay))
        tests.append(f"({level} AND greatest({enter}, 0::DOUBLE) <= least({leave}, 1::DOUBLE))")
    return "(" + " OR ".join(f"({t})" for t in tests) + ")"


_LO, _HI = ("lo0", "lo1"), ("hi0", "hi1")


@query(d.ranked(d.SPANS, d.mindist(_LO, _HI, (0.5, 0.5)), "id", where=_polygon_boxes_sql(_TRIANGLE, _LO, _HI)))
def scan_boxes_polygon(spark, sf_dir):
    """Boxes that meet a polygon, not only the box around it."""
    return _out(distance_scan(i.order_spans(spark, sf_dir), (0.5, 0.5), spec=BOXES, within=Polygon(_TRIANGLE)), "id")


_SECTOR = Sector(P, 10.0, 75.0, 0.4)


def _sector_boxes_sql(sector: Sector, lo, hi) -> str:
    near = [f"greatest({a}, least({b}, {d.d(v)}))" for a, b, v in zip(lo, hi, sector.apex)]
    between = " AND ".join(f"{d.d(a)} * ({near[0]} - {d.d(sector.apex[0])}) + {d.d(b)} * ({near[1]} - {d.d(sector.apex[1])}) >= 0" for a, b in sector._sides())
    tests = [f"{between} AND {d.mindist(lo, hi, sector.apex)} <= {d.d(sector.radius)}"]
    for ray in sector._rays():
        enter, leave, _ = _clip_sql(lo, hi, sector.apex, ray)
        tests.append(f"greatest({enter}, 0::DOUBLE) <= least({leave}) AND greatest({enter}, 0::DOUBLE) <= {d.d(sector.radius)}")
    return "(" + " OR ".join(f"({t})" for t in tests) + ")"


@query(d.ranked(d.boxes(), BOX_DIST, "id", where=_sector_boxes_sql(_SECTOR, _LO, _HI)))
def scan_boxes_sector(spark, sf_dir):
    return _out(distance_scan(i.uniform_boxes(spark, sf_dir), P, spec=BOXES, within=_SECTOR), "id")


_RECT = ((0.1, 0.3), (0.35, 0.6))


@query(f"""SELECT id, {d.pub('dist')} AS dist_u, row_number() OVER (ORDER BY dist, id) AS scan_rank FROM (SELECT id, min({d.euclid(('x', 'y'), (0.5, 0.5))}) AS dist FROM {d.SHAPE_POINTS}
GROUP BY id HAVING bool_or(x BETWEEN 0.1 AND 0.35 AND y BETWEEN 0.3 AND 0.6))""")
def scan_shapes_rect(spark, sf_dir):
    """Shapes of which a point, not only the box around all, is in a rectangle."""
    return _out(distance_scan(i.order_shapes(spark, sf_dir), AT, spec=ShapeSpec("id", "parts"), within=Rect(*_RECT)), "id")


BOX_FIRST = d.ranked(d.boxes(), BOX_DIST, "id", limit=256)


@query(BOX_FIRST)
def scan_boxes(spark, sf_dir):
    return _out(distance_scan(i.uniform_boxes(spark, sf_dir), P, spec=BOXES, max_objects=256), "id")


@query(BOX_FIRST)
def scan_boxes_indexed(spark, sf_dir):
    made = interval_directory(i.uniform_boxes(spark, sf_dir), BOXES, 50)
    radius = radius_for(made.buckets, P, 256, ["tight_lo0", "tight_lo1"], ["tight_hi0", "tight_hi1"])
    return _out(distance_scan(made.data, P, spec=BOXES, max_distance=radius, max_objects=256), "id")


@query(BOX_FIRST)
def scan_packed_boxes(spark, sf_dir):
    boxes = i.uniform_boxes(spark, sf_dir)
    radius = radius_for(packed_boxes(boxes, BOXES, 50), P, 256, ["tight_lo0", "tight_lo1"], ["tight_hi0", "tight_hi1"])
    return _out(distance_scan(boxes, P, spec=BOXES, max_distance=radius, max_objects=256), "id")


def _spans(spark, sf_dir, k):
    spec = IntervalSpec("id", tuple(f"lo{x}" for x in range(k)), tuple(f"hi{x}" for x in range(k)))
    return _out(distance_scan(i.order_spans(spark, sf_dir), (0.5,) * k, spec=spec, max_objects=200, max_distance=0.5), "id")


for _k in (1, 2, 3):
    _dist = d.mindist([f"lo{x}" for x in range(_k)], [f"hi{x}" for x in range(_k)], (0.5,) * _k)
    query(d.ranked(d.SPANS, _dist, "id", where=f"{_dist} <= {d.d(0.5)}", limit=200), f"scan_spans_k{_k}")(partial(_spans, k=_k))

AT = (0.5, 0.5)


@query(f"SELECT id, {d.pub('dist')} AS dist_u, row_number() OVER (ORDER BY dist, id) AS scan_rank FROM (SELECT id, min({d.euclid(('x', 'y'), AT)}) AS dist FROM {d.SHAPE_POINTS} GROUP BY id ORDER BY dist, id LIMIT 200)")
def scan_multipoint(spark, sf_dir):
    return _out(distance_scan(i.order_shapes(spark, sf_dir), AT, spec=ShapeSpec("id", "parts"), max_objects=200), "id")


_W = f"(({d.d(0.5)} - x) * (bx - x) + ({d.d(0.5)} - y) * (by_ - y)) / ((bx - x) * (bx - x) + (by_ - y) * (by_ - y))"
_T = f"CASE WHEN (bx - x) * (bx - x) + (by_ - y) * (by_ - y) > 0 THEN greatest(0::DOUBLE, least(1::DOUBLE, {_W})) ELSE 0::DOUBLE END"


@query(f"""SELECT id, {d.pub('dist')} AS dist_u, row_number() OVER (ORDER BY dist, id) AS scan_rank FROM (SELECT id, min(sqrt(gx * gx + gy * gy)) AS dist FROM
(SELECT id, {d.d(0.5)} - x - t * (bx - x) AS gx, {d.d(0.5)} - y - t * (by_ - y) AS gy FROM (SELECT *, {_T} AS t FROM
(SELECT id, x, y, coalesce(lead(x) OVER w, x) AS bx, coalesce(lead(y) OVER w, y) AS by_, lead(x) OVER w IS NULL AS last, count(*) OVER (PARTITION BY id) AS n FROM {d.SHAPE_POINTS} WINDOW w AS (PARTITION BY id ORDER BY x, y)) WHERE NOT last OR n = 1))
GROUP BY id ORDER BY dist, id LIMIT 200)""")
def scan_polyline(spark, sf_dir):
    return _out(distance_scan(source(i.order_shapes(spark, sf_dir), ShapeSpec("id", "parts", "polyline")), AT, max_objects=200), "id")


_EDGES = f"""(SELECT id, x, y, coalesce(lead(x) OVER w, first_value(x) OVER w) AS bx, coalesce(lead(y) OVER w, first_value(y) OVER w) AS by_ FROM {d.SHAPE_POINTS} WINDOW w AS (PARTITION BY id ORDER BY x, y))"""


@query(f"""SELECT id, {d.pub('dist')} AS dist_u, row_number() OVER (ORDER BY dist, id) AS scan_rank FROM (SELECT id, CASE WHEN sum(crossed) % 2 = 1 THEN 0::DOUBLE ELSE min(sqrt(gx * gx + gy * gy)) END AS dist FROM
(SELECT id, {d.d(0.5)} - x - t * (bx - x) AS gx, {d.d(0.5)} - y - t * (by_ - y) AS gy, CASE WHEN ((y > {d.d(0.5)}) <> (by_ > {d.d(0.5)})) AND {d.d(0.5)} < (bx - x) * ({d.d(0.5)} - y) / (by_ - y) + x THEN 1 ELSE 0 END AS crossed
 FROM (SELECT *, {_T} AS t FROM {_EDGES})) GROUP BY id ORDER BY dist, id LIMIT 200)""")
def scan_polygon_shapes(spark, sf_dir):
    """Rings of points, with distance 0 inside by the even-odd rule."""
    return _out(distance_scan(source(i.order_shapes(spark, sf_dir), ShapeSpec("id", "parts", "polygon")), AT, max_objects=200), "id")
