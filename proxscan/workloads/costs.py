"""Queue sizes and accesses of a whole scan at the checkpoints, the analytic model, and their ablations."""

from __future__ import annotations

import math
from functools import partial, reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import geometry as g
from ..objects import IntervalSpec, PointSpec
from ..operators import cost
from ..plans import directory as p
from ..plans import nodes
from ..sources import inputs as i
from . import duck as d
from . import query
from .directories import UNIFORM, buckets_sql

POINTS = PointSpec("id", ("x", "y"))
P = i.P2


def _steps(directory: p.SplitDirectory, at, tight: bool, rule: str = "frontier") -> tuple[DataFrame, int]:
    lo, hi = directory.region(tight)
    objects = directory.data.select(directory.spec.distance(at).alias("dist"))
    from ..sources.shared import written

    made = written(cost.steps(directory.buckets, objects, at, lo, hi, rule), "steps")
    return made, int(made.agg(F.sum("n_rows")).first()[0] or 0)


def _trace_sql(ctes: str, at, lo: str, hi: str, last: bool = False) -> str:
    m = d.mindist((f"{lo}0", f"{lo}1"), (f"{hi}0", f"{hi}1"), at)
    safe = "CASE WHEN lead(mind) OVER w IS NOT NULL THEN mind END" if last else "lead(mind) OVER w"
    return f"""WITH {ctes},
o AS (SELECT bucket_id, n_rows, row_number() OVER w AS step, {safe} AS safe, sum(n_rows) OVER w AS examined FROM (SELECT *, {m} AS mind FROM buckets) WINDOW w AS (ORDER BY mind, bucket_id)),
marks AS (SELECT {d.euclid(("x", "y"), at)} AS dist, 0 AS kind, NULL AS step FROM cells UNION ALL SELECT safe, 1, step FROM o WHERE safe IS NOT NULL),
counted AS (SELECT kind, step, sum(CASE WHEN kind = 0 THEN 1 ELSE 0 END) OVER (ORDER BY dist, kind, step ROWS UNBOUNDED PRECEDING) AS delivered FROM marks),
s AS (SELECT o.*, coalesce(delivered, examined) AS delivered FROM o LEFT JOIN counted ON counted.kind = 1 AND counted.step = o.step),
s2 AS (SELECT *, examined - coalesce(lag(delivered) OVER (ORDER BY step), 0) AS waiting FROM s),
total AS (SELECT count(*) AS t FROM cells),
pts AS (SELECT n FROM (VALUES (1), (16), (256), (4096), (16384), (65536)) v(n), total WHERE n < t UNION SELECT t FROM total),
a AS (SELECT n, min(step) AS bucket_accesses FROM s2, pts WHERE delivered >= n GROUP BY n)
SELECT CAST(n AS BIGINT) AS n, CAST(bucket_accesses AS BIGINT) AS bucket_accesses, CAST(max(waiting) AS BIGINT) AS max_candidates, CAST(greatest(max(examined), n) AS BIGINT) AS examined
FROM a, s2 WHERE step <= bucket_accesses GROUP BY n, bucket_accesses"""


TIGHT = _trace_sql(UNIFORM, P, "tight_lo", "tight_hi")


def _points(spark, sf_dir, tight=True, rule="frontier") -> DataFrame:
    made, n = _steps(p.build_middle(i.uniform_points(spark, sf_dir), POINTS), P, tight, rule)
    return cost.trace(made, n)


query(TIGHT, "cost_candidates")(partial(_points, tight=True))
query(_trace_sql(UNIFORM, P, "lo", "hi"), "abl_tight_none_points")(partial(_points, tight=False))
query(_trace_sql(UNIFORM, P, "lo", "hi", last=True), "abl_last_opened")(partial(_points, tight=False, rule="last_opened"))


def _replayed(directory: p.SplitDirectory, objects: DataFrame, at, tight_for: str = "references", descent: str = "best_first") -> DataFrame:
    """All counters of a full scan at the checkpoints. ``objects``: one column, dist."""
    from ..sources.shared import written

    made = written(cost.replay(nodes.events(directory, at, tight_for, descent), written(objects, "distances")), "replay")
    return cost.queue_trace(made, int(made.agg(F.max("examined")).first()[0] or 0))


def _points_queues(spark, sf_dir, **options) -> DataFrame:
    directory = p.build_middle(i.uniform_points(spark, sf_dir), POINTS)
    return _replayed(directory, directory.data.select(POINTS.distance(P).alias("dist")), P, **options)


NODES = """up AS (SELECT buckets.*, (CAST(1 AS BIGINT) << level::INT) | prefix AS heap, unnest(range(0, level + 1)) AS up FROM buckets),
nodes AS MATERIALIZED (SELECT heap >> up::INT AS node, min(level - up) AS level, max(CASE WHEN up = 0 THEN bucket_id END) AS bucket_id, count(DISTINCT CASE WHEN up > 0 THEN (heap >> (up - 1)::INT) & 1 END) AS sons,
  sum(n_rows) AS n_rows, count(*) AS n_buckets, min(lo0) AS lo0, max(hi0) AS hi0, min(lo1) AS lo1, max(hi1) AS hi1, min(tight_lo0) AS tight_lo0, max(tight_hi0) AS tight_hi0, min(tight_lo1) AS tight_lo1, max(tight_hi1) AS tight_hi1 FROM up GROUP BY ALL),
units AS MATERIALIZED (SELECT n.node, n.bucket_id, n.n_buckets, n.level FROM nodes n JOIN nodes a ON a.node = n.node >> 1 WHERE n.n_buckets <= 26 AND a.n_buckets > 26),
over AS MATERIALIZED (SELECT node, count(*) AS n FROM (SELECT node >> up::INT AS node FROM (SELECT node, unnest(range(1, level + 1)) AS up FROM units)) GROUP BY node),
pages AS MATERIALIZED (SELECT node, 'leaf' AS kind, n_buckets AS n FROM units WHERE bucket_id IS NULL UNION ALL SELECT o.node, 'upper', o.n FROM over o JOIN over a ON a.node = o.node >> 1 WHERE o.n <= 26 AND a.n > 26)"""


def _queues_sql(tight_for: str = "references") -> str:
    cells, tight = (d.mindist((f"{t}lo0", f"{t}lo1"), (f"{t}hi0", f"{t}hi1"), P) for t in ("", "tight_"))
    by = {"references": f"CASE WHEN nodes.bucket_id IS NOT NULL THEN {tight} ELSE {cells} END", "all": tight, "none": cells}[tight_for]
    taken = "SELECT node, level, d, bucket_id, CASE WHEN bucket_id IS NULL THEN 0 ELSE n_rows END AS n_rows, CASE WHEN bucket_id IS NULL THEN sons - 1 ELSE -1 END AS change, page AS loaded FROM measured"
    return f"""WITH {UNIFORM}, {NODES},
measured AS (SELECT nodes.node, nodes.level, nodes.bucket_id, sons, n_rows, {by} AS d, CASE WHEN pages.node IS NULL THEN 0 ELSE 1 END AS page FROM nodes LEFT JOIN pages ON pages.node = nodes.node),
taken AS ({taken}),
o AS MATERIALIZED (SELECT row_number() OVER w AS step, bucket_id, d, 1 + sum(change) OVER w AS queue, count(bucket_id) OVER w AS opened, sum(n_rows) OVER w AS examined, sum(loaded) OVER w AS loaded, lead(d) OVER w AS next_d FROM taken WINDOW w AS (ORDER BY d, level, node)),
marks AS (SELECT {d.euclid(("x", "y"), P)} AS dist, 0 AS kind, NULL AS step FROM cells UNION ALL SELECT next_d, 1, step FROM o WHERE bucket_id IS NOT NULL AND next_d IS NOT NULL),
counted AS (SELECT kind, step, sum(CASE WHEN kind = 0 THEN 1 ELSE 0 END) OVER (ORDER BY dist, kind, step ROWS UNBOUNDED PRECEDING) AS delivered FROM marks),
s AS (SELECT o.*, coalesce(delivered, examined) AS delivered FROM o LEFT JOIN counted ON counted.kind = 1 AND counted.step = o.step WHERE bucket_id IS NOT NULL),
s2 AS MATERIALIZED (SELECT *, examined - coalesce(lag(delivered) OVER (ORDER BY step), 0) AS waiting FROM s),
total AS (SELECT count(*) AS t FROM cells),
pts AS (SELECT n FROM (VALUES (1), (16), (256), (4096), (16384), (65536)) v(n), total WHERE n < t UNION SELECT t FROM total),
a AS MATERIALIZED (SELECT n, min(step) AS last FROM s2, pts WHERE delivered >= n GROUP BY n),
q AS (SELECT n, max(queue) AS queue, max(opened) AS opened, max(loaded) AS loaded, max(examined) AS examined FROM a, o WHERE step <= last GROUP BY n),
c AS (SELECT n, max(waiting) AS waiting FROM a, s2 WHERE step <= last GROUP BY n),
t AS (SELECT CAST(n AS BIGINT) AS n, CAST(waiting AS BIGINT) AS max_candidates, CAST(queue AS BIGINT) AS max_regions, CAST(opened AS BIGINT) AS bucket_accesses, CAST(loaded AS BIGINT) AS page_accesses, CAST(greatest(examined, n) AS BIGINT) AS examined FROM q JOIN c USING (n))"""


@query(_queues_sql() + "\nSELECT n, max_candidates, max_regions, CAST(round(1.88::DOUBLE * sqrt(10::DOUBLE * n) + 13.9::DOUBLE) AS BIGINT) AS expected_bound FROM t")
def trace_points_queues(spark, sf_dir):
    """Most candidates and most waiting regions at the checkpoints, beside the model's bound. Buckets are queued by the region of what they hold, inner nodes by their cells."""
    bound = F.round(F.lit(1.88) * F.sqrt(F.lit(10.0) * F.col("n")) + F.lit(13.9)).cast("bigint")
    return _points_queues(spark, sf_dir).select("n", "max_candidates", "max_regions", bound.alias("expected_bound"))


@query(_queues_sql() + "\nSELECT n, bucket_accesses, page_accesses, examined FROM t")
def trace_points_accesses(spark, sf_dir):
    return _points_queues(spark, sf_dir).select("n", "bucket_accesses", "page_accesses", "examined")


for _t in ("all", "none"):
    query(_queues_sql(_t) + "\nSELECT * FROM t", f"trace_points_tight_{_t}")(partial(_points_queues, tight_for=_t))


@query()
def abl_descent(spark, sf_dir):
    """Both ways down, for points and for boxes: all sons queued, or straight down to the nearer son."""
    boxes = _box_directory(spark, sf_dir, 2)
    out = []
    for descent in ("best_first", "nearer"):
        rows = {"points": _points_queues(spark, sf_dir, descent=descent), "boxes": _replayed(boxes, boxes.data.select(_box_spec(2).distance(P).alias("dist")), P, descent=descent)}
        out += [r.select(F.lit(descent).alias("descent"), F.lit(name).alias("objects"), "*") for name, r in rows.items()]
    return reduce(DataFrame.unionByName, out)


SKEW_AT = (0.5, 0.02)


@query(_trace_sql(buckets_sql(d.EVENT_POINTS), SKEW_AT, "tight_lo", "tight_hi"))
def trace_skew(spark, sf_dir):
    made, n = _steps(p.build_middle(i.event_points(spark, sf_dir).select("id", "x", "y"), POINTS), SKEW_AT, True)
    return cost.trace(made, n)


@query(_trace_sql(buckets_sql(f"(SELECT id, x * x AS x, y * y * y AS y FROM {d.uniform()})"), P, "tight_lo", "tight_hi"))
def trace_skew_power(spark, sf_dir):
    made, n = _steps(p.build_middle(i.power_points(spark, sf_dir), POINTS), P, True)
    return cost.trace(made, n)


def _capacity(spark, sf_dir, capacity) -> DataFrame:
    made, n = _steps(p.build_middle(i.uniform_points(spark, sf_dir), POINTS, capacity), P, True)
    return cost.trace(made, n)


for _b in (5, 50, 200):
    query(_trace_sql(buckets_sql(d.uniform(), _b), P, "tight_lo", "tight_hi"), f"abl_capacity_{_b}")(partial(_capacity, capacity=_b))


@query(f"WITH {UNIFORM} SELECT count(*) - 1 AS region_inserts, CAST(sum(n_rows) AS BIGINT) AS object_inserts FROM buckets")
def cost_identities(spark, sf_dir):
    """What a full scan that steps down to the nearer son puts into its queues: one region less than there are buckets (the root is not counted; a son without
    objects is none), and every object once."""
    taken = nodes.events(p.build_middle(i.uniform_points(spark, sf_dir), POINTS), P, descent="nearer")
    return taken.agg((F.sum("change") + F.count("*")).cast("bigint").alias("region_inserts"), F.sum("n_rows").cast("bigint").alias("object_inserts"))


def _box_spec(k: int) -> IntervalSpec:
    return IntervalSpec("id", tuple(f"lo{x}" for x in range(k)), tuple(f"hi{x}" for x in range(k)))


def _box_directory(spark, sf_dir, k: int, split: str = "interval") -> p.SplitDirectory:
    return p.interval_directory(i.uniform_boxes(spark, sf_dir, k), _box_spec(k), 10, split)


def _intervals(spark, sf_dir, k, split="interval", tight_for="references", code_bits=None) -> DataFrame:
    at = (0.108, 0.587, 0.5)[:k]
    made = _box_directory(spark, sf_dir, k, split)
    if code_bits:
        made = p.with_coded_regions(made, code_bits)
    return _replayed(made, made.data.select(_box_spec(k).distance(at).alias("dist")), at, tight_for)


for _k in (1, 2, 3):
    query(None, f"trace_intervals_k{_k}")(partial(_intervals, k=_k))


@query()
def trace_rects(spark, sf_dir):
    """Rectangles beside points of the same number, and the rectangles' summed area over that of the space."""
    b = i.uniform_boxes(spark, sf_dir)
    area = b.agg(F.floor(F.sum((F.col("hi0") - F.col("lo0")) * (F.col("hi1") - F.col("lo1"))) * 1000.0).cast("bigint").alias("area_milli"))
    points = _points_queues(spark, sf_dir).select("n", *[F.col(c).alias(f"points_{c}") for c in ("max_candidates", "max_regions", "bucket_accesses", "page_accesses")])
    return _intervals(spark, sf_dir, 2).join(points, "n").crossJoin(F.broadcast(area))


@query()
def trace_packed_boxes(spark, sf_dir):
    """The same rectangles in a packed region tree of fan-out 16: regions overlap, all sons are queued."""
    spec = _box_spec(2)
    boxes = i.uniform_boxes(spark, sf_dir)
    order = nodes.packed_events(p.packed_nodes(p.packed_boxes(boxes, spec, 10), 2), 2, P)
    made = cost.replay(order, boxes.select(spec.distance(P).alias("dist")))
    return cost.queue_trace(made, boxes.count()).drop("page_accesses")


query(None, "abl_tight_none")(partial(_intervals, k=2, tight_for="none"))
query(None, "abl_tight_all")(partial(_intervals, k=2, tight_for="all"))
query(None, "abl_region_code")(partial(_intervals, k=2, code_bits=8))
query(None, "abl_split_image")(partial(_intervals, k=2, split="image"))


@query()
def abl_2k_points(spark, sf_dir):
    """Points of four dimensions, as many as there are boxes of two: what scanning the images as points would cost."""
    spec, at = PointSpec("id", ("x", "y", "z", "u4")), (0.108, 0.587, 0.5, 0.5)
    made = p.build_middle(i.uniform_points(spark, sf_dir, 4), spec, 10, bits=15)
    rows, n = _steps(made, at, True)
    return cost.trace(rows, n)


# --- the model -------------------------------------------------------------------------------------------------------------
def _scanned(spark: SparkSession, sf_dir: str, at=P) -> tuple[DataFrame, int]:
    """x, y and dist of every point, and their number."""
    from ..sources.shared import written

    objects = written(i.uniform_points(spark, sf_dir).where(POINTS.usable()).select("x", "y"), "points")
    return objects.withColumn("dist", POINTS.distance(at)), objects.count()


def _beside(model, schema: str, objects: DataFrame, total: int, measured: DataFrame) -> DataFrame:
    """The model's values for a table of ``total`` objects at the checkpoints, beside what was measured on the table."""
    return objects.sparkSession.createDataFrame([(n, *model(n)) for n in cost.checkpoints(total)], schema).join(F.broadcast(measured), "n")


def _grid(objects: DataFrame, total: int) -> DataFrame:
    return cost.on_grid(cost.grid_cells(objects, POINTS.coords, P, cost.cell_edge(max(total, 1), 10)), cost.radii(objects, cost.checkpoints(total)))


def _radii_sql(at=P, ns: str = "1, 16, 256, 4096, 16384, 65536", last: str = " OR n = t") -> str:
    return f"""points AS MATERIALIZED (SELECT x, y, {d.euclid(("x", "y"), at)} AS dist FROM {d.uniform()} WHERE x IS NOT NULL AND y IS NOT NULL),
total AS MATERIALIZED (SELECT count(*) AS t, sqrt(10::DOUBLE * ln(2::DOUBLE) / count(*)) AS edge FROM points),
radii AS MATERIALIZED (SELECT n, dist AS r, t, edge FROM (SELECT dist, row_number() OVER (ORDER BY dist) AS n FROM points), total WHERE n IN ({ns}){last})"""


_LO, _HI = (("lo0", "lo1"), ("hi0", "hi1"))
_GRID = f"""{_radii_sql()},
cells AS (SELECT floor(x / edge) AS a, floor(y / edge) AS b, count(*) AS n_rows, min(dist) AS first, max(dist) AS last FROM points, total GROUP BY 1, 2),
sides AS (SELECT n_rows, first, last, a * edge AS lo0, (a + 1) * edge AS hi0, b * edge AS lo1, (b + 1) * edge AS hi1 FROM cells, total),
regions AS MATERIALIZED (SELECT n_rows, least({d.mindist(_LO, _HI, P)}, first) AS near, greatest({d.maxdist(_LO, _HI, P)}, last) AS far FROM sides),
grid AS (SELECT n, t, CAST(count(*) FILTER (near < r AND far >= r) AS BIGINT) AS crossed, CAST(coalesce(sum(n_rows) FILTER (near <= r), 0) AS BIGINT) AS examined, CAST(coalesce(sum(n_rows) FILTER (near <= r), 0) - n AS BIGINT) AS waiting FROM regions, radii GROUP BY n, t)"""
_TABLE_CROSSED = "4 * (floor(2 * sqrt(n / (t * pi())) / sqrt(10::DOUBLE * ln(2::DOUBLE) / t)) + 1)"


@query(f"WITH {_GRID} SELECT n, {d.pub('1.88::DOUBLE * sqrt(10::DOUBLE * n) + 13.9::DOUBLE')} AS bound_u, waiting FROM grid")
def model_candidate_bound(spark, sf_dir):
    """The closed form of the bound of the objects waiting after n, beside those that wait on the table's points if regions are an equal grid."""
    objects, total = _scanned(spark, sf_dir)
    made = _beside(lambda n: (cost.candidate_bound(10, n),), "n long, b double", objects, total, _grid(objects, total))
    return made.select("n", g.published(F.col("b")).alias("bound_u"), "waiting")


@query(f"WITH {_radii_sql()} SELECT n, {d.pub('edge')} AS edge_u, {d.pub('sqrt(n / (t * pi()))')} AS radius_u, {d.pub('r')} AS found_u FROM radii")
def model_edge_radius(spark, sf_dir):
    """Edge of a region and radius of the circle of n objects by the model, beside the distance of the n-th point of the table."""
    objects, total = _scanned(spark, sf_dir)
    found = cost.radii(objects, cost.checkpoints(total))
    made = _beside(lambda n: (cost.cell_edge(total, 10), cost.scan_radius(total, n)), "n long, e double, m double", objects, total, found)
    return made.select("n", *[g.published(F.col(c)).alias(name) for c, name in (("e", "edge_u"), ("m", "radius_u"), ("r", "found_u"))])


@query(f"WITH {_GRID} SELECT n, CAST({_TABLE_CROSSED} AS BIGINT) AS crossed, grid.crossed AS found FROM grid")
def model_crossed(spark, sf_dir):
    """Most regions that the edge of the scanned circle meets, beside those with objects that the circle of the n nearest points of the table meets."""
    objects, total = _scanned(spark, sf_dir)
    found = _grid(objects, total).select("n", F.col("crossed").alias("found"))
    return _beside(lambda n: (cost.crossed_regions(total, 10, n),), "n long, crossed long", objects, total, found)


@query(f"WITH {_GRID} SELECT n, {d.pub(f'10::DOUBLE * ln(2::DOUBLE) / 2 * {_TABLE_CROSSED}')} AS bound_u, waiting FROM grid")
def model_bound(spark, sf_dir):
    """The stepped bound of the objects waiting after n, beside those that wait on the table's points if regions are an equal grid."""
    objects, total = _scanned(spark, sf_dir)
    made = _beside(lambda n: (cost.candidate_bound_stepped(total, 10, n),), "n long, b double", objects, total, _grid(objects, total))
    return made.select("n", g.published(F.col("b")).alias("bound_u"), "waiting")


_B = "(1.88::DOUBLE * sqrt(10::DOUBLE * n) + 13.9::DOUBLE)"


@query(f"""WITH {_GRID} SELECT n, CAST(floor((n + {_B}) * ln({_B})) AS BIGINT) AS effort, CAST(floor(n * ln(n::DOUBLE) * 2 / 3) AS BIGINT) AS effort_k3,
  examined, CAST(floor(examined * ln(greatest(waiting, 1)::DOUBLE)) AS BIGINT) AS effort_found FROM grid""")
def model_effort(spark, sf_dir):
    """Effort by the model for two and three dimensions, beside that on the table's points if regions are an equal grid: objects examined, times the logarithm of those waiting (0 once at most one waits)."""
    objects, total = _scanned(spark, sf_dir)
    found = F.floor(F.col("examined") * F.log(F.greatest("waiting", F.lit(1)).cast("double"))).cast("bigint").alias("effort_found")
    measured = _grid(objects, total).select("n", "examined", found)
    return _beside(lambda n: (int(cost.effort(10, n)), int(cost.effort_k(n, 3))), "n long, effort long, effort_k3 long", objects, total, measured)


_CENTRE = (0.508, 0.487)
_SQUARE_NS = (16, 64, 256, 1024, 4096, 12000)


def _axis_sql(name: str, v: float) -> str:
    first, last = (f"CAST(floor(({d.d(v)} {sign} max(r)) / max(edge)) AS BIGINT)" for sign in "-+")
    return f"{name} AS (SELECT unnest(range({first} - 1, {last} + 2)) AS {name} FROM radii)"


@query(f"""WITH {_radii_sql(_CENTRE, ", ".join(map(str, _SQUARE_NS)), "")},
{_axis_sql("a", _CENTRE[0])}, {_axis_sql("b", _CENTRE[1])},
held AS (SELECT CAST(floor(x / edge) AS BIGINT) AS a, CAST(floor(y / edge) AS BIGINT) AS b, count(*) AS n_rows FROM points, total GROUP BY 1, 2),
sides AS (SELECT coalesce(n_rows, 0) AS n_rows, a.a * edge AS lo0, (a.a + 1) * edge AS hi0, b.b * edge AS lo1, (b.b + 1) * edge AS hi1 FROM a CROSS JOIN b CROSS JOIN total LEFT JOIN held ON held.a = a.a AND held.b = b.b),
regions AS MATERIALIZED (SELECT n_rows, {d.mindist(_LO, _HI, _CENTRE)} AS near, {d.maxdist(_LO, _HI, _CENTRE)} AS far,
  greatest({", ".join(f"lo{k} - {d.d(v)}, {d.d(v)} - hi{k}" for k, v in enumerate(_CENTRE))}, 0::DOUBLE) AS inf, greatest({", ".join(f"abs({d.d(v)} - {e}{k})" for k, v in enumerate(_CENTRE) for e in ("lo", "hi"))}) AS supf FROM sides),
met AS (SELECT n, n_rows, near < r AND far >= r AS circle, inf < r AND supf >= r AS square FROM regions, radii)
SELECT n, CAST(count(*) FILTER (circle) AS BIGINT) AS circle, CAST(count(*) FILTER (square) AS BIGINT) AS square,
  CAST(coalesce(sum(n_rows) FILTER (circle), 0) AS BIGINT) AS circle_objects, CAST(coalesce(sum(n_rows) FILTER (square), 0) AS BIGINT) AS square_objects FROM met GROUP BY n""")
def model_circle_square(spark, sf_dir):
    """Cells of the model's grid that a circle's edge and its enclosing square's edge meet, cells without objects too, and the table's objects in them. The circle
    holds the n nearest points of the table; it never meets more cells than the square. n stays at most 12,000; every cell that a square reaches is taken, outside the data space too."""
    objects, total = _scanned(spark, sf_dir, _CENTRE)
    edge = cost.cell_edge(max(total, 1), 10)
    found = cost.radii(objects, _SQUARE_NS).collect()
    widest = max((row["r"] for row in found), default=0.0)
    a, b = (spark.range(math.floor((v - widest) / edge) - 1, math.floor((v + widest) / edge) + 2).withColumnRenamed("id", name) for name, v in zip("ab", _CENTRE))
    held = objects.groupBy(F.floor(F.col("x") / F.lit(edge)).alias("a"), F.floor(F.col("y") / F.lit(edge)).alias("b")).agg(F.count("*").alias("n_rows"))
    cells = a.crossJoin(b).join(held, ["a", "b"], "left").select("n_rows", *[(F.col(x) * F.lit(edge)).alias(f"lo{k}") for k, x in enumerate("ab")], *[((F.col(x) + 1) * F.lit(edge)).alias(f"hi{k}") for k, x in enumerate("ab")])
    c = cells.crossJoin(F.broadcast(spark.createDataFrame([tuple(row) for row in found], "n long, r double")))
    lo, hi = ["lo0", "lo1"], ["hi0", "hi1"]
    far = [F.greatest(F.abs(F.lit(v) - F.col(a)), F.abs(F.lit(v) - F.col(b))) for a, b, v in zip(lo, hi, _CENTRE)]
    circle = (g.mindist(lo, hi, _CENTRE) < F.col("r")) & (g.maxdist(lo, hi, _CENTRE) >= F.col("r"))
    square = (F.greatest(*g.box_gaps(lo, hi, _CENTRE)) < F.col("r")) & (F.greatest(*far) >= F.col("r"))
    met = {"circle": circle, "square": square}
    return c.groupBy("n").agg(*[F.sum(m.cast("bigint")).alias(name) for name, m in met.items()], *[F.sum(F.when(m, F.coalesce("n_rows", F.lit(0))).otherwise(0)).alias(f"{name}_objects") for name, m in met.items()])


@query(f"SELECT {d.pub('sum((hi0 - lo0) * (hi1 - lo1))')} // 1000 AS area_milli, count(*) AS n FROM {d.boxes()}")
def cost_area_ratio(spark, sf_dir):
    b = i.uniform_boxes(spark, sf_dir)
    return b.agg(F.floor(F.sum((F.col("hi0") - F.col("lo0")) * (F.col("hi1") - F.col("lo1"))) * 1000.0).cast("bigint").alias("area_milli"), F.count("*").alias("n"))
