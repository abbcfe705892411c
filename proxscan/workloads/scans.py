"""Distance scans, closest queries, regions, metrics: every strategy beside the same SQL."""

from __future__ import annotations

import math
from functools import partial

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import geometry as g
from ..functions.regions import Ball, Polygon, Ray, Rect, Sector
from ..objects import IntervalSpec, PointSpec, VectorSpec
from ..operators import baselines
from ..operators.scan import closest, distance_scan, open_cursor, source
from ..plans.directory import build_middle, grid_buckets
from ..plans.opening import radius_for
from ..plans.ranks import ranked
from ..sources import inputs as i
from . import duck as d
from . import query
from .directories import buckets_sql

P = i.P2
POINTS = PointSpec("id", ("x", "y"))
HALF = (0.5, 0.5)
PART_AT = (0.4, 0.6)
DIST2 = d.euclid(("x", "y"), P)


def _out(df: DataFrame, *cols: str) -> DataFrame:
    return df.select(*cols, g.published(F.col("dist")).alias("dist_u"), "scan_rank")


def _indexed(spark: SparkSession, sf_dir: str, capacity: int = 10):
    return build_middle(i.uniform_points(spark, sf_dir), POINTS, capacity)


# --- the whole order, and bounded by count: one oracle for all strategies -----------------------------------------
FULL = d.ranked(d.uniform(), DIST2, "id")
FIRST = d.ranked(d.uniform(), DIST2, "id", limit=256)


@query(FULL)
def scan_full_rank(spark, sf_dir):
    return _out(distance_scan(i.uniform_points(spark, sf_dir), P, spec=POINTS), "id")


@query(FULL)
def base_sort(spark, sf_dir):
    return baselines.sort_all(i.uniform_points(spark, sf_dir), POINTS, P).select("id", g.published(F.col("dist")).alias("dist_u"), "scan_rank")


@query(FIRST)
def base_topk(spark, sf_dir):
    return _out(baselines.top_k(i.uniform_points(spark, sf_dir), POINTS, P, 256), "id")


@query(FIRST)
def scan_max_objects(spark, sf_dir):
    return _out(distance_scan(i.uniform_points(spark, sf_dir), P, spec=POINTS, max_objects=256), "id")


def _strategy(spark, sf_dir, strategy):
    return _out(distance_scan(_indexed(spark, sf_dir), P, max_objects=256, strategy=strategy), "id")


for _s in ("one_shot", "two_touch", "waves"):
    query(FIRST, f"scan_{_s}")(partial(_strategy, strategy=_s))


@query(FIRST)
def scan_grid_source(spark, sf_dir):
    points = i.uniform_points(spark, sf_dir)
    cells = grid_buckets(points, POINTS, 6)
    radius = radius_for(cells, P, 256, ["lo0", "lo1"], ["hi0", "hi1"])
    return _out(distance_scan(points, P, spec=POINTS, max_distance=radius, max_objects=256), "id")


@query(FIRST)
def base_growing_range(spark, sf_dir):
    return _out(baselines.growing_range(i.uniform_points(spark, sf_dir), POINTS, P, 256, r0=0.01, factor=2.0), "id")


@query(FIRST)
def base_kd_ball(spark, sf_dir):
    return _out(baselines.kd_ball(i.uniform_points(spark, sf_dir), POINTS, P, 256, refined=False), "id")


@query(FIRST)
def base_kd_ball_refined(spark, sf_dir):
    return _out(baselines.kd_ball(i.uniform_points(spark, sf_dir), POINTS, P, 256, refined=True), "id")


@query(d.ranked(d.uniform(), DIST2, "id", limit=500))
def cursor_first_batches(spark, sf_dir):
    cursor = open_cursor(_indexed(spark, sf_dir), P, first=128)
    rows = []
    for row in cursor:
        rows.append((row["id"], row["dist"], len(rows) + 1))
        if len(rows) == 500:
            cursor.stop()
    df = spark.createDataFrame(rows, "id long, dist double, scan_rank long")
    return _out(df, "id")


@query(d.ranked(d.uniform(), DIST2, "id", where=f"{DIST2} <= {d.d(0.1)}"))
def scan_max_distance(spark, sf_dir):
    return _out(distance_scan(i.uniform_points(spark, sf_dir), P, spec=POINTS, max_distance=0.1), "id")


@query(d.ranked(d.uniform(), DIST2, "id", where=f"{DIST2} <= {d.d(0.05)}", limit=50))
def scan_distance_and_count(spark, sf_dir):
    return _out(distance_scan(i.uniform_points(spark, sf_dir), P, spec=POINTS, max_distance=0.05, max_objects=50), "id")


# --- natural tables and predicates ------------------------------------------------------------------------------------
PART_DIST = d.euclid(("x", "y"), PART_AT)
OD_DIST = d.euclid(("x", "y"), HALF)


@query(d.ranked(d.ORDER_POINTS, OD_DIST, "id, o_orderpriority", where="o_orderpriority <= '2-HIGH'", limit=10))
def closest10_where(spark, sf_dir):
    return _out(distance_scan(i.order_points(spark, sf_dir), HALF, spec=POINTS, max_objects=10, where="o_orderpriority <= '2-HIGH'"), "id", "o_orderpriority")


@query(d.ranked(d.PART_POINTS, PART_DIST, "id, p_size, p_type", where="p_type = 'PROMO' AND p_size >= 3", limit=10))
def closest10_parts(spark, sf_dir):
    return _out(distance_scan(i.part_points(spark, sf_dir), PART_AT, spec=POINTS, max_objects=10, where="p_type = 'PROMO' AND p_size >= 3"), "id", "p_size", "p_type")


@query(d.ranked(d.ORDER_POINTS, OD_DIST, "id", where=f"{OD_DIST} <= {d.d(0.1)}"))
def scan_radius_sorted(spark, sf_dir):
    return _out(distance_scan(i.order_points(spark, sf_dir), HALF, spec=POINTS, max_distance=0.1), "id")


def _closest_sql(rows: str, dist: str, where: str = "true", cols: str = "id") -> str:
    r = f"(SELECT *, {dist} AS dist FROM {rows} WHERE {where})"
    return f"SELECT {cols}, {d.pub('dist')} AS dist_u FROM {r} WHERE dist = (SELECT min(dist) FROM {r})"


def _near(df: DataFrame, *cols: str) -> DataFrame:
    return df.select(*cols, g.published(F.col("dist")).alias("dist_u"))


@query(_closest_sql(d.uniform(), DIST2))
def closest_basic(spark, sf_dir):
    return _near(closest(i.uniform_points(spark, sf_dir), P, spec=POINTS), "id")


@query(_closest_sql(d.uniform(), DIST2))
def closest_indexed(spark, sf_dir):
    return _near(closest(_indexed(spark, sf_dir), P), "id")


@query(_closest_sql(d.PART_POINTS, PART_DIST, "p_type = 'PROMO' AND p_size >= 30"))
def closest_where(spark, sf_dir):
    return _near(closest(i.part_points(spark, sf_dir), PART_AT, spec=POINTS, where="p_type = 'PROMO' AND p_size >= 30"), "id")


LINE = "l_orderkey, l_linenumber, l_partkey, l_suppkey, l_extendedprice"


@query(_closest_sql(d.DUPLICATES, OD_DIST, cols="l_orderkey, l_linenumber, l_partkey, l_suppkey"))
def closest_ties(spark, sf_dir):
    return _near(closest(i.duplicate_points(spark, sf_dir), HALF, spec=PointSpec("l_orderkey", ("x", "y"))), "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")


@query(_closest_sql(d.ORDER_POINTS, OD_DIST, f"x BETWEEN {d.d(0.6)} AND {d.d(0.8)} AND y BETWEEN {d.d(0.1)} AND {d.d(0.3)}"))
def closest_within(spark, sf_dir):
    return _near(closest(i.order_points(spark, sf_dir), HALF, spec=POINTS, within=Rect((0.6, 0.1), (0.8, 0.3))), "id")


@query(f"""WITH r AS (SELECT *, {OD_DIST} AS dist FROM {d.DUPLICATES}), t AS (SELECT dist FROM r ORDER BY dist LIMIT 100)
SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, {d.pub('dist')} AS dist_u FROM r WHERE dist <= (SELECT max(dist) FROM t)""")
def scan_with_ties(spark, sf_dir):
    spec = PointSpec("l_orderkey", ("x", "y"))
    return _near(distance_scan(i.duplicate_points(spark, sf_dir), HALF, spec=spec, max_objects=100, with_ties=True), "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")


@query(f"SELECT {d.pub('dist')} AS dist_u, CAST(count(*) AS BIGINT) AS n FROM (SELECT {OD_DIST} AS dist FROM {d.DUPLICATES}) WHERE dist <= {d.d(0.2)} GROUP BY ALL")
def scan_duplicates(spark, sf_dir):
    rows = distance_scan(i.duplicate_points(spark, sf_dir), HALF, spec=PointSpec("l_orderkey", ("x", "y")), max_distance=0.2)
    return rows.groupBy(g.published(F.col("dist")).alias("dist_u")).agg(F.count("*").cast("bigint").alias("n"))


@query(d.ranked(d.ORDER_POINTS, OD_DIST, "id", where=f"o_orderstatus = 'F' AND x BETWEEN {d.d(0.2)} AND {d.d(0.9)} AND y BETWEEN {d.d(0.4)} AND {d.d(0.7)}", limit=40))
def scan_where_within_count(spark, sf_dir):
    directory = build_middle(i.order_points(spark, sf_dir), POINTS, 50)
    return _out(distance_scan(directory, HALF, where="o_orderstatus = 'F'", within=Rect((0.2, 0.4), (0.9, 0.7)), max_objects=40), "id")


# --- regions ---------------------------------------------------------------------------------------------------------------
@query(d.ranked(d.ORDER_POINTS, OD_DIST, "id", where=f"x BETWEEN {d.d(0.1)} AND {d.d(0.35)} AND y BETWEEN {d.d(0.3)} AND {d.d(0.6)}"))
def scan_rect(spark, sf_dir):
    return _out(distance_scan(i.order_points(spark, sf_dir), HALF, spec=POINTS, within=Rect((0.1, 0.3), (0.35, 0.6))), "id")


TRIANGLE = ((0.2, 0.2), (0.8, 0.3), (0.45, 0.9))


def _polygon_sql(vertices) -> str:
    parts = []
    for (ax, ay), (bx, by) in zip(vertices, vertices[1:] + vertices[:1]):
        spans = f"(({d.d(ay)} > y) <> ({d.d(by)} > y))"
        parts.append(f"CASE WHEN {spans} AND x < {d.d(bx - ax)} * (y - {d.d(ay)}) / {d.d(by - ay)} + {d.d(ax)} THEN 1 ELSE 0 END")
    return f"({' + '.join(parts)}) % 2 = 1"


@query(d.ranked(d.ORDER_POINTS, OD_DIST, "id", where=_polygon_sql(TRIANGLE)))
def scan_polygon(spark, sf_dir):
    return _out(distance_scan(i.order_points(spark, sf_dir), HALF, spec=POINTS, within=Polygon(TRIANGLE)), "id")


_SECTOR = Sector(P, 10.0, 75.0, 0.4)
_SIDES = " AND ".join(f"{d.d(a)} * (x - {d.d(P[0])}) + {d.d(b)} * (y - {d.d(P[1])}) >= 0" for a, b in _SECTOR._sides())


@query(d.ranked(d.uniform(), DIST2, "id", where=f"{_SIDES} AND {DIST2} <= {d.d(0.4)}"))
def scan_sector(spark, sf_dir):
    return _out(distance_scan(i.uniform_points(spark, sf_dir), P, spec=POINTS, within=_SECTOR), "id")


@query(d.ranked(d.uniform(), d.euclid(("x", "y"), HALF), "id", where=f"{DIST2} <= {d.d(0.15)}", limit=100))
def scan_ball(spark, sf_dir):
    return _out(distance_scan(i.uniform_points(spark, sf_dir), HALF, spec=POINTS, within=Ball(P, 0.15), max_objects=100), "id")


_RAY = (math.cos(0.3), -math.sin(0.3))
_SLAB = f"greatest(CAST(0 AS DOUBLE), (lo0 - {d.d(P[0])}) / {d.d(_RAY[0])}, (hi1 - {d.d(P[1])}) / {d.d(_RAY[1])}) <= least((hi0 - {d.d(P[0])}) / {d.d(_RAY[0])}, (lo1 - {d.d(P[1])}) / {d.d(_RAY[1])})"
BOXES = IntervalSpec("id", ("lo0", "lo1"), ("hi0", "hi1"))
BOX_DIST = d.mindist(("lo0", "lo1"), ("hi0", "hi1"), P)


@query(d.ranked(d.boxes(), BOX_DIST, "id", where=_SLAB))
def scan_ray_boxes(spark, sf_dir):
    return _out(distance_scan(i.uniform_boxes(spark, sf_dir), P, spec=BOXES, within=Ray(P, _RAY)), "id")


# --- dimensions and vectors -----------------------------------------------------------------------------------------------
def _points_k(spark, sf_dir, k):
    names = ("x", "y", "z", "u4", "u5", "u6", "u7", "u8")[:k]
    at = (0.108, 0.587, 0.5, 0.4, 0.3, 0.6, 0.7, 0.2)[:k]
    points, spec = i.uniform_points(spark, sf_dir, k), PointSpec("id", names)
    src = build_middle(points, spec, 10, bits=min(20, 60 // k)) if k <= 3 else source(points, spec)
    return _out(distance_scan(src, at, max_objects=200), "id")


for _k in (1, 3, 8):
    _names, _at = ("x", "y", "z", "u4", "u5", "u6", "u7", "u8")[:_k], (0.108, 0.587, 0.5, 0.4, 0.3, 0.6, 0.7, 0.2)[:_k]
    query(d.ranked(d.uniform(_k), d.euclid(_names, _at), "id", limit=200), f"scan_points_k{_k}")(partial(_points_k, k=_k))


def _v0(spark, sf_dir) -> list[float]:
    """The query vector: that of vec_id 0."""
    return i.unit_vectors(spark, sf_dir).where("id = 0").first()["v"]


_EMB = "(SELECT vec_id AS id, CAST(embedding AS DOUBLE[]) AS v, label FROM embeddings)"
_Q = "(SELECT CAST(embedding AS DOUBLE[]) FROM embeddings WHERE vec_id = 0)"


@query(f"""SELECT id, label, CAST(floor(dist * CAST(10000 AS DOUBLE)) AS BIGINT) AS dist_e4, row_number() OVER (ORDER BY dist, id) AS scan_rank
FROM (SELECT id, label, sqrt(list_sum(list_transform(range(1, 65), lambda k: (v[k] - q[k]) * (v[k] - q[k])))) AS dist FROM (SELECT *, {_Q} AS q FROM {_EMB})) ORDER BY dist, id LIMIT 50""")
def scan_embeddings(spark, sf_dir):
    df = distance_scan(i.unit_vectors(spark, sf_dir), _v0(spark, sf_dir), spec=VectorSpec("id", "v"), max_objects=50)
    return df.select("id", "label", F.floor(F.col("dist") * 10000.0).cast("bigint").alias("dist_e4"), "scan_rank")


@query(f"""SELECT id, CAST(floor(sim * CAST(10000 AS DOUBLE) + 0.5) AS BIGINT) AS cosine_e4, row_number() OVER (ORDER BY sim DESC, id) AS scan_rank
FROM (SELECT id, list_dot_product(v, q) / sqrt(list_dot_product(v, v) * list_dot_product(q, q)) AS sim FROM (SELECT *, {_Q} AS q FROM {_EMB})) ORDER BY sim DESC, id LIMIT 50""")
def scan_embeddings_cosine(spark, sf_dir):
    q = _v0(spark, sf_dir)
    norm = math.sqrt(sum(x * x for x in q))
    v = F.col("v")
    cosine = g.vector_dot(v, q) / F.sqrt(F.aggregate(v, F.lit(0.0), lambda s, x: s + x * x) * F.lit(norm * norm))
    df = i.unit_vectors(spark, sf_dir).withColumn("cosine", cosine).orderBy(F.col("cosine").desc(), "id").limit(50)
    return df.select("id", F.floor(F.col("cosine") * 10000.0 + 0.5).cast("bigint").alias("cosine_e4"), F.row_number().over(Window.orderBy(F.col("cosine").desc(), "id")).cast("bigint").alias("scan_rank"))


_TERMS = ", ".join(f"CAST(len(list_filter(w, lambda t: t = '{t}')) AS DOUBLE) / CAST(len(w) AS DOUBLE)" for t in i.DOC_TERMS)
_DOCS = f"(SELECT doc_id AS id, [{_TERMS}] AS v FROM (SELECT doc_id, regexp_extract_all(lower(text), '[a-z]+') AS w FROM documents WHERE lang = 'en') WHERE len(w) > 0)"
_DOC_DIST = "sqrt(" + " + ".join(f"(v[{k + 1}] - {d.d(x)}) * (v[{k + 1}] - {d.d(x)})" for k, x in enumerate(i.DOC_POINT)) + ")"


@query(d.ranked(_DOCS, _DOC_DIST, "id", limit=100))
def scan_doc_terms(spark, sf_dir):
    return _out(distance_scan(i.term_vectors(spark, sf_dir), i.DOC_POINT, spec=VectorSpec("id", "v"), max_objects=100), "id")


# --- metrics and scalar functions ----------------------------------------------------------------------------------------
def _metric(name: str, make, sql: str) -> None:
    def run(spark, sf_dir):
        rows = i.order_points(spark, sf_dir)
        return _out(distance_scan(rows, HALF, spec=POINTS, max_objects=100, distance=make()), "id")

    query(d.ranked(d.ORDER_POINTS, sql, "id", limit=100), name)(run)


_AX, _AY = f"abs(x - {d.d(0.5)})", f"abs(y - {d.d(0.5)})"
_metric("metric_l1", lambda: g.l1(("x", "y"), HALF), f"{_AX} + {_AY}")
_metric("metric_linf", lambda: g.linf(("x", "y"), HALF), f"greatest({_AX}, {_AY})")
_metric("metric_weighted", lambda: g.weighted(("x", "y"), HALF, (4.0, 0.25)), f"sqrt({d.d(4.0)} * (x - {d.d(0.5)}) * (x - {d.d(0.5)}) + {d.d(0.25)} * (y - {d.d(0.5)}) * (y - {d.d(0.5)}))")

_LAT, _LON = f"(y * {d.d(120.0)} - {d.d(60.0)})", f"(x * {d.d(360.0)} - {d.d(180.0)})"


@query(f"""SELECT id, CAST(floor(dist) AS BIGINT) AS km, row_number() OVER (ORDER BY dist, id) AS scan_rank FROM (
SELECT id, {d.d(12742.0)} * asin(least({d.d(1.0)}, sqrt(sin((radians({_LAT}) - radians({d.d(48.0)})) / 2) * sin((radians({_LAT}) - radians({d.d(48.0)})) / 2)
 + cos(radians({_LAT})) * cos(radians({d.d(48.0)})) * sin((radians({_LON}) - radians({d.d(11.0)})) / 2) * sin((radians({_LON}) - radians({d.d(11.0)})) / 2)))) AS dist FROM {d.uniform()}) ORDER BY dist, id LIMIT 100""")
def metric_haversine(spark, sf_dir):
    lat, lon = F.col("y") * 120.0 - 60.0, F.col("x") * 360.0 - 180.0
    df = distance_scan(i.uniform_points(spark, sf_dir), P, spec=POINTS, max_objects=100, distance=g.haversine(lat, lon, (48.0, 11.0)))
    return df.select("id", F.floor("dist").cast("bigint").alias("km"), "scan_rank")


EV_AT = (0.5, 0.02)


@query(d.ranked(d.EVENT_POINTS, d.euclid(("x", "y"), EV_AT), "id, k", where="k >= 50", limit=100).replace(d.EVENT_POINTS, f"(SELECT *, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM {d.EVENT_POINTS})"))
def json_restriction(spark, sf_dir):
    rows = i.event_points(spark, sf_dir).withColumn("k", F.get_json_object("props", "$.k").cast("bigint"))
    return _out(distance_scan(rows, EV_AT, spec=POINTS, max_objects=100, where="k >= 50"), "id", "k")


@query(f"SELECT o_orderkey AS id, CAST(date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS BIGINT) AS day, CAST(year(o_orderdate) * 100 + month(o_orderdate) AS BIGINT) AS month FROM orders")
def time_axis_days(spark, sf_dir):
    o = i.table(spark, sf_dir, "orders")
    return o.select(F.col("o_orderkey").alias("id"), F.datediff(F.col("o_orderdate").cast("date"), F.lit("1995-01-01").cast("date")).cast("bigint").alias("day"), (F.year("o_orderdate") * 100 + F.month("o_orderdate")).cast("bigint").alias("month"))


@query("SELECT doc_id AS id, t AS term, CAST(count(*) AS BIGINT) AS n FROM (SELECT doc_id, unnest(regexp_extract_all(lower(text), '[a-z]+')) AS t FROM documents WHERE lang = 'en') WHERE t IN ('the', 'of', 'and') GROUP BY ALL")
def map_terms(spark, sf_dir):
    docs = i.table(spark, sf_dir, "documents").where("lang = 'en'")
    counted = docs.select(F.col("doc_id").alias("id"), F.explode(F.regexp_extract_all(F.lower("text"), F.lit("[a-z]+"), F.lit(0))).alias("t")).where(F.col("t").isin("the", "of", "and")).groupBy("id", "t").agg(F.count("*").alias("n"))
    maps = counted.groupBy("id").agg(F.map_from_entries(F.collect_list(F.struct("t", "n"))).alias("terms"))
    return maps.select("id", F.explode("terms").alias("term", "n"))


# --- surfaces ------------------------------------------------------------------------------------------------------------------
@query(FIRST)
def sql_scan(spark, sf_dir):
    from ..sources.sql import register

    register(spark)
    i.uniform_points(spark, sf_dir).createOrReplaceTempView("px_points")
    return spark.sql(
        f"SELECT id, CAST(floor(dist * 1000000D) AS BIGINT) AS dist_u, row_number() OVER (ORDER BY dist, id) + 0L AS scan_rank FROM (SELECT id, euclid2d(x, y, {P[0]}D, {P[1]}D) AS dist FROM px_points ORDER BY dist, id LIMIT 256)"
    )


@query(FIRST)
def sql_scan_udtf(spark, sf_dir):
    """A table function in SQL: the nearest of each partition, merged."""
    from ..sources.sql import register_table_functions

    register_table_functions(spark)
    i.uniform_points(spark, sf_dir).select("id", "x", "y").createOrReplaceTempView("px_points")
    return spark.sql(f"""SELECT id, CAST(floor(dist * 1000000D) AS BIGINT) AS dist_u, row_number() OVER (ORDER BY dist, id) + 0L AS scan_rank FROM
    (SELECT id, dist FROM nearest_objects(TABLE(SELECT id, x, y, pmod(hash(id), 64) AS part FROM px_points) PARTITION BY (part), {P[0]}D, {P[1]}D, 256) ORDER BY dist, id LIMIT 256)""")


@query(f"WITH {buckets_sql(d.uniform(), 100)} SELECT bucket_id, CAST(n_rows AS BIGINT) AS n_rows, {d.pub(d.mindist(('tight_lo0', 'tight_lo1'), ('tight_hi0', 'tight_hi1'), P))} AS mind_u FROM buckets WHERE {d.mindist(('tight_lo0', 'tight_lo1'), ('tight_hi0', 'tight_hi1'), P)} <= {d.d(0.2)}")
def datasource_buckets(spark, sf_dir):
    """Buckets of a saved index that a ball meets, from the data source; the comparison is made by its reader."""
    from ..sources import buckets_source
    from ..sources.index_store import write_index
    from ..sources.shared import new_folder

    path = new_folder(spark, "index")
    write_index(_indexed(spark, sf_dir, 100), path)
    buckets_source.register(spark)
    found = spark.read.format("proxscan_buckets").option("path", path).option("px", P[0]).option("py", P[1]).load().where("mind <= 0.2D")
    return found.select("bucket_id", "n_rows", g.published(F.col("mind")).alias("mind_u"))


@query(f"SELECT id, {d.pub(BOX_DIST)} AS mind_u, {d.pub(d.maxdist(('lo0', 'lo1'), ('hi0', 'hi1'), P))} AS maxd_u FROM {d.boxes()}")
def sql_box_functions(spark, sf_dir):
    from ..sources.sql import register

    register(spark)
    i.uniform_boxes(spark, sf_dir).createOrReplaceTempView("px_boxes")
    at = f"lo0, lo1, hi0, hi1, {P[0]}D, {P[1]}D"
    return spark.sql(f"SELECT id, CAST(floor(box_mindist2d({at}) * 1000000D) AS BIGINT) AS mind_u, CAST(floor(box_maxdist2d({at}) * 1000000D) AS BIGINT) AS maxd_u FROM px_boxes")


@query(FIRST)
def scan_saved_index(spark, sf_dir):
    from ..sources.index_store import read_index, write_index
    from ..sources.shared import new_folder

    path = new_folder(spark, "index")
    write_index(_indexed(spark, sf_dir, 100), path)
    return _out(distance_scan(read_index(spark, path), P, max_objects=256, strategy="one_shot"), "id")


@query()
def cost_measured(spark, sf_dir):
    """What Spark reads for the first 256 objects, a region, a restriction and a distance bound: from the index on disk, and from the plain table."""
    from ..operators.measure import run_cost
    from ..sources.index_store import read_index, write_index
    from ..sources.shared import new_folder, written

    path = new_folder(spark, "index")
    write_index(_indexed(spark, sf_dir, 100), path, files=64)
    index, plain = read_index(spark, path), source(written(i.uniform_points(spark, sf_dir), "points"), POINTS)
    asked = {
        "first_256": dict(max_objects=256), "within_distance": dict(max_distance=0.05, max_objects=100_000), "in_polygon": dict(within=Polygon(((0.1, 0.5), (0.2, 0.55), (0.12, 0.65))), max_objects=50),
        "restricted": dict(where="o_orderpriority <= '2-HIGH'", max_objects=100),
    }
    total = index.data.count()
    rows = []
    for name, options in asked.items():
        for kind, src in (("index", index), ("table", plain)):
            made = distance_scan(src, P, strategy="auto" if kind == "index" else "brute", **options)
            c = run_cost(made)
            rows.append((name, kind, total, c["rows_out"], c["rows_read"], c["files_read"], c["bytes_read"], c["shuffle_bytes"], c["jobs"]))
    return spark.createDataFrame(rows, "scan string, source string, total long, rows_out long, rows_read long, files_read long, bytes_read long, shuffle_bytes long, jobs long")


@query(FIRST)
def roundtrip_formats(spark, sf_dir):
    from ..sources.shared import new_folder

    out = distance_scan(i.uniform_points(spark, sf_dir), P, spec=POINTS, max_objects=256).select("id", "dist", "scan_rank")
    for kind in ("json", "csv", "orc", "parquet"):
        path = new_folder(spark, kind)
        out.write.format(kind).option("header", True).save(path)
        out = spark.read.format(kind).schema(out.schema).option("header", True).load(path)
    return _out(out, "id")


@query(f"""SELECT id, p_retailprice, {d.pub('dist')} AS dist_u FROM (SELECT *, min(p_retailprice) OVER (ORDER BY dist, id ROWS UNBOUNDED PRECEDING) AS best FROM
(SELECT *, {PART_DIST} AS dist FROM {d.PART_POINTS})) WHERE p_retailprice = best""")
def scan_running_best(spark, sf_dir):
    rows = ranked(i.part_points(spark, sf_dir).withColumn("dist", g.euclid(("x", "y"), PART_AT)), "dist", "id")
    # a row's ring minimum before it needs only the rings' minima and the rows of its own ring
    ring = F.floor(F.col("scan_rank") / 1000)
    mins = rows.groupBy(ring.alias("_g")).agg(F.min("p_retailprice").alias("_m"))
    before = mins.select("_g", F.min("_m").over(Window.orderBy("_g").rowsBetween(Window.unboundedPreceding, -1)).alias("_before"))
    own = Window.partitionBy("_g").orderBy("scan_rank").rowsBetween(Window.unboundedPreceding, 0)
    best = rows.withColumn("_g", ring).withColumn("_own", F.min("p_retailprice").over(own)).join(F.broadcast(before), "_g").withColumn("best", F.least("_own", F.coalesce("_before", "_own")))
    return _near(best.where("p_retailprice = best"), "id", "p_retailprice")
