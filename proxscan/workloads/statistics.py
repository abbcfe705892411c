"""Aggregates, windows, limits and set operations over scans."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import geometry as g
from ..functions.regions import Ball, Rect
from ..objects import PointSpec
from ..operators.scan import distance_scan
from ..plans.ranks import ranked
from ..sources import inputs as i
from . import duck as d
from . import query
from .scans import HALF, OD_DIST, PART_AT, PART_DIST, POINTS

_ROWS = f"(SELECT *, {OD_DIST} AS dist, CAST(floor({OD_DIST} * {d.d(20.0)}) AS BIGINT) AS ring FROM {d.ORDER_POINTS})"


def _rings(spark, sf_dir):
    return i.order_points(spark, sf_dir).withColumn("dist", g.euclid(("x", "y"), HALF)).withColumn("ring", F.floor(F.col("dist") * 20.0).cast("bigint"))


@query(f"SELECT ring, count(*) AS n, {d.pub('min(dist)')} AS nearest_u, CAST(round(sum(o_totalprice)) AS BIGINT) AS price FROM {_ROWS} GROUP BY ring")
def ring_counts(spark, sf_dir):
    return _rings(spark, sf_dir).groupBy("ring").agg(F.count("*").alias("n"), g.published(F.min("dist")).alias("nearest_u"), F.round(F.sum("o_totalprice")).cast("bigint").alias("price"))


@query(f"SELECT ring, count(DISTINCT o_custkey) AS customers, count(DISTINCT o_orderpriority) AS priorities FROM {_ROWS} GROUP BY ring")
def ring_distinct(spark, sf_dir):
    return _rings(spark, sf_dir).groupBy("ring").agg(F.count_distinct("o_custkey").alias("customers"), F.count_distinct("o_orderpriority").alias("priorities"))


@query(f"SELECT ring, o_orderstatus, count(*) AS n FROM {_ROWS} GROUP BY CUBE (ring, o_orderstatus)")
def ring_cube(spark, sf_dir):
    return _rings(spark, sf_dir).cube("ring", "o_orderstatus").agg(F.count("*").alias("n"))


@query(f"SELECT ring, o_orderstatus, count(*) AS n FROM {_ROWS} GROUP BY ROLLUP (ring, o_orderstatus)")
def ring_rollup(spark, sf_dir):
    return _rings(spark, sf_dir).rollup("ring", "o_orderstatus").agg(F.count("*").alias("n"))


@query(f"SELECT ring, o_orderstatus, o_orderpriority, count(*) AS n FROM {_ROWS} GROUP BY GROUPING SETS ((ring, o_orderstatus), (o_orderpriority), ())")
def ring_grouping_sets(spark, sf_dir):
    rows = _rings(spark, sf_dir)
    return rows.groupingSets([["ring", "o_orderstatus"], ["o_orderpriority"], []], "ring", "o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"))


@query(f"SELECT CAST(floor(dist * {d.d(100.0)}) AS BIGINT) AS bin, count(*) AS n FROM {_ROWS} GROUP BY bin")
def dist_histogram(spark, sf_dir):
    return _rings(spark, sf_dir).groupBy(F.floor(F.col("dist") * 100.0).cast("bigint").alias("bin")).agg(F.count("*").alias("n"))


@query(f"SELECT o_orderstatus, {d.pub('quantile_cont(dist, 0.5)')} AS median_u, {d.pub('quantile_cont(dist, 0.9)')} AS p90_u FROM {_ROWS} GROUP BY o_orderstatus")
def dist_percentiles(spark, sf_dir):
    return _rings(spark, sf_dir).groupBy("o_orderstatus").agg(g.published(F.percentile("dist", 0.5)).alias("median_u"), g.published(F.percentile("dist", 0.9)).alias("p90_u"))


@query()
def dist_percentiles_approx(spark, sf_dir):
    return _rings(spark, sf_dir).groupBy("o_orderstatus").agg(F.percentile_approx("dist", [0.5, 0.9, 0.99], 1000).alias("q"), F.approx_count_distinct("o_custkey").alias("customers"))


_PART = f"(SELECT *, {PART_DIST} AS dist FROM {d.PART_POINTS})"


@query(f"""SELECT id, p_brand, row_number() OVER (PARTITION BY p_brand ORDER BY dist, id) AS rn, rank() OVER (PARTITION BY p_brand ORDER BY p_size) AS rk, dense_rank() OVER (PARTITION BY p_brand ORDER BY p_size) AS dr,
CAST(ntile(4) OVER (PARTITION BY p_brand ORDER BY dist, id) AS BIGINT) AS quarter, {d.pub('percent_rank() OVER (PARTITION BY p_brand ORDER BY p_size)')} AS pr_u FROM {_PART}""")
def rank_variants(spark, sf_dir):
    rows = i.part_points(spark, sf_dir).withColumn("dist", g.euclid(("x", "y"), PART_AT))
    near, size = Window.partitionBy("p_brand").orderBy("dist", "id"), Window.partitionBy("p_brand").orderBy("p_size")
    return rows.select("id", "p_brand", F.row_number().over(near).cast("bigint").alias("rn"), F.rank().over(size).cast("bigint").alias("rk"), F.dense_rank().over(size).cast("bigint").alias("dr"), F.ntile(4).over(near).cast("bigint").alias("quarter"), g.published(F.percent_rank().over(size)).alias("pr_u"))


@query(f"SELECT id, {d.pub('lead(dist) OVER (PARTITION BY ring ORDER BY dist, id) - dist')} AS gap_u, lag(id) OVER (PARTITION BY ring ORDER BY dist, id) AS before FROM {_ROWS}")
def gap_to_next(spark, sf_dir):
    w = Window.partitionBy("ring").orderBy("dist", "id")
    return _rings(spark, sf_dir).select("id", g.published(F.lead("dist").over(w) - F.col("dist")).alias("gap_u"), F.lag("id").over(w).alias("before"))


@query(f"SELECT id, CAST(round(avg(o_totalprice) OVER (PARTITION BY ring ORDER BY dist, id ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING)) AS BIGINT) AS mean FROM {_ROWS}")
def frame_rows(spark, sf_dir):
    return _rings(spark, sf_dir).select("id", F.round(F.avg("o_totalprice").over(Window.partitionBy("ring").orderBy("dist", "id").rowsBetween(-2, 2))).cast("bigint").alias("mean"))


@query(f"SELECT id, count(*) OVER (PARTITION BY o_orderstatus ORDER BY u RANGE BETWEEN 500 PRECEDING AND 500 FOLLOWING) AS around FROM (SELECT *, {d.pub('dist')} AS u FROM {_ROWS})")
def frame_range(spark, sf_dir):
    rows = _rings(spark, sf_dir).withColumn("u", g.published(F.col("dist")))
    return rows.select("id", F.count("*").over(Window.partitionBy("o_orderstatus").orderBy("u").rangeBetween(-500, 500)).alias("around"))


@query(f"SELECT band, count(*) AS n, {d.pub('max(dist)')} AS far_u FROM (SELECT dist, (row_number() OVER (ORDER BY dist, id) - 1) * 8 // (SELECT count(*) FROM orders) AS band FROM {_ROWS}) GROUP BY band")
def ntile_rings(spark, sf_dir):
    """Eight bands of equal size over the whole order, by global ranks instead of one window."""
    rows = ranked(_rings(spark, sf_dir).select("id", "dist"), "dist", "id")
    total = rows.agg(F.count("*").alias("t"))
    return rows.crossJoin(F.broadcast(total)).groupBy(F.expr("(scan_rank - 1) * 8 div t").alias("band")).agg(F.count("*").alias("n"), g.published(F.max("dist")).alias("far_u"))


@query(f"SELECT o_orderstatus, id, {d.pub('dist')} AS dist_u, rn FROM (SELECT *, row_number() OVER (PARTITION BY o_orderstatus ORDER BY dist, id) AS rn FROM {_ROWS}) WHERE rn <= 5")
def topk_per_group(spark, sf_dir):
    rows = _rings(spark, sf_dir).select("o_orderstatus", "id", "dist")
    w = Window.partitionBy("o_orderstatus").orderBy("dist", "id")
    return rows.withColumn("rn", F.row_number().over(w)).where("rn <= 5").select("o_orderstatus", "id", g.published(F.col("dist")).alias("dist_u"), F.col("rn").cast("bigint").alias("rn"))


@query(f"SELECT o_orderstatus, {d.pub('dist')} AS dist_u, id FROM (SELECT *, row_number() OVER (PARTITION BY o_orderstatus ORDER BY dist, id) AS rn FROM {_ROWS}) WHERE rn <= 3")
def udaf_topk(spark, sf_dir):
    """The k nearest of every group as a mergeable aggregate: map-side heaps of k, merged once (grouped Arrow aggregates with salt)."""
    from ..operators.topk import nearest_per_group

    rows = _rings(spark, sf_dir).select("o_orderstatus", "dist", "id")
    return nearest_per_group(rows, "o_orderstatus", 3).select("o_orderstatus", g.published(F.col("dist")).alias("dist_u"), "id")


@query(f"SELECT id, {d.pub('dist')} AS dist_u FROM {_ROWS} ORDER BY dist, id LIMIT 50 OFFSET 100")
def offset_page(spark, sf_dir):
    return _rings(spark, sf_dir).orderBy("dist", "id").offset(100).limit(50).select("id", g.published(F.col("dist")).alias("dist_u"))


@query(f"SELECT n, kind, {d.pub('dist')} AS dist_u, row_number() OVER (ORDER BY dist, kind, n) AS scan_rank FROM (SELECT id AS n, 'order' AS kind, {OD_DIST} AS dist FROM {d.ORDER_POINTS} UNION ALL SELECT id, 'part', {OD_DIST} FROM {d.PART_POINTS}) WHERE dist <= {d.d(0.1)}")
def union_scans(spark, sf_dir):
    """Two object sets in one order."""
    both = i.order_points(spark, sf_dir).select("id", "x", "y", F.lit("order").alias("kind")).unionByName(i.part_points(spark, sf_dir).select("id", "x", "y", F.lit("part").alias("kind")))
    rows = both.withColumn("dist", g.euclid(("x", "y"), HALF)).where(F.col("dist") <= 0.1)
    return ranked(rows, "dist", "kind", "id").select(F.col("id").alias("n"), "kind", g.published(F.col("dist")).alias("dist_u"), "scan_rank")


@query(f"SELECT id FROM {d.ORDER_POINTS} WHERE {OD_DIST} <= {d.d(0.3)} INTERSECT SELECT id FROM {d.ORDER_POINTS} WHERE x BETWEEN {d.d(0.4)} AND {d.d(0.9)} AND y BETWEEN {d.d(0.2)} AND {d.d(0.6)}")
def intersect_regions(spark, sf_dir):
    o, spec = i.order_points(spark, sf_dir), PointSpec("id", ("x", "y"))
    return distance_scan(o, HALF, spec=spec, within=Ball(HALF, 0.3)).select("id").intersect(distance_scan(o, HALF, spec=spec, within=Rect((0.4, 0.2), (0.9, 0.6))).select("id"))


@query(f"SELECT id FROM {d.ORDER_POINTS} WHERE {OD_DIST} <= {d.d(0.2)} EXCEPT SELECT id FROM {d.ORDER_POINTS} WHERE {OD_DIST} <= {d.d(0.1)}")
def except_ring(spark, sf_dir):
    o = i.order_points(spark, sf_dir)
    inside = lambda r: distance_scan(o, HALF, spec=POINTS, max_distance=r).select("id")
    return inside(0.2).exceptAll(inside(0.1))
