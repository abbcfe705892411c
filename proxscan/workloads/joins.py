"""Joins by distance, by time and by overlap."""

from __future__ import annotations

from functools import partial

from pyspark.sql import functions as F

from ..functions import geometry as g
from ..objects import PointSpec
from ..operators import joins as j
from ..operators.scan import distance_scan
from ..plans.directory import build_middle
from ..sources import inputs as i
from . import duck as d
from . import query
from .directories import UNIFORM
from .scans import DIST2, P, POINTS


def _batch(spark, sf_dir):
    return i.table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("qid"), i.uniform("c_custkey", 0).alias("qx"), i.uniform("c_custkey", 1).alias("qy"))


def _suppliers(spark, sf_dir):
    return i.table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("id"), i.uniform("s_suppkey", 0, "a").alias("x"), i.uniform("s_suppkey", 1, "a").alias("y"))


BATCH = f"(SELECT c_custkey AS qid, {d.u('c_custkey', 0)} AS qx, {d.u('c_custkey', 1)} AS qy FROM customer)"
SUPPLIERS = f"(SELECT s_suppkey AS id, {d.u('s_suppkey', 0, 'a')} AS x, {d.u('s_suppkey', 1, 'a')} AS y FROM supplier)"
PAIRS = f"(SELECT qid, id, sqrt((x - qx) * (x - qx) + (y - qy) * (y - qy)) AS dist FROM {BATCH}, {SUPPLIERS})"


@query(f"SELECT qid, id, {d.pub('dist')} AS dist_u, nn_rank FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY dist, id) AS nn_rank FROM {PAIRS}) WHERE nn_rank <= 3")
def knn_join(spark, sf_dir):
    points = _suppliers(spark, sf_dir)
    return j.knn_join(_batch(spark, sf_dir), points, 3, points.count()).select("qid", "id", g.published(F.col("dist")).alias("dist_u"), "nn_rank")


@query(f"SELECT qid, id, {d.pub('dist')} AS dist_u FROM {PAIRS} WHERE dist <= {d.d(0.05)}")
def within_join(spark, sf_dir):
    return j.within_distance_join(_batch(spark, sf_dir), _suppliers(spark, sf_dir), 0.05).select("qid", "id", g.published(F.col("dist")).alias("dist_u"))


@query(f"SELECT qid FROM {BATCH} WHERE qid IN (SELECT qid FROM {PAIRS} WHERE dist <= {d.d(0.05)})")
def semi_has_neighbour(spark, sf_dir):
    return j.has_neighbour(_batch(spark, sf_dir), _suppliers(spark, sf_dir), 0.05).select("qid")


@query(f"SELECT qid FROM {BATCH} WHERE qid NOT IN (SELECT qid FROM {PAIRS} WHERE dist <= {d.d(0.05)})")
def anti_no_neighbour(spark, sf_dir):
    return j.no_neighbour(_batch(spark, sf_dir), _suppliers(spark, sf_dir), 0.05).select("qid")


_E = "(SELECT event_id, user_id, ts, epoch_us(ts) AS t FROM events WHERE event_type = '{0}')"


def _asof_sql(direction: str) -> str:
    l, r = "(SELECT * FROM events WHERE event_id % 7 = 0)", "(SELECT * FROM events WHERE event_id % 7 <> 0)"
    order = {"backward": "epoch_us(b.ts) DESC, b.event_id DESC", "forward": "epoch_us(b.ts), b.event_id", "nearest": "abs(epoch_us(b.ts) - epoch_us(a.ts)), epoch_us(b.ts), CASE WHEN b.ts <= a.ts THEN -b.event_id ELSE b.event_id END"}[direction]
    cond = {"backward": "b.ts <= a.ts", "forward": "b.ts >= a.ts", "nearest": "true"}[direction]
    return f"""SELECT event_id, matched FROM (SELECT a.event_id, b.event_id AS matched, row_number() OVER (PARTITION BY a.event_id ORDER BY {order}) AS rn FROM {l} a LEFT JOIN {r} b ON a.event_type = b.event_type AND a.user_id % 50 = b.user_id % 50 AND {cond}) WHERE rn = 1"""


def _asof(spark, sf_dir, direction):
    e = i.table(spark, sf_dir, "events").withColumn("grp", F.concat_ws(":", "event_type", (F.col("user_id") % 50).cast("string")))
    left, right = e.where("event_id % 7 = 0").select("event_id", "grp", "ts"), e.where("event_id % 7 != 0").select("grp", F.col("ts").alias("rts"), F.col("event_id").alias("rid"))
    return j.asof_join(left, right, "grp", "ts", "rts", "rid", direction).select("event_id", "matched")


for _d in ("backward", "forward", "nearest"):
    query(_asof_sql(_d), f"asof_{_d}")(partial(_asof, direction=_d))


_MINUTES = "(SELECT event_id, epoch_us(ts) / CAST(1000000 AS DOUBLE) AS lo, epoch_us(ts) / CAST(1000000 AS DOUBLE) + 60 AS hi FROM events)"


@query(f"SELECT a.event_id AS a_id, b.event_id AS b_id FROM {_MINUTES} a JOIN {_MINUTES} b ON a.lo <= b.hi AND b.lo <= a.hi WHERE a.event_id <> b.event_id")
def interval_overlap_join_events(spark, sf_dir):
    """The whole table against itself: ordered pairs of different events whose minutes (ts to 60 s later, ends included) meet."""
    at = F.unix_micros(F.col("ts").cast("timestamp")) / F.lit(1000000.0)
    a, b = (i.table(spark, sf_dir, "events").select(F.col("event_id").alias(f"{n}_id"), at.alias(f"{n}_lo"), (at + 60.0).alias(f"{n}_hi")) for n in "ab")
    return j.interval_overlap_join(a, b, 60.0).where("a_id != b_id").select("a_id", "b_id")


@query(f"WITH {UNIFORM} SELECT q AS region, bucket_id FROM (VALUES (0, 0.1::DOUBLE, 0.2::DOUBLE), (1, 0.3::DOUBLE, 0.7::DOUBLE), (2, 0.85::DOUBLE, 0.9::DOUBLE)) v(q, a, b), buckets WHERE lo0 <= b AND hi0 >= a AND lo1 <= b AND hi1 >= a")
def range_join_nodes(spark, sf_dir):
    """Query regions against bucket regions: the few regions are the broadcast side."""
    buckets = build_middle(i.uniform_points(spark, sf_dir), POINTS).buckets
    regions = spark.createDataFrame([(0, 0.1, 0.2), (1, 0.3, 0.7), (2, 0.85, 0.9)], "region int, a double, b double")
    return buckets.join(F.broadcast(regions), F.expr("lo0 <= b AND hi0 >= a AND lo1 <= b AND hi1 >= a")).select("region", "bucket_id")


@query(f"""SELECT s.id, c_mktsegment, n_name, {d.pub('dist')} AS dist_u, scan_rank FROM (SELECT *, row_number() OVER (ORDER BY dist, id) AS scan_rank FROM (SELECT *, {DIST2} AS dist FROM {d.uniform()} ORDER BY dist, id LIMIT 100)) s
LEFT JOIN customer ON o_custkey = c_custkey LEFT JOIN nation ON c_nationkey = n_nationkey""")
def scan_enriched_join(spark, sf_dir):
    """Attributes are fetched for the scan's rows only."""
    rows = distance_scan(i.uniform_points(spark, sf_dir), P, spec=PointSpec("id", ("x", "y")), max_objects=100)
    c, n = i.table(spark, sf_dir, "customer"), i.table(spark, sf_dir, "nation")
    return rows.join(c, rows.o_custkey == c.c_custkey, "left").join(n, F.col("c_nationkey") == F.col("n_nationkey"), "left").select("id", "c_mktsegment", "n_name", g.published(F.col("dist")).alias("dist_u"), "scan_rank")
