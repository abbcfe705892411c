"""Streams replayed from events, with the batch SQL of the same rows where the result is final."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions import geometry as g
from ..objects import PointSpec
from ..operators.joins import within_distance_join
from ..plans.directory import build_middle, insert
from ..sources import inputs as i
from ..streaming import streams as s
from . import duck as d
from . import query
from .directories import SKEW

AT = (0.5, 0.02)
PARTS = 3
DIST = d.euclid(("x", "y"), AT)


def _stream(spark, sf_dir):
    e = i.event_points(spark, sf_dir).select("id", "x", "y", "event_type", "user_id", F.col("ts").cast("timestamp").alias("at"))
    return s.replayed(e, PARTS, F.col("id") % PARTS)


def _out(df, *more):
    return df.select(*more, F.unix_timestamp("start").alias("start"), "n", "id", g.published(F.col("dist")).alias("dist_u"))


@query(f"SELECT start, count(*) AS n, first(id ORDER BY dist, id) AS id, {d.pub('min(dist)')} AS dist_u FROM (SELECT *, {DIST} AS dist, CAST(floor(epoch(ts)) AS BIGINT) // 86400 * 86400 AS start FROM {d.EVENT_POINTS}) GROUP BY start")
def stream_window_knn(spark, sf_dir):
    return _out(s.drain(s.nearest_in_windows(_stream(spark, sf_dir), AT, "1 day"), "complete", "tumbling"))


@query(f"SELECT start, count(*) AS n, first(id ORDER BY dist, id) AS id, {d.pub('min(dist)')} AS dist_u FROM (SELECT *, {DIST} AS dist, unnest([CAST(floor(epoch(ts)) AS BIGINT) // 43200 * 43200, CAST(floor(epoch(ts)) AS BIGINT) // 43200 * 43200 - 43200]) AS start FROM {d.EVENT_POINTS}) GROUP BY start")
def stream_sliding_knn(spark, sf_dir):
    return _out(s.drain(s.nearest_in_windows(_stream(spark, sf_dir), AT, "1 day", "12 hours"), "complete", "sliding"))


@query(f"""WITH e AS (SELECT *, {DIST} AS dist, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY event_type ORDER BY ts) <= 1800000000 THEN 0 ELSE 1 END AS fresh FROM {d.EVENT_POINTS}),
s AS (SELECT *, sum(fresh) OVER (PARTITION BY event_type ORDER BY ts RANGE UNBOUNDED PRECEDING) AS session FROM e)
SELECT event_type, CAST(floor(epoch(min(ts))) AS BIGINT) AS start, count(*) AS n, first(id ORDER BY dist, id) AS id, {d.pub('min(dist)')} AS dist_u FROM s GROUP BY event_type, session""")
def stream_session_knn(spark, sf_dir):
    return _out(s.drain(s.nearest_in_sessions(_stream(spark, sf_dir), AT, "30 minutes", "event_type"), "complete", "session"), "event_type")


@query()
def stream_late_rows(spark, sf_dir):
    """Days closed by a watermark of six hours; rows that come later than that are left out, so counts may be below the batch's."""
    return _out(s.drain(s.nearest_in_windows(_stream(spark, sf_dir), AT, "1 day", late="6 hours"), "append", "late"))


@query(f"SELECT event_type, nn_rank, id, {d.pub('dist')} AS dist_u FROM (SELECT *, row_number() OVER (PARTITION BY event_type ORDER BY dist, id) AS nn_rank FROM (SELECT *, {DIST} AS dist FROM {d.EVENT_POINTS})) WHERE nn_rank <= 3")
def stream_running_topk(spark, sf_dir):
    df = s.drain(s.running_topk(_stream(spark, sf_dir), AT, 3, "event_type"), "update", "topk")
    # the last update of each key and rank: distances only shrink
    last = df.groupBy("event_type", "nn_rank").agg(F.min(F.struct("dist", "id")).alias("b"))
    return last.select("event_type", "nn_rank", F.col("b.id").alias("id"), g.published(F.col("b.dist")).alias("dist_u"))


@query(f"WITH {SKEW} SELECT bucket_id, CAST(n_rows AS BIGINT) AS n_rows FROM buckets")
def stream_insert(spark, sf_dir):
    spec = PointSpec("id", ("x", "y"))
    empty = build_middle(i.event_points(spark, sf_dir).select("id", "x", "y").limit(0), spec)

    def write(grown, path):
        grown.data.write.mode("overwrite").parquet(f"{path}/data")
        grown.buckets.write.mode("overwrite").parquet(f"{path}/buckets")

    def read(path):
        return type(empty)(spec, spark.read.parquet(f"{path}/data"), spark.read.parquet(f"{path}/buckets"), empty.capacity, empty.bits)

    grown = s.grown_directory(spark, _stream(spark, sf_dir), empty, lambda directory, batch: insert(directory, batch.select("id", "x", "y")), (write, read))
    return grown.buckets.select("bucket_id", "n_rows")


_CENTERS = "(VALUES (1, 0.2::DOUBLE, 0.02::DOUBLE), (2, 0.5::DOUBLE, 0.05::DOUBLE), (3, 0.8::DOUBLE, 0.1::DOUBLE)) c(qid, qx, qy)"


@query(f"SELECT qid, id, {d.pub('sqrt((x - qx) * (x - qx) + (y - qy) * (y - qy))')} AS dist_u FROM {_CENTERS}, {d.EVENT_POINTS} WHERE sqrt((x - qx) * (x - qx) + (y - qy) * (y - qy)) <= {d.d(0.02)}")
def stream_static_join(spark, sf_dir):
    centers = spark.createDataFrame([(1, 0.2, 0.02), (2, 0.5, 0.05), (3, 0.8, 0.1)], "qid int, qx double, qy double")
    near = within_distance_join(centers, _stream(spark, sf_dir), 0.02).select("qid", "id", "dist")
    return s.drain(near, "append", "static").select("qid", "id", g.published(F.col("dist")).alias("dist_u"))
