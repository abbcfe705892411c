"""Directories: buckets, lookup, pages, split rules, insertion, opening order and safe radii."""

from __future__ import annotations

from functools import partial

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import geometry as g
from ..objects import PointSpec
from ..plans import directory as p
from ..plans import nodes
from ..plans.opening import opening_order
from ..sources import inputs as i
from . import duck as d
from . import query

POINTS = PointSpec("id", ("x", "y"))
BITS = p.BITS
DEPTH = 2 * BITS


def buckets_sql(points: str, capacity: int = 10, coords: tuple[str, str] = ("x", "y")) -> str:
    """CTEs cells (id, x, y, code), fits (code, level, prefix) and buckets (bucket_id, level, prefix, n_rows, lo.., hi.., tight..)."""
    cell = lambda c: f"CAST(least(greatest(ceil({c} * {d.d(float(1 << BITS))}) - 1, 0), {(1 << BITS) - 1}) AS BIGINT)"
    bits = " + ".join(f"((({'cx' if lv % 2 == 0 else 'cy'} >> {BITS - 1 - lv // 2}) & 1) << {DEPTH - 1 - lv})" for lv in range(DEPTH))
    return f"""cells AS MATERIALIZED (SELECT *, {bits} AS code FROM (SELECT *, {cell(coords[0])} AS cx, {cell(coords[1])} AS cy FROM {points})),
codes AS MATERIALIZED (SELECT code, count(*) AS n FROM cells GROUP BY code),
pre AS MATERIALIZED (SELECT code, n, level, code >> ({DEPTH} - level) AS prefix FROM (SELECT code, n, unnest(range(0, {DEPTH + 1})) AS level FROM codes)),
cnt AS MATERIALIZED (SELECT level, prefix, sum(n) AS total FROM pre GROUP BY level, prefix),
fit AS MATERIALIZED (SELECT pre.code, min(pre.level) AS level FROM pre JOIN cnt ON pre.level = cnt.level AND pre.prefix = cnt.prefix WHERE total <= {capacity} OR pre.level = {DEPTH} GROUP BY pre.code),
fits AS MATERIALIZED (SELECT code, level, code >> ({DEPTH} - level) AS prefix FROM fit),
placed AS MATERIALIZED (SELECT cells.*, level, prefix, prefix << ({DEPTH} - level) AS bucket_id FROM cells JOIN fits USING (code)),
buckets AS MATERIALIZED (SELECT bucket_id, level, prefix, count(*) AS n_rows, min({coords[0]}) AS tight_lo0, max({coords[0]}) AS tight_hi0, min({coords[1]}) AS tight_lo1, max({coords[1]}) AS tight_hi1,
  floor(min(CAST(cx >> ({BITS} - (level + 1) // 2) AS DOUBLE))) / power(2, (level + 1) // 2) AS lo0, (floor(min(CAST(cx >> ({BITS} - (level + 1) // 2) AS DOUBLE))) + 1) / power(2, (level + 1) // 2) AS hi0,
  floor(min(CAST(cy >> ({BITS} - level // 2) AS DOUBLE))) / power(2, level // 2) AS lo1, (floor(min(CAST(cy >> ({BITS} - level // 2) AS DOUBLE))) + 1) / power(2, level // 2) AS hi1
  FROM placed GROUP BY bucket_id, level, prefix)"""


UNIFORM = buckets_sql(d.uniform())
P = i.P2


def _uniform(spark, sf_dir, capacity=10) -> p.SplitDirectory:
    return p.build_middle(i.uniform_points(spark, sf_dir), POINTS, capacity)


def _u(*columns: str) -> list:
    return [g.published(F.col(c)).alias(f"{c}_u") for c in columns]


def _us(*columns: str) -> str:
    return ", ".join(f"{d.pub(c)} AS {c}_u" for c in columns)


_BOUNDS = ("lo0", "hi0", "lo1", "hi1", "tight_lo0", "tight_hi0", "tight_lo1", "tight_hi1")


@query(f"WITH {UNIFORM} SELECT bucket_id, CAST(level AS BIGINT) AS level, CAST(n_rows AS BIGINT) AS n_rows, {_us(*_BOUNDS)} FROM buckets")
def dir_buckets_middle(spark, sf_dir):
    return _uniform(spark, sf_dir).buckets.select("bucket_id", F.col("level").cast("bigint"), "n_rows", *_u(*_BOUNDS))


@query(f"WITH {UNIFORM} SELECT id, bucket_id FROM placed")
def dir_locate(spark, sf_dir):
    points = i.uniform_points(spark, sf_dir)
    return p.locate(p.build_middle(points, POINTS), points.select("id", "x", "y")).select("id", "bucket_id")


@query(f"WITH {UNIFORM} SELECT CAST(sum(n_rows) AS BIGINT) AS n_objects, count(*) AS n_buckets, CAST(floor(sum(n_rows) * {d.d(1e6)} / (count(*) * {d.d(10.0)})) AS BIGINT) AS utilisation_u, CAST(max(level) AS BIGINT) AS deepest, CAST(count(*) FILTER (n_rows > 10) AS BIGINT) AS overflow_buckets FROM buckets")
def dir_utilisation(spark, sf_dir):
    return _uniform(spark, sf_dir).stats()


@query(f"""WITH {UNIFORM}, up AS (SELECT (CAST(1 AS BIGINT) << level::INT) | prefix AS heap, level, unnest(range(0, level + 1)) AS up FROM buckets),
nodes AS MATERIALIZED (SELECT heap >> up::INT AS node, max(up = 0) AS is_bucket, count(*) AS n, min(level - up) AS level FROM up GROUP BY ALL),
units AS MATERIALIZED (SELECT n.* FROM nodes n JOIN nodes a ON a.node = n.node >> 1 WHERE n.n <= 26 AND a.n > 26),
over AS MATERIALIZED (SELECT node, count(*) AS n FROM (SELECT node >> up::INT AS node FROM (SELECT node, unnest(range(1, level + 1)) AS up FROM units)) GROUP BY node)
SELECT node, 'leaf' AS kind, CAST(n AS BIGINT) AS n_references FROM units WHERE NOT is_bucket
UNION ALL SELECT o.node, 'upper', CAST(o.n AS BIGINT) FROM over o JOIN over a ON a.node = o.node >> 1 WHERE o.n <= 26 AND a.n > 26""")
def dir_pages(spark, sf_dir):
    """External pages of the directory, with what each refers to."""
    return nodes.pages(nodes.node_table(_uniform(spark, sf_dir))).select("node", "kind", F.col("n_references").cast("bigint").alias("n_references"))


@query(f"""WITH {UNIFORM}, up AS (SELECT prefix, level, n_rows, unnest(range(0, level)) AS node_level FROM buckets)
SELECT CAST(node_level AS BIGINT) AS node_level, prefix >> (level - node_level)::INT AS node_prefix, CAST(sum(n_rows) AS BIGINT) AS n_rows, count(*) AS n_buckets FROM up GROUP BY ALL""")
def dir_inner_nodes(spark, sf_dir):
    return p.inner_nodes(_uniform(spark, sf_dir)).select(F.col("node_level").cast("bigint").alias("node_level"), "node_prefix", "n_rows", "n_buckets")


@query(f"WITH {UNIFORM} SELECT bucket_id, CAST(n_rows AS BIGINT) AS n_rows, {_us('tight_lo0', 'tight_hi1')} FROM buckets")
def dir_insert(spark, sf_dir):
    """Two thirds of the points first, then the rest: the same buckets as all at once."""
    points = i.uniform_points(spark, sf_dir)
    first = p.build_middle(points.where("id % 3 != 0"), POINTS)
    return p.insert(first, points.where("id % 3 = 0")).buckets.select("bucket_id", "n_rows", *_u("tight_lo0", "tight_hi1"))


DUP = buckets_sql(d.DUPLICATES)


@query(f"WITH {DUP} SELECT bucket_id, CAST(n_rows AS BIGINT) AS n_rows, n_rows > 10 AS overflow FROM buckets")
def dir_overflow(spark, sf_dir):
    rows = i.duplicate_points(spark, sf_dir).select("l_orderkey", "x", "y")
    return p.build_middle(rows, PointSpec("l_orderkey", ("x", "y"))).buckets.select("bucket_id", "n_rows", "overflow")


SKEW = buckets_sql(d.EVENT_POINTS)


@query(f"WITH {SKEW} SELECT bucket_id, CAST(n_rows AS BIGINT) AS n_rows FROM buckets")
def dir_skew_middle(spark, sf_dir):
    return p.build_middle(i.event_points(spark, sf_dir).select("id", "x", "y"), POINTS).buckets.select("bucket_id", "n_rows")


def _rule(spark, sf_dir, split) -> DataFrame:
    """Totals of a data-dependent directory: every object is in one bucket and no bucket that could be parted is too full."""
    made = p.level_directory(i.event_points(spark, sf_dir).select("id", "x", "y"), POINTS, 10, split)
    return made.stats()


for _r in ("mean", "median", "widest", "max_variance", "principal"):
    query(None, f"dir_{_r}")(partial(_rule, split=_r))


def _order_sql(lo: str, hi: str, last: bool = False) -> str:
    m = d.mindist((f"{lo}0", f"{lo}1"), (f"{hi}0", f"{hi}1"), P)
    safe = "CASE WHEN lead(mind) OVER (ORDER BY mind, bucket_id) IS NOT NULL THEN mind END" if last else "lead(mind) OVER (ORDER BY mind, bucket_id)"
    return f"WITH {UNIFORM} SELECT bucket_id, row_number() OVER (ORDER BY mind, bucket_id) AS step, {d.pub('mind')} AS mind_u, {d.pub(safe)} AS safe_u FROM (SELECT *, {m} AS mind FROM buckets)"


def _opening(spark, sf_dir, tight, rule):
    made = _uniform(spark, sf_dir)
    lo, hi = made.region(tight)
    return opening_order(made.buckets, P, lo, hi, rule).select("bucket_id", "step", *_u("mind", "safe"))


query(_order_sql("lo", "hi"), "opening_order_cells")(partial(_opening, tight=False, rule="frontier"))
query(_order_sql("tight_lo", "tight_hi"), "opening_order_tight")(partial(_opening, tight=True, rule="frontier"))
query(_order_sql("lo", "hi", last=True), "safe_radii_last_opened")(partial(_opening, tight=False, rule="last_opened"))
query(_order_sql("tight_lo", "tight_hi"), "safe_radii_frontier")(partial(_opening, tight=True, rule="frontier"))
