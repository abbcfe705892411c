"""Scans against brute force: degenerate inputs, regions, spaces, joins, bounds."""

import math
import random

import pytest
from pyspark.sql import functions as F

from proxscan.functions import geometry as g
from proxscan.functions.regions import Ball, Polygon, Ray, Rect, Sector
from proxscan.objects import IntervalSpec, PointSpec, ShapeSpec
from proxscan.operators.joins import asof_join, knn_join, within_distance_join
from proxscan.operators.scan import closest, distance_scan, explain_scan, open_cursor
from proxscan.plans.directory import build_middle, insert, interval_directory, level_directory, locate
from proxscan.plans.ranks import ranked, running

SPEC = PointSpec("id", ("x", "y"))
SCHEMA = "id long, x double, y double"


@pytest.fixture(scope="module")
def points(spark):
    rng = random.Random(5)
    rows = [(i, rng.random(), rng.random() ** 3) for i in range(400)] + [(400 + i, 0.25, 0.5) for i in range(30)]
    return spark.createDataFrame(rows, SCHEMA).cache(), rows


def brute(rows, p):
    return [i for _, i in sorted((math.dist((x, y), p), i) for i, x, y in rows)]


@pytest.mark.parametrize("p", [(0.25, 0.5), (0.9, 0.9), (-1.0, 3.0), (0.5, 0.0)])
def test_all_strategies(points, p):
    df, rows = points
    made = build_middle(df, SPEC, 10)
    expected = brute(rows, p)
    ids = lambda d: [r["id"] for r in d.orderBy("scan_rank").collect()]
    assert ids(distance_scan(df, p, spec=SPEC)) == expected
    for strategy in ("brute", "one_shot", "two_touch", "waves"):
        assert ids(distance_scan(made, p, max_objects=37, strategy=strategy)) == expected[:37]
    odd = [i for i in expected if i % 5 == 0]
    assert ids(distance_scan(made, p, max_objects=20, where="id % 5 = 0")) == odd[:20]


def test_degenerate(spark, points):
    df, rows = points
    none = spark.createDataFrame([], SCHEMA)
    assert distance_scan(none, (0.0, 0.0), spec=SPEC).count() == 0
    assert closest(none, (0.0, 0.0), spec=SPEC).count() == 0
    assert build_middle(none, SPEC).buckets.count() == 0
    broken = spark.createDataFrame([(1, None, 0.5), (2, float("nan"), 0.5), (3, 0.1, 0.2)], SCHEMA)
    assert [r["id"] for r in distance_scan(broken, (0.0, 0.0), spec=SPEC).collect()] == [3]
    assert distance_scan(df, (0.25, 0.5), spec=SPEC, max_distance=0.0).count() == 30
    assert distance_scan(df, (0.25, 0.5), spec=SPEC, max_objects=10_000).count() == len(rows)
    assert distance_scan(build_middle(df, SPEC), (0.25, 0.5), max_objects=5, where="id < 0").count() == 0
    assert closest(df, (0.25, 0.5), spec=SPEC).count() == 30
    assert distance_scan(df, (0.25, 0.5), spec=SPEC, max_objects=3, with_ties=True).count() == 30
    assert distance_scan(df, (0.0, 0.0), spec=SPEC, within=Rect((2.0, 2.0), (3.0, 3.0))).count() == 0


def test_directory_invariants(points, spark):
    df, rows = points
    made = build_middle(df, SPEC, 10)
    b = made.buckets.collect()
    assert sum(r["n_rows"] for r in b) == len(rows)
    assert all(r["n_rows"] <= 10 or r["overflow"] for r in b) and any(r["overflow"] for r in b)
    assert all(r["lo0"] <= r["tight_lo0"] <= r["tight_hi0"] <= r["hi0"] and r["lo1"] <= r["tight_lo1"] <= r["tight_hi1"] <= r["hi1"] for r in b)
    a = insert(build_middle(df.where("id % 4 = 1"), SPEC, 10), df.where("id % 4 != 1"))
    key = lambda x: sorted((r["bucket_id"], r["level"], r["n_rows"]) for r in x)
    assert key(a.buckets.collect()) == key(b) and a.data.count() == len(rows)
    assert locate(made, df).where("bucket_id IS NULL").count() == 0
    border = spark.createDataFrame([(1, 0.5, 0.5), (2, 0.0, 0.0), (3, 1.0, 1.0)], SCHEMA)
    at = {r["id"]: r for r in build_middle(border, SPEC, 1).data.join(build_middle(border, SPEC, 1).buckets, "bucket_id").collect()}
    assert at[1]["hi0"] == 0.5 and at[3]["hi1"] == 1.0


@pytest.mark.parametrize("split", ["mean", "median", "widest", "max_variance"])
def test_other_rules(points, split):
    df, rows = points
    s = level_directory(df, SPEC, 10, split).stats().first()
    assert s["n_objects"] == len(rows) and s["overflow_buckets"] == 1


def test_regions_never_lose_rows(points):
    df, _ = points
    boxes = build_middle(df, SPEC, 10)
    rows = boxes.data.join(boxes.buckets, "bucket_id")
    lo, hi = ["tight_lo0", "tight_lo1"], ["tight_hi0", "tight_hi1"]
    for region in (Rect((0.1, 0.1), (0.4, 0.6)), Ball((0.3, 0.3), 0.2), Polygon(((0.1, 0.1), (0.9, 0.2), (0.4, 0.8))), Sector((0.2, 0.1), 5.0, 80.0, 0.7), Sector((0.5, 0.5), 100.0, 200.0)):
        inside = rows.where(region.rows(["x", "y"]))
        assert inside.count() > 0 and inside.where(~region.boxes(lo, hi)).count() == 0
    assert rows.where(g.mindist(lo, hi, (0.7, 0.1)) > SPEC.distance((0.7, 0.1))).count() == 0
    assert rows.where(g.maxdist(lo, hi, (0.7, 0.1)) < SPEC.distance((0.7, 0.1))).count() == 0


def test_boxes_and_shapes(spark):
    rng = random.Random(8)
    rows = [(i, x := rng.random(), y := rng.random(), x + rng.random() / 4, y + rng.random() / 4) for i in range(150)]
    df = spark.createDataFrame(rows, "id long, lo0 double, lo1 double, hi0 double, hi1 double")
    spec, p = IntervalSpec("id", ("lo0", "lo1"), ("hi0", "hi1")), (0.4, 0.4)
    gap = lambda a, b, v: max(a - v, v - b, 0.0)
    expected = [i for _, i in sorted((math.hypot(gap(a, c, p[0]), gap(b, d, p[1])), i) for i, a, b, c, d in rows)]
    assert [r["id"] for r in distance_scan(df, p, spec=spec).orderBy("scan_rank").collect()] == expected
    made = interval_directory(df, spec, 10)
    assert made.stats().first()["n_objects"] == 150 and made.stats().first()["overflow_buckets"] == 0
    ray = df.where(Ray((0.0, 0.5), (1.0, 0.0)).boxes(["lo0", "lo1"], ["hi0", "hi1"])).count()
    assert ray == sum(b <= 0.5 <= d for _, _, b, _, d in rows)
    shapes = spark.createDataFrame([(1, [(0.0, 0.0), (1.0, 0.0)], 0.0, 1.0, 0.0, 0.0), (2, [(0.5, 0.4)], 0.5, 0.5, 0.4, 0.4)], "id long, parts array<struct<x:double,y:double>>, x_lo double, x_hi double, y_lo double, y_hi double")
    line = {r["id"]: r["dist"] for r in distance_scan(shapes, (0.5, 0.3), spec=ShapeSpec("id", "parts", "polyline")).collect()}
    dots = {r["id"]: r["dist"] for r in distance_scan(shapes, (0.5, 0.3), spec=ShapeSpec("id", "parts")).collect()}
    assert line[1] == pytest.approx(0.3) and dots[1] == pytest.approx(math.hypot(0.5, 0.3)) and line[2] == dots[2] == pytest.approx(0.1)


def test_cursor_stops(points):
    df, rows = points
    cursor = open_cursor(build_middle(df, SPEC, 10), (0.7, 0.2), first=16)
    got = []
    for row in cursor:
        got.append(row["id"])
        if len(got) == 60:
            cursor.stop()
    assert got == brute(rows, (0.7, 0.2))[:60] and cursor.cost()["rings"] < 5


def test_joins(spark, points):
    df, rows = points
    q = spark.createDataFrame([(1, 0.1, 0.1), (2, 0.9, 0.9), (3, 0.25, 0.5), (4, 5.0, 5.0)], "qid long, qx double, qy double")
    got = {(r["qid"], r["nn_rank"]): r["id"] for r in knn_join(q, df, 4, len(rows)).collect()}
    for qid, x, y in ((1, 0.1, 0.1), (2, 0.9, 0.9), (3, 0.25, 0.5), (4, 5.0, 5.0)):
        assert [got[qid, k] for k in (1, 2, 3, 4)] == brute(rows, (x, y))[:4]
    pairs = {(r["qid"], r["id"]) for r in within_distance_join(q, df, 0.1).collect()}
    assert pairs == {(k, i) for k, a, b in ((1, 0.1, 0.1), (2, 0.9, 0.9), (3, 0.25, 0.5)) for i, x, y in rows if math.dist((a, b), (x, y)) <= 0.1}
    left = spark.createDataFrame([(1, "a", 10), (2, "a", 3), (3, "b", 5)], "n long, k string, t long")
    right = spark.createDataFrame([("a", 4, 40), ("a", 9, 90), ("a", 12, 120)], "k string, rt long, v long")
    assert {r["n"]: r["matched"] for r in asof_join(left, right, "k", "t", "rt", "v").collect()} == {1: 90, 2: None, 3: None}
    assert {r["n"]: r["matched"] for r in asof_join(left, right, "k", "t", "rt", "v", "forward").collect()} == {1: 120, 2: 40, 3: None}


def test_ranks_with_ties(spark):
    df = spark.createDataFrame([(i, float(i % 7)) for i in range(500)], "id long, d double")
    got = {r["id"]: r["scan_rank"] for r in ranked(df, "d", "id").collect()}
    assert [i for i, _ in sorted(got.items(), key=lambda x: x[1])] == [i for _, i in sorted((i % 7, i) for i in range(500))]
    total = {r["id"]: r["s"] for r in running(df, "d", ["id"], {"s": F.lit(2)}).collect()}
    assert total == {i: 2 * n for i, n in got.items()}


def test_bounded_scan_plan(points):
    df, _ = points
    plan = explain_scan(df, (0.5, 0.5), spec=SPEC, max_objects=10)
    assert "TakeOrderedAndProject" in plan
