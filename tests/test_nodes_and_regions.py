"""Node tables against the sequential walk, exact regions against sampling, joins and directories against brute force."""

import datetime
import math
import os
import random

import pytest
from pyspark.sql import functions as F

from proxscan.functions.regions import Ball, Polygon, Ray, Rect, Sector
from proxscan.objects import IntervalSpec, PointSpec, ShapeSpec, VectorSpec
from proxscan.operators import cost, joins
from proxscan.operators.scan import closest, distance_scan
from proxscan.operators.stepper import Node, walk
from proxscan.plans import directory as p
from proxscan.plans import nodes
from proxscan.sources import shared

POINTS, BOXES = PointSpec("id", ("x", "y")), IntervalSpec("id", ("lo0", "lo1"), ("hi0", "hi1"))
OUTSIDE = (-0.3, -0.21)  # no two regions are equally far from here, unless one is inside the other


@pytest.fixture(scope="module")
def points(spark):
    rng = random.Random(3)
    return spark.createDataFrame([(k, rng.random(), rng.random() ** 2) for k in range(400)], "id long, x double, y double").cache()


@pytest.fixture(scope="module")
def boxes(spark):
    rng, rows = random.Random(4), []
    for k in range(250):
        x, y, a, b = rng.random(), rng.random(), 0.06 * rng.random(), 0.06 * rng.random()
        rows.append((k, x - a, y - b, x + a, y + b))
    return spark.createDataFrame(rows, "id long, lo0 double, lo1 double, hi0 double, hi1 double").cache()


def _tree(directory, distance, tight_for):
    """The directory as a tree of the sequential walk; each bucket's objects are on the x axis, as far from the point as they are."""
    table = {r["node"]: r for r in nodes.region_of(nodes.node_table(directory), 2, OUTSIDE, tight_for).collect()}
    held = {}
    for r in directory.data.select("bucket_id", "id", distance.alias("dist")).collect():
        held.setdefault(r["bucket_id"], []).append((r["dist"], r["id"]))

    def make(number):
        r = table[number]
        side = (OUTSIDE[0] + r["d"], OUTSIDE[1])  # a point as far away as the region
        node = Node(side, side, number=r["bucket_id"] or 0)
        if r["is_bucket"]:
            node.objects = [((OUTSIDE[0] + x, OUTSIDE[1]), i) for x, i in held[r["bucket_id"]]]
        node.sons = tuple(make(s) for s in (2 * number, 2 * number + 1) if s in table)
        return node

    return make(1), sum(len(x) for x in held.values())


@pytest.mark.parametrize(
    "kind, descent, tight_for",
    [("points", "best_first", "references"), ("points", "nearer", "references"), ("boxes", "best_first", "references"), ("boxes", "nearer", "references"), ("image", "best_first", "references"), ("boxes", "best_first", "none")],
)
def test_queue_events_are_those_of_the_walk(points, boxes, kind, descent, tight_for):
    spec = POINTS if kind == "points" else BOXES
    made = p.build_middle(points, POINTS, 7) if kind == "points" else p.interval_directory(boxes, BOXES, 7, "image" if kind == "image" else "interval")
    root, n = _tree(made, spec.distance(OUTSIDE), tight_for)
    seen = walk(root, OUTSIDE, "frontier", descent)
    got = cost.replay(nodes.events(made, OUTSIDE, tight_for, descent), made.data.select(spec.distance(OUTSIDE).alias("dist"))).where("bucket_id IS NOT NULL").orderBy("step").collect()
    assert sum(r["n_rows"] for r in got) == n == seen.object_inserts
    assert [r["bucket_id"] for r in got] == seen.opened
    assert [r["queue"] for r in got] == seen.regions
    # a bucket's waiting objects are all that were not delivered before
    assert all(abs(r["waiting"] - c) <= 1 for r, c in zip(got, seen.candidates))


def test_greedy_and_packed_counts(points, boxes):
    made = p.interval_directory(boxes, BOXES, 7)
    taken = nodes.events(made, OUTSIDE, descent="nearer")
    assert taken.agg((F.sum("change") + F.count("*"))).first()[0] == made.buckets.count() - 1
    leaves = p.packed_boxes(boxes, BOXES, 9)
    assert leaves.count() == leaves.select("bucket_id").distinct().count() == math.ceil(250 / 9) and leaves.agg(F.sum("n_rows")).first()[0] == 250
    order = nodes.packed_events(p.packed_nodes(leaves, 2, 4), 2, OUTSIDE)
    last = order.orderBy(F.col("step").desc()).first()
    assert last["queue"] == 0 and last["examined"] == 250 and order.where("next_d < d").count() == 0
    coded = p.with_coded_regions(made, 6).buckets.alias("c").join(made.buckets.alias("t"), "bucket_id")
    assert coded.where("c.tight_lo0 > t.tight_lo0 OR c.tight_hi0 < t.tight_hi0 OR c.tight_lo1 > t.tight_lo1 OR c.tight_hi1 < t.tight_hi1").count() == 0
    assert all(nodes.pages(nodes.node_table(p.build_middle(points, POINTS, 3)), 8).agg(F.max("n_references"), F.min("n_references")).first()[k] <= 8 for k in (0, 1))


def test_regions_are_exact_on_boxes(spark):
    rng, rows = random.Random(6), []
    for k in range(400):
        x, y, a, b = rng.random(), rng.random(), 0.2 * rng.random() ** 2, 0.2 * rng.random() ** 2
        rows.append((k, x, y, x + a, y + b))
    rows.append((400, 0.82, 0.70, 0.88, 0.78))
    df = spark.createDataFrame(rows, "id long, lo0 double, lo1 double, hi0 double, hi1 double")
    tri = ((0.1, 0.1), (0.9, 0.2), (0.4, 0.8))

    def in_triangle(x, y):
        s = [(bx - ax) * (y - ay) - (by - ay) * (x - ax) for (ax, ay), (bx, by) in zip(tri, tri[1:] + tri[:1])]
        return all(v >= 0 for v in s) or all(v <= 0 for v in s)

    def in_sector(x, y):
        r, t = math.hypot(x - 0.2, y - 0.1), math.degrees(math.atan2(y - 0.1, x - 0.2))
        return r <= 0.5 and 20 <= t <= 65

    for region, inside in ((Polygon(tri), in_triangle), (Sector((0.2, 0.1), 20.0, 65.0, 0.5), in_sector), (Ball((0.5, 0.5), 0.2), lambda x, y: math.hypot(x - 0.5, y - 0.5) <= 0.2)):
        got = {r["id"] for r in df.where(region.boxes(("lo0", "lo1"), ("hi0", "hi1"))).collect()}
        near = set()
        for k, a, b, c, d in rows:
            sample = [(a + (c - a) * i / 30, b + (d - b) * j / 30) for i in range(31) for j in range(31)]
            if any(inside(*s) for s in sample):
                near.add(k)
        assert near <= got and len(got - near) <= 4 and 400 not in got - near  # a grid misses what only just meets
    assert 400 not in {r["id"] for r in distance_scan(df, (0.5, 0.5), spec=BOXES, within=Polygon(tri)).collect()}


def test_shapes_meet_regions_themselves(spark):
    shapes = [(1, [(0.0, 0.0), (1.0, 1.0)]), (2, [(0.0, 0.0), (0.0, 1.0), (1.0, 1.0)]), (3, [(0.6, 0.6)]), (4, []), (5, [(0.5, None)]), (6, [(0.1, 0.1), (0.9, 0.1), (0.9, 0.9), (0.1, 0.9)])]
    df = spark.createDataFrame([(k, [{"x": x, "y": y} for x, y in s]) for k, s in shapes], "id long, parts array<struct<x:double,y:double>>")
    df = df.withColumns({"x_lo": F.array_min("parts.x"), "x_hi": F.array_max("parts.x"), "y_lo": F.array_min("parts.y"), "y_hi": F.array_max("parts.y")})
    ids = lambda kind, region: {r["id"] for r in distance_scan(df, (0.0, 0.0), spec=ShapeSpec("id", "parts", kind), within=region).collect()}
    square = Rect((0.55, 0.55), (0.65, 0.65))
    assert ids("multipoint", square) == {3} and ids("polyline", square) == {1, 3} and ids("polygon", square) == {1, 2, 3, 6}  # 2: its ring closes along the diagonal
    assert ids("polyline", Polygon(((0.4, 0.45), (0.6, 0.5), (0.45, 0.6)))) == {1} and ids("polyline", Ball((0.05, 0.5), 0.06)) == {2} and ids("polygon", Ball((0.05, 0.5), 0.06)) == {2, 6}
    assert ids("polyline", Sector((0.5, 0.2), 80.0, 100.0, 0.35)) == {1} and 2 in ids("polyline", Ray((-0.5, 0.5), (1.0, 0.0))) and 3 not in ids("polyline", Ray((-0.5, 0.5), (1.0, 0.0)))
    inside = {r["id"]: r["dist"] for r in distance_scan(df, (0.5, 0.4), spec=ShapeSpec("id", "parts", "polygon")).collect()}
    assert inside[6] == 0 and abs(inside[1] - 0.1 / math.sqrt(2)) < 1e-9 and set(inside) == {1, 2, 3, 6}


def test_rows_are_located_once_each(points):
    made = p.build_middle(points, POINTS, 10)
    again = points.where("id < 3").select(F.lit(1).cast("long").alias("id"), "x", "y")
    got = p.locate(made, again).collect()
    assert len(got) == 3 and {(r["x"], r["y"], r["bucket_id"]) for r in got} == {(r["x"], r["y"], r["bucket_id"]) for r in made.data.where("id < 3").collect()}


def test_broken_vectors_are_left_out(spark):
    rows = [(1, [1.0, None]), (2, [1.0]), (3, [1.0, 2.0]), (4, None), (5, [float("nan"), 1.0]), (6, [9.0, 9.0]), (7, [1.0, 2.0, 3.0])]
    df = spark.createDataFrame(rows, "id long, v array<double>")
    assert [r["id"] for r in distance_scan(df, [1.0, 2.0], spec=VectorSpec("id", "v")).orderBy("scan_rank").collect()] == [3, 6]
    assert [r["id"] for r in distance_scan(spark.createDataFrame([(1, 0.5, 0.5), (2, 0.1, 0.1)], "id long, x double, y double"), (0.0, 0.0), spec=POINTS, distance=F.when(F.col("id") == 2, F.col("x"))).collect()] == [2]


def test_equal_boxes_end_at_once(spark):
    df = spark.createDataFrame([(k, 0.2, 0.2, 0.4, 0.4) for k in range(30)] + [(100 + k, k / 50, 0.1, k / 50 + 0.01, 0.2) for k in range(40)], "id long, lo0 double, lo1 double, hi0 double, hi1 double")
    for split in ("interval", "image"):
        made = p.interval_directory(df, BOXES, 5, split)
        b = made.buckets.collect()
        assert sum(r["n_rows"] for r in b) == 70 and [r["n_rows"] for r in b if r["overflow"]] == [30] and max(r["level"] for r in b) < 40
        assert made.data.count() == 70 and made.data.columns == [*df.columns, "bucket_id"]
    halves = {r["bucket_id"]: r["n_rows"] for r in p.interval_directory(df, BOXES, 5, "image", max_levels=2).buckets.collect()}
    mid, top = 0.5, 0.1  # centers at the middle of the space, half extensions at the middle of 0 .. the greatest
    rows = [((r["lo0"] + r["hi0"]) / 2, (r["hi0"] - r["lo0"]) / 2) for r in df.collect()]
    expected = {}
    for c, h in rows:
        node = 2 * (2 + (c > mid)) + (h > top / 2)
        expected[node] = expected.get(node, 0) + 1
    assert halves == expected
    assert p.interval_directory(df.limit(0), BOXES, 5).buckets.count() == 0


@pytest.mark.parametrize("split", ["mean", "median", "widest", "max_variance", "principal"])
def test_level_rules_part_what_can_be_parted(spark, split):
    rng = random.Random(9)
    rows = [(k, x, 2 * x + 0.01 * rng.random()) for k in range(300) for x in [rng.random()]] + [(1000 + k, 0.5, 0.5) for k in range(25)]
    made = p.level_directory(spark.createDataFrame(rows, "id long, x double, y double"), POINTS, 8, split)
    b = made.buckets.collect()
    assert sum(r["n_rows"] for r in b) == len(rows) == made.data.select("id").distinct().count()
    assert all(r["n_rows"] <= 8 or (r["tight_lo0"], r["tight_lo1"]) == (r["tight_hi0"], r["tight_hi1"]) for r in b) and [r["n_rows"] for r in b if r["overflow"]] == [25]


def test_nearest_joins_by_brute_force(spark):
    rng = random.Random(10)
    pts = [(k, rng.random() ** 3, rng.random() ** 3) for k in range(120)] + [(500, 30.0, -20.0)]
    qs = [(k, rng.random(), rng.random()) for k in range(60)] + [(900, 55.0, 40.0), (901, -3.0, 0.2)]
    a, b = spark.createDataFrame(qs, "qid long, qx double, qy double"), spark.createDataFrame(pts, "id long, x double, y double")
    for k, some in ((3, pts), (5, pts[:4])):
        got = {(r["qid"], r["nn_rank"]): r["id"] for r in joins.knn_join(a, b.where(F.col("id").isin([x[0] for x in some])), k, len(some)).collect()}
        want = {(q, n): i for q, qx, qy in qs for n, (_, i) in enumerate(sorted((math.sqrt((x - qx) * (x - qx) + (y - qy) * (y - qy)), i) for i, x, y in some)[:k], 1)}
        assert got == want
    assert joins.knn_join(a, b.limit(0), 3, 0).count() == 0


def test_asof_over_buckets_of_time(spark):
    rng, start = random.Random(11), datetime.datetime(2024, 1, 1)
    at = lambda: start + datetime.timedelta(seconds=rng.randrange(40 * 3600))
    left = [(k, rng.choice("aab"), at()) for k in range(80)] + [(99, "c", start), (98, None, start)]
    right = [(rng.choice("aab"), at(), 1000 + k) for k in range(60)]
    a, b = spark.createDataFrame(left, "id long, g string, ts timestamp"), spark.createDataFrame(right, "g string, rts timestamp, v long")
    for direction in ("backward", "forward", "nearest"):
        got = {r["id"]: r["matched_at"] for r in joins.asof_join(a, b, "g", "ts", "rts", "v", direction).collect()}
        assert len(got) == len(left)
        for k, g, ts in left:
            own = [t for h, t, _ in right if h == g and (direction == "nearest" or (t <= ts if direction == "backward" else t >= ts))]
            assert got[k] == (min(own, key=lambda t: (abs(t - ts), t > ts)) if own else None)


def test_saved_parts_are_pruned(spark, points, tmp_path):
    from proxscan.operators.measure import run_cost
    from proxscan.sources.index_store import read_index, write_index

    write_index(p.build_middle(points, POINTS, 10), f"file://{tmp_path}/index", files=20)
    index = read_index(spark, f"file://{tmp_path}/index")
    made = distance_scan(index, (0.1, 0.1), max_objects=5)
    assert [r["id"] for r in made.orderBy("scan_rank").collect()] == [r["id"] for r in distance_scan(points, (0.1, 0.1), spec=POINTS, max_objects=5).orderBy("scan_rank").collect()]
    c = run_cost(distance_scan(index, (0.1, 0.1), max_objects=5))
    assert c["rows_out"] == 5 and c["files_read"] <= 6 and c["rows_read"] < 250
    tri = Polygon(((0.7, 0.7), (0.9, 0.7), (0.8, 0.9)))
    same = {r["id"] for r in closest(index, (0.1, 0.1), within=tri, where="id % 2 = 0").collect()}
    assert same == {r["id"] for r in closest(points, (0.1, 0.1), spec=POINTS, within=tri, where="id % 2 = 0").collect()}


def test_a_growing_directory_starts_again_where_it_stopped(spark, points, tmp_path):
    from proxscan.streaming import streams

    folder = f"file://{tmp_path}/grown"
    empty = p.build_middle(points.limit(0), POINTS, 10)

    def write(d, path):
        d.data.write.mode("overwrite").parquet(f"{path}/data")
        d.buckets.write.mode("overwrite").parquet(f"{path}/buckets")

    read = lambda path: p.SplitDirectory(POINTS, spark.read.parquet(f"{path}/data"), spark.read.parquet(f"{path}/buckets"), 10, empty.bits)
    inputs = f"{tmp_path}/in"
    stream = lambda: spark.readStream.schema(points.schema).option("maxFilesPerTrigger", 1).parquet(inputs)
    points.where("id < 200").coalesce(1).write.parquet(inputs)
    streams.grown_directory(spark, stream(), empty, p.insert, (write, read), folder)
    points.where("id >= 200").coalesce(1).write.mode("append").parquet(inputs)
    grown = streams.grown_directory(spark, stream(), empty, p.insert, (write, read), folder)
    assert {(r["bucket_id"], r["n_rows"]) for r in grown.buckets.collect()} == {(r["bucket_id"], r["n_rows"]) for r in p.build_middle(points, POINTS, 10).buckets.collect()}


def test_written_tables_can_be_removed(spark):
    path = shared.new_folder(spark, "gone")
    spark.range(3).write.parquet(path)
    kept = list(shared._MADE[:-1])
    shared._MADE[:] = [path]
    assert shared.remove_written(spark) == 1 and not os.path.exists(path.removeprefix("file://"))
    shared._MADE[:] = kept
