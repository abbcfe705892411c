"""The worked example, and the set-based order and counters against two real heaps."""

import math
import random

from proxscan.objects import PointSpec
from proxscan.operators import cost
from proxscan.operators.baselines import k_nearest_by_balls
from proxscan.operators.stepper import Node, split_tree, walk
from proxscan.plans.directory import build_middle
from proxscan.plans.opening import opening_order


def example():
    """Six buckets on [0, 100]^2: 1|2 at x = 50, 2|3 at y = 60, 1|4 at y = 45, 4|5 at y = 55, 2|6 at y = 30."""
    b = {n: Node(lo, hi, number=n) for n, (lo, hi) in {1: ((0, 0), (50, 45)), 4: ((0, 45), (50, 55)), 5: ((0, 55), (50, 100)), 2: ((50, 0), (100, 30)), 6: ((50, 30), (100, 60)), 3: ((50, 60), (100, 100))}.items()}
    upper = Node((0, 45), (50, 100), (b[4], b[5]))
    left, lower = Node((0, 0), (50, 100), (b[1], upper)), Node((50, 0), (100, 60), (b[2], b[6]))
    return Node((0, 0), (100, 100), (left, Node((50, 0), (100, 100), (lower, b[3])))), b


def test_example_order_and_radii():
    root, buckets = example()
    rng = random.Random(1)
    for n, b in buckets.items():
        b.objects = [((rng.uniform(b.lo[0], b.hi[0]), rng.uniform(b.lo[1], b.hi[1])), 10 * n + k) for k in range(5)]
    for rule, radii in (("frontier", [5, 10, 14.142, 22.361, 25, math.inf]), ("last_opened", [0, 5, 10, 14.142, 22.361, math.inf])):
        w = walk(root, (60, 35), rule)
        assert w.opened == [6, 2, 1, 4, 5, 3]
        assert all(a == b or abs(a - b) < 1e-3 for a, b in zip(w.radii, radii))
        every = sorted((math.dist(at, (60, 35)), i) for b in buckets.values() for at, i in b.objects)
        assert w.order == [i for _, i in every]
        assert w.region_inserts == len(buckets) - 1 and w.object_inserts == 30


def _points(n, seed):
    rng = random.Random(seed)
    return [((rng.random(), rng.random()), i) for i in range(n)]


def test_counters_equal_heaps(spark):
    points, p = _points(600, 4), (0.3, 0.6)
    w = walk(split_tree(points, 10, (0.0, 0.0), (1.0, 1.0)), p, "frontier", "best_first")
    df = spark.createDataFrame([(i, *at) for at, i in points], "id long, x double, y double")
    made = build_middle(df, PointSpec("id", ("x", "y")), 10)
    lo, hi = made.region(False)
    rows = cost.steps(made.buckets, made.data.select(made.spec.distance(p).alias("dist")), p, lo, hi).orderBy("step").collect()
    # regions at the same distance may open in either order, which moves a step's count by one bucket at most
    assert len(rows) == len([n for n in w.opened]) and max(abs(r["waiting"] - c) for r, c in zip(rows, w.candidates)) <= 10
    assert sum(r["waiting"] == c for r, c in zip(rows, w.candidates)) > 0.7 * len(rows)
    assert all(abs((r["safe"] if r["safe"] is not None else math.inf) - x) < 1e-12 or r["safe"] is None and x == math.inf for r, x in zip(rows, w.radii))
    assert sum(r["n_rows"] for r in rows) == 600


def test_rules_give_the_same_order():
    points, p = _points(800, 9), (0.9, 0.05)
    tree = split_tree(points, 7, (0.0, 0.0), (1.0, 1.0))
    expected = [i for _, i in sorted((math.dist(at, p), i) for at, i in points)]
    for rule in ("frontier", "last_opened"):
        for descent in ("nearer", "best_first"):
            assert walk(tree, p, rule, descent).order == expected


def test_last_opened_waits_a_step_longer(spark):
    df = spark.createDataFrame([(i, *at) for at, i in _points(300, 2)], "id long, x double, y double")
    made = build_middle(df, PointSpec("id", ("x", "y")), 10)
    lo, hi = made.region(False)
    a = {r["step"]: r["safe"] for r in opening_order(made.buckets, (0.5, 0.5), lo, hi).collect()}
    b = {r["step"]: r["safe"] for r in opening_order(made.buckets, (0.5, 0.5), lo, hi, "last_opened").collect()}
    assert all(b[s] is None or b[s] <= a[s] for s in a)


def test_k_nearest_by_balls_looks_at_few():
    import numpy as np

    x = np.random.default_rng(3).random((2000, 2))
    p = np.array([0.2, 0.7])
    expected = sorted((float(((a - p) ** 2).sum()), k) for k, a in enumerate(x))[:20]
    looks = []
    for refined in (False, True):
        found, looked = k_nearest_by_balls(x, np.arange(2000), p, 20, refined)
        assert [k for _, k in found] == [k for _, k in expected]
        looks.append(looked)
    assert looks[1] <= looks[0] < 400


def test_model_values():
    printed = {1: 20, 16: 38, 256: 109, 4096: 395, 16384: 775, 65536: 1537, 100000: 1895}
    assert all(abs(cost.candidate_bound(10, n) - v) <= 2 for n, v in printed.items())
    assert abs(cost.crossed_regions(100_000, 10, 256) * 10 * cost.LN2 / 2 - cost.candidate_bound_stepped(100_000, 10, 256)) < 1e-9
