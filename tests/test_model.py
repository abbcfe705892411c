"""The model's queries follow the given table: its number of points, their distances and their places in the grid."""

import datetime
import hashlib
import math

import pytest

from proxscan import workloads
from proxscan.operators import cost

workloads.load()
TOTAL, SHIFT = 400, 7_000_000
NS = [1, 16, 256, TOTAL]


def _at(key):
    text = hashlib.md5(str(key).encode()).hexdigest()
    return tuple(int(text[8 * j : 8 * j + 8], 16) / 4294967296.0 for j in range(2))


@pytest.fixture(scope="module")
def sf_dir(spark, tmp_path_factory):
    d = str(tmp_path_factory.mktemp("sf"))
    rows = [(SHIFT + n, 1, "F", 2000.0, datetime.datetime(1996, 2, 1), "1-URGENT") for n in range(TOTAL)]
    spark.createDataFrame(rows, "o_orderkey long, o_custkey long, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string").write.parquet(f"{d}/orders.parquet")
    return d


def _brute(p=(0.108, 0.587), ns=NS):
    """n -> r, crossed, examined, by looking at every object of every cell."""
    points, edge = [_at(SHIFT + n) for n in range(TOTAL)], math.sqrt(10 * math.log(2) / TOTAL)
    dists, cells, out = sorted(math.dist(at, p) for at in points), {}, {}
    for x, y in points:
        cells.setdefault((int(x / edge), int(y / edge)), []).append((x, y))
    for n in ns:
        r, crossed, examined = dists[n - 1], 0, 0
        for c, members in cells.items():
            sides = [(k * edge, (k + 1) * edge, v) for k, v in zip(c, p)]
            near = min(math.hypot(*(max(lo - v, v - hi, 0.0) for lo, hi, v in sides)), *(math.dist(at, p) for at in members))
            far = math.hypot(*(max(abs(v - lo), abs(v - hi)) for lo, hi, v in sides))
            crossed += near < r <= far
            examined += len(members) if near <= r + 1e-12 else 0
        out[n] = (r, crossed, examined)
    return out


def _rows(spark, sf_dir, name):
    return {r["n"]: r for r in workloads.QUERIES[name](spark, sf_dir).collect()}


def test_stepped_bound_of_the_table(spark, sf_dir):
    got, expected = _rows(spark, sf_dir, "model_bound"), _brute()
    assert {n: (r["bound_u"], r["waiting"]) for n, r in got.items()} == {n: (math.floor(cost.candidate_bound_stepped(TOTAL, 10, n) * 1e6), expected[n][2] - n) for n in NS}
    assert got[TOTAL]["waiting"] == 0 < got[16]["waiting"]


def test_closed_bound_of_the_table(spark, sf_dir):
    got, expected = _rows(spark, sf_dir, "model_candidate_bound"), _brute()
    assert {n: (r["bound_u"], r["waiting"]) for n, r in got.items()} == {n: (math.floor(cost.candidate_bound(10, n) * 1e6), expected[n][2] - n) for n in NS}


def test_edge_and_radius_of_the_table(spark, sf_dir):
    got, expected = _rows(spark, sf_dir, "model_edge_radius"), _brute()
    assert {n: (r["edge_u"], r["radius_u"]) for n, r in got.items()} == {n: (math.floor(cost.cell_edge(TOTAL, 10) * 1e6), math.floor(cost.scan_radius(TOTAL, n) * 1e6)) for n in NS}
    assert all(abs(r["found_u"] - expected[n][0] * 1e6) <= 1 for n, r in got.items())


def test_crossed_regions_of_the_table(spark, sf_dir):
    got, expected = _rows(spark, sf_dir, "model_crossed"), _brute()
    assert {n: (r["crossed"], r["found"]) for n, r in got.items()} == {n: (cost.crossed_regions(TOTAL, 10, n), expected[n][1]) for n in NS}


def test_effort_of_the_table(spark, sf_dir):
    got, expected = _rows(spark, sf_dir, "model_effort"), _brute()
    want = {n: (int(cost.effort(10, n)), int(cost.effort_k(n, 3)), e, math.floor(e * math.log(max(e - n, 1)))) for n, (_, _, e) in expected.items()}
    assert {n: (r["effort"], r["effort_k3"], r["examined"], r["effort_found"]) for n, r in got.items()} == want


def test_circle_and_square_of_the_table(spark, sf_dir):
    p, edge, got = (0.508, 0.487), math.sqrt(10 * math.log(2) / TOTAL), _rows(spark, sf_dir, "model_circle_square")
    points, found = [_at(SHIFT + n) for n in range(TOTAL)], _brute(p, [16, 64, 256])
    assert sorted(got) == sorted(found)
    for n, (r, _, _) in found.items():
        want = [0, 0, 0, 0]
        for a in range(-20, 30):
            for b in range(-20, 30):
                gaps = [(max(k * edge - v, v - (k + 1) * edge, 0.0), max(abs(v - k * edge), abs(v - (k + 1) * edge))) for k, v in zip((a, b), p)]
                (near, far), (inf, supf) = map(lambda f: (f(gaps[0][0], gaps[1][0]), f(gaps[0][1], gaps[1][1])), (math.hypot, max))
                held = sum((int(x / edge), int(y / edge)) == (a, b) for x, y in points)
                for k, m in enumerate((near < r <= far, inf < r <= supf)):
                    want[k], want[k + 2] = want[k] + m, want[k + 2] + m * held
        row = got[n]
        assert [row["circle"], row["square"], row["circle_objects"], row["square_objects"]] == want
        assert row["circle"] <= row["square"] <= 4 * (math.floor(2 * r / edge) + 1)


def test_no_points(spark, sf_dir, tmp_path):
    spark.read.parquet(f"{sf_dir}/orders.parquet").where("o_orderkey < 0").write.parquet(f"{tmp_path}/orders.parquet")
    for name in ("model_bound", "model_candidate_bound", "model_circle_square", "model_crossed", "model_edge_radius", "model_effort"):
        assert _rows(spark, str(tmp_path), name) == {}


def test_radii_among_equal_distances(spark):
    dists = sorted([0.25] * 500 + [0.25 + 1e-9] * 3 + [0.0, 0.2500001, 1.0, 1.0, 7.5] + [k / 997 for k in range(200)])
    at = [1, 2, 51, 52, 300, 551, 552, 553, 554, 555, 600, len(dists) - 1, len(dists), len(dists) + 1]
    got = {r["n"]: r["r"] for r in cost.radii(spark.createDataFrame([(x,) for x in dists], "dist double"), at).collect()}
    assert got == {n: dists[n - 1] for n in at if n <= len(dists)}
