"""Registered queries read their whole tables, whatever the ids."""

import datetime
import math
import random

import pytest

from proxscan import workloads
from proxscan.sources import inputs

workloads.load()
KEYS = [1, 1999, 2000, 4999, 5000, 99_999, 100_000, 100_001, 7_000_000_000]


@pytest.fixture(scope="module")
def sf_dir(spark, tmp_path_factory):
    d = str(tmp_path_factory.mktemp("sf"))
    rows = [(k, 1, "F", 2000.0, datetime.datetime(1996, 2, 1 + n), "1-URGENT") for n, k in enumerate(KEYS)]
    spark.createDataFrame(rows, "o_orderkey long, o_custkey long, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string").write.parquet(f"{d}/orders.parquet")
    return d


@pytest.mark.parametrize("name", ["scan_full_rank", "base_sort", "base_topk", "scan_boxes", "sql_scan"])
def test_uniform_inputs_are_all_orders(spark, sf_dir, name):
    assert sorted(r["id"] for r in workloads.QUERIES[name](spark, sf_dir).collect()) == KEYS


def test_published_number_is_an_argument(spark, sf_dir):
    below = [k for k in KEYS if k < inputs.N_UNIFORM]
    for made in (inputs.uniform_points, inputs.uniform_boxes):
        assert sorted(r["id"] for r in made(spark, sf_dir, upto=inputs.N_UNIFORM).collect()) == below


def test_projections_give_every_order(spark, sf_dir):
    days = {r["id"]: (r["day"], r["month"]) for r in workloads.QUERIES["time_axis_days"](spark, sf_dir).collect()}
    assert days == {k: ((datetime.date(1996, 2, 1 + n) - datetime.date(1995, 1, 1)).days, 199602) for n, k in enumerate(KEYS)}
    boxes = {r["id"]: r for r in inputs.uniform_boxes(spark, sf_dir).collect()}
    got = workloads.QUERIES["sql_box_functions"](spark, sf_dir).collect()
    assert sorted(r["id"] for r in got) == KEYS
    for r in got:
        b = boxes[r["id"]]
        sides = [(b[f"lo{d}"], b[f"hi{d}"], v) for d, v in enumerate(inputs.P2)]
        least, most = (math.hypot(*(f(lo, hi, v) for lo, hi, v in sides)) for f in (lambda lo, hi, v: max(lo - v, v - hi, 0.0), lambda lo, hi, v: max(abs(v - lo), abs(v - hi))))
        assert abs(r["mind_u"] - least * 1e6) <= 1 and abs(r["maxd_u"] - most * 1e6) <= 1


def test_overlap_join_of_whole_tables(spark, tmp_path):
    rng = random.Random(3)
    start = datetime.datetime(2024, 1, 1)
    at = {k: rng.randrange(3_000) * 1000 for k in range(150)} | {150: 0, 151: 60_000, 152: 120_001}
    spark.createDataFrame([(k, start + datetime.timedelta(milliseconds=ms)) for k, ms in at.items()], "event_id long, ts timestamp_ntz").write.parquet(f"{tmp_path}/events.parquet")
    got = [(r["a_id"], r["b_id"]) for r in workloads.QUERIES["interval_overlap_join_events"](spark, str(tmp_path)).collect()]
    assert sorted(got) == sorted((a, b) for a in at for b in at if a != b and abs(at[a] - at[b]) <= 60_000)
