"""Pieces of DuckDB SQL that mirror the derived inputs and distances."""

from __future__ import annotations


def u(key: str, j: int, salt: str = "") -> str:
    text = f"CAST({key} AS VARCHAR)" + (f" || '{salt}'" if salt else "")
    return f"(CAST(CAST('0x' || substr(md5({text}), {8 * j + 1}, 8) AS BIGINT) AS DOUBLE) / CAST(4294967296 AS DOUBLE))"


def d(v: float) -> str:
    return f"CAST({v!r} AS DOUBLE)"


def euclid(coords, p) -> str:
    parts = [f"({c} - {d(v) if isinstance(v, float) else v}) * ({c} - {d(v) if isinstance(v, float) else v})" for c, v in zip(coords, p)]
    return f"sqrt({' + '.join(parts)})"


def mindist(lo, hi, p) -> str:
    gaps = [f"greatest({a} - {d(v)}, {d(v)} - {b}, CAST(0 AS DOUBLE))" for a, b, v in zip(lo, hi, p)]
    return f"sqrt({' + '.join(f'{g} * {g}' for g in gaps)})"


def maxdist(lo, hi, p) -> str:
    far = [f"greatest(abs({d(v)} - {a}), abs({d(v)} - {b}))" for a, b, v in zip(lo, hi, p)]
    return f"sqrt({' + '.join(f'{g} * {g}' for g in far)})"


def pub(x: str) -> str:
    return f"CAST(floor(({x}) * CAST(1000000 AS DOUBLE)) AS BIGINT)"


def uniform(k: int = 2) -> str:
    names = ["x", "y", "z", "u4", "u5", "u6", "u7", "u8"][:k]
    cols = ", ".join(f"{u('o_orderkey', j % 4, '' if j < 4 else 'a')} AS {n}" for j, n in enumerate(names))
    return f"(SELECT o_orderkey AS id, {cols}, o_orderpriority, o_orderstatus, o_totalprice, o_custkey FROM orders)"


ORDER_POINTS = f"""(SELECT o_orderkey AS id, (o_totalprice - {d(1000.0)}) / {d(499000.0)} AS x,
  CAST(date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS DOUBLE) / {d(2405.0)} AS y, o_orderstatus, o_orderpriority, o_custkey, o_totalprice FROM orders)"""
PART_POINTS = f"""(SELECT p_partkey AS id, CAST(p_size AS DOUBLE) / {d(50.0)} AS x, (p_retailprice - {d(900.0)}) / {d(100.0)} AS y, p_type, p_brand, p_size, p_retailprice FROM part)"""
EVENT_POINTS = f"""(SELECT event_id AS id, (CAST(floor(epoch(ts)) AS DOUBLE) - {d(1704067200.0)}) / {d(2592000.0)} AS x, value / {d(1000.0)} AS y, event_type, props, user_id, ts, value FROM events)"""
DUPLICATES = f"(SELECT *, l_quantity / {d(50.0)} AS x, l_discount / {d(0.1)} AS y FROM lineitem)"
_DAY = f"CAST(date_diff('day', DATE '1995-01-01', CAST(l_shipdate AS DATE)) AS DOUBLE) / {d(2500.0)}"
SPANS = f"""(SELECT l_orderkey AS id, min({_DAY}) AS lo0, max({_DAY}) AS hi0, min(l_extendedprice / {d(105000.0)}) AS lo1, max(l_extendedprice / {d(105000.0)}) AS hi1,
  min(l_quantity / {d(50.0)}) AS lo2, max(l_quantity / {d(50.0)}) AS hi2 FROM lineitem GROUP BY l_orderkey)"""
SHAPE_POINTS = f"(SELECT l_orderkey AS id, {_DAY} AS x, l_extendedprice / {d(105000.0)} AS y FROM lineitem)"


def boxes(k: int = 2) -> str:
    h = f"power({d(2.5)} / (SELECT count(*) FROM orders), {d(1.0 / k)})" if k != 1 else f"({d(2.5)} / (SELECT count(*) FROM orders))"
    c = [u("o_orderkey", j) for j in range(k)]
    e = [f"({h} * {u('o_orderkey', 2 + j) if k < 3 else u('o_orderkey', j, 'a')})" for j in range(k)]
    return "(SELECT o_orderkey AS id, " + ", ".join(f"{c[j]} - {e[j]} AS lo{j}, {c[j]} + {e[j]} AS hi{j}" for j in range(k)) + " FROM orders)"


def ranked(rows: str, dist: str, cols: str, ties: str = "id", where: str = "true", limit: int | None = None) -> str:
    """SELECT cols, dist_u, scan_rank in the order of distance, ties."""
    cut = f" LIMIT {limit}" if limit is not None else ""
    return f"SELECT {cols}, {pub('dist')} AS dist_u, row_number() OVER (ORDER BY dist, {ties}) AS scan_rank FROM (SELECT *, {dist} AS dist FROM {rows} WHERE {where} ORDER BY dist, {ties}{cut})"
