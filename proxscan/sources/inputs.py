"""The experiments' object sets, derived from the given tables with fixed domains."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

P2 = (0.108, 0.587)
#: Objects of the published tables; only comparisons with those pass it as ``upto``.
N_UNIFORM = 100_000
#: Of the boxes: summed area over the area of the space.
AREA_RATIO = 2.5


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def uniform(key: str, j: int, salt: str = "") -> Column:
    """The j-th of four numbers in [0, 1) that md5 of a key gives."""
    text = F.concat(F.col(key).cast("string"), F.lit(salt)) if salt else F.col(key).cast("string")
    return F.conv(F.substring(F.md5(text.cast("binary")), 8 * j + 1, 8), 16, 10).cast("double") / F.lit(4294967296.0)


def _orders(spark: SparkSession, sf_dir: str, upto: int | None) -> DataFrame:
    orders = table(spark, sf_dir, "orders")
    return orders if upto is None else orders.where(F.col("o_orderkey") < upto)


def uniform_points(spark: SparkSession, sf_dir: str, k: int = 2, upto: int | None = None) -> DataFrame:
    """id, x, y, ...: a uniform point for each order (of those below ``upto``); with the order's other columns."""
    names = ["x", "y", "z", "u4", "u5", "u6", "u7", "u8"][:k]
    orders = _orders(spark, sf_dir, upto)
    cols = [uniform("o_orderkey", d % 4, "" if d < 4 else "a").alias(n) for d, n in enumerate(names)]
    return orders.select(F.col("o_orderkey").alias("id"), *cols, "o_orderpriority", "o_orderstatus", "o_totalprice", "o_custkey")


def box_half(n: int, k: int) -> float:
    return (AREA_RATIO / n) ** (1.0 / k)


def uniform_boxes(spark: SparkSession, sf_dir: str, k: int = 2, n: int | None = None, upto: int | None = None) -> DataFrame:
    """id, lo0, hi0, ... of each order (of those below ``upto``): boxes with uniform centers and half extensions in [0, H], so that their summed volume is about 2.5."""
    orders = _orders(spark, sf_dir, upto)
    n = orders.count() if n is None else n
    h = box_half(n, k)
    df = orders.select(F.col("o_orderkey").alias("id"), *[uniform("o_orderkey", d).alias(f"c{d}") for d in range(k)], *[(F.lit(h) * (uniform("o_orderkey", 2 + d) if k < 3 else uniform("o_orderkey", d, "a"))).alias(f"h{d}") for d in range(k)])
    return df.select("id", *[(F.col(f"c{d}") - F.col(f"h{d}")).alias(f"lo{d}") for d in range(k)], *[(F.col(f"c{d}") + F.col(f"h{d}")).alias(f"hi{d}") for d in range(k)])


def order_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders as (price, day) in the unit square."""
    o = table(spark, sf_dir, "orders")
    return o.select(
        F.col("o_orderkey").alias("id"), ((F.col("o_totalprice") - 1000.0) / 499000.0).alias("x"),
        (F.datediff(F.col("o_orderdate").cast("date"), F.lit("1995-01-01").cast("date")).cast("double") / 2405.0).alias("y"), "o_orderstatus", "o_orderpriority", "o_custkey", "o_totalprice",
    )


def part_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts as (size, price) in the unit square."""
    return table(spark, sf_dir, "part").select(
        F.col("p_partkey").alias("id"), (F.col("p_size").cast("double") / 50.0).alias("x"), ((F.col("p_retailprice") - 900.0) / 100.0).alias("y"), "p_type", "p_brand", "p_size", "p_retailprice"
    )


def event_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events as (second, value) in the unit square; skewed in the second dimension."""
    e = table(spark, sf_dir, "events")
    seconds = F.unix_timestamp(F.col("ts").cast("timestamp")).cast("double") - F.lit(1704067200.0)
    return e.select(F.col("event_id").alias("id"), (seconds / 2592000.0).alias("x"), (F.col("value") / 1000.0).alias("y"), "event_type", "props", "user_id", "ts", "value")


def power_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Uniform points pushed towards the origin."""
    return uniform_points(spark, sf_dir).select("id", (F.col("x") * F.col("x")).alias("x"), (F.col("y") * F.col("y") * F.col("y")).alias("y"))


def duplicate_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Line items as (quantity, discount): few distinct points, many times each."""
    i = table(spark, sf_dir, "lineitem")
    return i.select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", (F.col("l_quantity") / 50.0).alias("x"), (F.col("l_discount") / 0.1).alias("y"), "l_quantity", "l_discount")


def order_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per order, the spans of ship day, price and quantity of its line items: boxes in up to three dimensions."""
    i = table(spark, sf_dir, "lineitem")
    day = F.datediff(F.col("l_shipdate").cast("date"), F.lit("1995-01-01").cast("date")).cast("double") / 2500.0
    dims = [day, F.col("l_extendedprice") / 105000.0, F.col("l_quantity") / 50.0]
    return i.groupBy(F.col("l_orderkey").alias("id")).agg(*[F.min(c).alias(f"lo{d}") for d, c in enumerate(dims)], *[F.max(c).alias(f"hi{d}") for d, c in enumerate(dims)])


def order_shapes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per order, its line items as points (ship day, price) in order, with their bounding box."""
    i = table(spark, sf_dir, "lineitem")
    day = F.datediff(F.col("l_shipdate").cast("date"), F.lit("1995-01-01").cast("date")).cast("double") / 2500.0
    pts = i.select(F.col("l_orderkey").alias("id"), F.struct(day.alias("x"), (F.col("l_extendedprice") / 105000.0).alias("y")).alias("p"))
    return pts.groupBy("id").agg(
        F.array_sort(F.collect_list("p")).alias("parts"), F.min("p.x").alias("x_lo"), F.max("p.x").alias("x_hi"), F.min("p.y").alias("y_lo"), F.max("p.y").alias("y_hi")
    )


def unit_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), F.col("embedding").cast("array<double>").alias("v"), "label")


DOC_TERMS = ("the", "of", "and", "to", "a", "in", "is", "that")
DOC_POINT = (0.15, 0.08, 0.06, 0.05, 0.04, 0.03, 0.03, 0.02)


def term_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """English documents as relative frequencies of eight terms among their [a-z]+ words."""
    d = table(spark, sf_dir, "documents").where("lang = 'en'")
    w = F.regexp_extract_all(F.lower("text"), F.lit("[a-z]+"), F.lit(0))
    d = d.select(F.col("doc_id").alias("id"), w.alias("w")).where(F.size("w") > 0)
    return d.select("id", F.array(*[F.expr(f"cast(size(filter(w, t -> t = '{x}')) as double) / cast(size(w) as double)") for x in DOC_TERMS]).alias("v"))
