"""Uniform shuffle into shards of exact size, by a hypergeometric communication matrix.

1. Every input partition permutes its own rows (a sort on seeded keys, no exchange).
2. The matrix "rows of partition i that go to shard j" is drawn from the law it has under a
   uniform permutation of all rows: a binary tree over the partitions, at whose nodes each
   shard's capacity is divided among the two halves by multivariate hypergeometric draws.
3. A row's place in its partition and the partition's line of the matrix give its shard.
4. After the exchange the rows of a shard are permuted again, in many small random buckets.

All of it is DataFrame and SQL expressions. Whole rows go through both permutations and the exchange.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .storage import written

SHARDS = 24
SEED = 7041
#: Rows of one bucket of the second permutation, and the least number of buckets of a shard.
BUCKET_ROWS = 50_000
LEAST_BUCKETS = 16
_LOCAL_BITS = 33  # monotonically_increasing_id keeps a row's place in its partition in these


def _let(name: str, value: str, body: str) -> str:
    return f"transform(array({value}), {name} -> {body})[0]"


def hypergeometric_sql(total: str, good: str, drawn: str, u: str) -> str:
    """SQL for one hypergeometric draw: how many of ``good`` among ``total`` are in a sample of ``drawn``.

    Inversion of the distribution from its mode outwards with the ratio of neighbouring
    probabilities; it looks 12 standard deviations and 40 steps to both sides (what lies beyond
    has less mass than a double can tell from 0). ``u``: uniform in [0, 1).
    """
    fields = (
        f"named_struct('m', {total}, 'k', {good}, 'n', {drawn}, 'u', {u},"
        f" 'lo', greatest(0L, {drawn} - ({total} - {good})), 'hi', least({drawn}, {good}),"
        f" 'w', cast(ceil(12 * sqrt(greatest(0D, {drawn} * (cast({good} as double) / greatest({total}, 1L))"
        f" * (1D - cast({good} as double) / greatest({total}, 1L)) * cast({total} - {drawn} as double) / greatest({total} - 1L, 1L)))) as bigint) + 40L,"
        f" 'mode', cast(floor(({drawn} + 1D) * ({good} + 1D) / ({total} + 2D)) as bigint))"
    )
    up = "a.w * (cast(q.k - x as double) * (q.n - x)) / ((x + 1D) * (q.m - q.k - q.n + x + 1D))"
    down = "a.w * (cast(x as double) * (q.m - q.k - q.n + x)) / ((q.k - x + 1D) * (q.n - x + 1D))"
    rising, falling = "sequence(q.c, q.b)", "if(q.c > q.a, sequence(q.c, q.a + 1L, -1L), cast(array() as array<bigint>))"
    bounds = (
        "named_struct('m', p.m, 'k', p.k, 'n', p.n, 'u', p.u, 'c', greatest(p.lo, least(p.hi, p.mode)),"
        " 'a', greatest(p.lo, greatest(p.lo, least(p.hi, p.mode)) - p.w), 'b', least(p.hi, greatest(p.lo, least(p.hi, p.mode)) + p.w))"
    )
    start = "named_struct('w', 1D, 's', 0D)"
    find = "named_struct('w', 1D, 's', 0D, 'r', cast(null as bigint))"
    sums = (
        f"named_struct('up', aggregate({rising}, {start}, (a, x) -> named_struct('w', {up}, 's', a.s + a.w), a -> a.s),"
        f" 'down', aggregate({falling}, {start}, (a, x) -> named_struct('w', {down}, 's', a.s + {down}), a -> a.s))"
    )
    rise = f"coalesce(aggregate({rising}, {find}, (a, x) -> named_struct('w', {up}, 's', a.s + a.w, 'r', coalesce(a.r, if(a.s + a.w > t, x, null))), a -> a.r), q.b)"
    fall = f"coalesce(aggregate({falling}, {find}, (a, x) -> named_struct('w', {down}, 's', a.s + {down}, 'r', coalesce(a.r, if(a.s + {down} > t - z.up, x - 1L, null))), a -> a.r), q.a)"
    pick = _let("t", "q.u * (z.up + z.down)", f"if(t < z.up, {rise}, {fall})")
    return _let("p", fields, _let("q", bounds, _let("z", sums, pick)))


def _split(level: int, shards: int, seed: int) -> Column:
    """Of a node's capacities ``c``, those of its left half with ``n_left`` rows."""
    u = f"cast(pmod(xxhash64({seed}, {level}, node, j), 4503599627370496L) as double) / 4503599627370496D"
    draw = hypergeometric_sql("st.m", "c[j]", "st.n", u)
    return F.expr(
        f"aggregate(sequence(0, {shards - 1}), named_struct('n', n_left, 'm', aggregate(c, 0L, (a, x) -> a + x), 'out', cast(array() as array<bigint>)),"
        f" (st, j) -> {_let('d', draw, "named_struct('n', st.n - d, 'm', st.m - c[j], 'out', concat(st.out, array(d)))")}, st -> st.out)"
    )


def communication_matrix(counts: DataFrame, capacities: list[int], top: int, seed: int = SEED) -> DataFrame:
    """``counts`` (pid, n) with pid below ``top`` -> (pid, c): how many rows each shard takes from the partition.

    The rows sum to n and the columns to ``capacities``; the matrix has the law of a uniform
    permutation. One small join for each level of the tree over the partitions.
    """
    levels = max(0, (top - 1).bit_length())
    caps = F.array(*[F.lit(int(c)).cast("bigint") for c in capacities])
    nodes = counts.sparkSession.range(1).select(F.lit(0).cast("bigint").alias("node"), caps.alias("c"))
    for level in range(1, levels + 1):
        left = (
            counts.groupBy(F.shiftright("pid", levels - level).alias("child")).agg(F.sum("n").alias("n_left"))
            .where(F.col("child") % 2 == 0).select(F.shiftright("child", 1).alias("node"), "n_left")
        )
        halves = nodes.join(left, "node", "left").withColumn("n_left", F.coalesce("n_left", F.lit(0).cast("bigint")))
        halves = halves.withColumn("x", _split(level, len(capacities), seed))
        nodes = halves.select(
            F.explode(F.expr("array(named_struct('node', node * 2, 'c', x), named_struct('node', node * 2 + 1, 'c', zip_with(c, x, (a, b) -> a - b)))")).alias("h")
        ).select("h.node", "h.c").where("exists(c, k -> k > 0)")
    return nodes.withColumnRenamed("node", "pid")


def sharded_rows(docs: DataFrame, shards: int = SHARDS, seed: int = SEED, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Deal all rows of ``docs`` into ``shards`` shards of sizes at most one apart, as a uniform shuffle.

    Returns all columns of ``docs``, whatever their names, and _shard and _slot (0.. without gaps in each shard). Null
    ids, repeated rows and ties are kept, each row in one place; an empty table gives no rows.
    """
    text = F.coalesce(F.col(text_col).cast("string"), F.lit("")).cast("binary")
    local = F.xxhash64(F.lit(seed), F.col(id_col), F.crc32(text), F.octet_length(text).cast("bigint") + 8)
    placed = written(
        docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), local.alias("key")).sortWithinPartitions("key")
        .select("row", F.monotonically_increasing_id().alias("place")),
        "shard-rows",
    ).select("row", F.shiftright("place", _LOCAL_BITS).alias("pid"), F.col("place").bitwiseAND((1 << _LOCAL_BITS) - 1).alias("pos"))
    # one line a partition of the input, read again by each level of the tree
    counts = written(placed.groupBy("pid").agg(F.count("*").alias("n")), "shard-counts")
    n, last = counts.agg(F.coalesce(F.sum("n"), F.lit(0)), F.max("pid")).first()
    capacities = [n // shards + (j < n % shards) for j in range(shards)]
    matrix = written(communication_matrix(counts, capacities, (last or 0) + 1, seed), "shard-matrix")
    ends = F.expr("transform(sequence(1, size(c)), i -> aggregate(slice(c, 1, i), 0L, (a, x) -> a + x))")
    buckets = max(LEAST_BUCKETS, -(-n // (shards * BUCKET_ROWS)))
    # one line a partition of the input: broadcast, so that the rows move once only, to their shards
    dealt = (
        placed.join(F.broadcast(matrix.select("pid", ends.alias("ends"))), "pid")
        .select("row", "pid", "pos", F.expr("size(filter(ends, e -> e <= pos))").alias("shard"), F.xxhash64(F.lit(seed + 1), "pid", "pos").alias("key"))
        .withColumn("bucket", F.pmod(F.shiftright("key", 20), F.lit(buckets)))
    )
    before = Window.partitionBy("shard").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    sizes = dealt.groupBy("shard", "bucket").agg(F.count("*").alias("k"))
    offsets = written(sizes.select("shard", "bucket", F.coalesce(F.sum("k").over(before), F.lit(0)).alias("before")), "shard-offsets")
    inside = F.row_number().over(Window.partitionBy("shard", "bucket").orderBy("key", "pid", "pos"))
    return dealt.withColumn("inside", inside).join(F.broadcast(offsets), ["shard", "bucket"]).select(
        "row.*", F.col("shard").alias("_shard"), (F.col("before") + F.col("inside") - 1).cast("bigint").alias("_slot")
    )


def uniform_shards(docs: DataFrame, shards: int = SHARDS, seed: int = SEED, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """What lies where in sharded_rows: doc_id, size (UTF-8 bytes plus 8; null text: 8), text_crc32 (null: as empty), law,
    shard, slot and grown_shard (null), from the rows that came to the shards."""
    rows = sharded_rows(docs, shards, seed, id_col, text_col)
    text = F.coalesce(F.col(text_col).cast("string"), F.lit("")).cast("binary")
    return rows.select(
        F.col(id_col).alias("doc_id"), (F.octet_length(text).cast("bigint") + 8).alias("size"), F.crc32(text).alias("text_crc32"), F.lit("rows").alias("law"),
        F.col("_shard").alias("shard"), F.col("_slot").alias("slot"), F.lit(None).cast("int").alias("grown_shard"),
    )
