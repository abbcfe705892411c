"""The nodes of a directory as a table, and the order in which a scan takes them from its region queue.

A node's number is that of its place in a binary tree: the root is 1, the sons of k are 2k and 2k + 1. So ancestors are shifts, and
the table follows from the buckets alone: each bucket's line goes up to all nodes above it and is added up there. Both
queues of the sequential walk then follow without walking: a node's distance is never below that of the one above it, so
nodes leave the region queue in order of their distances.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.geometry import mindist
from ..sources.shared import bounded, written
from .directory import SplitDirectory
from .ranks import running

#: References that a directory page holds. The published work doesn't state it; with 26 its page counts come out within 8 % from n = 4,096 on.
REFERENCES = 26


def heap_number(level: str = "level", prefix: str = "prefix") -> Column:
    return F.expr(f"shiftleft(1L, cast({level} as int)) | {prefix}")


def node_table(directory: SplitDirectory) -> DataFrame:
    """node, level, is_bucket, bucket_id (null for inner nodes), sons, n_rows, n_buckets, and lo.., hi.., tight_lo.., tight_hi..: the union of
    the regions of all buckets below. Sons without objects are no nodes."""
    k = directory.spec.k
    sides = [(f"{t}{side}{d}", F.min if side == "lo" else F.max) for t in ("", "tight_") for side in ("lo", "hi") for d in range(k)]
    own = directory.buckets.withColumn("heap", heap_number())
    up = own.select("level", "n_rows", "bucket_id", "heap", *[n for n, _ in sides], F.explode(F.expr("sequence(0, cast(level as int))")).alias("up"))
    up = up.withColumn("node", F.expr("shiftright(heap, up)"))
    below = F.expr("if(up = 0, 2, cast(shiftright(heap, up - 1) & 1L as int))")  # which son the bucket is under
    return up.groupBy("node").agg(
        F.min(F.col("level") - F.col("up")).cast("int").alias("level"), F.max(F.col("up") == 0).alias("is_bucket"), F.max(F.when(F.col("up") == 0, F.col("bucket_id"))).alias("bucket_id"),
        (F.max((below == 0).cast("int")) + F.max((below == 1).cast("int"))).alias("sons"),
        F.sum("n_rows").cast("bigint").alias("n_rows"), F.count("*").cast("bigint").alias("n_buckets"), *[f(n).alias(n) for n, f in sides],
    )


def with_parent(nodes: DataFrame, *columns: str) -> DataFrame:
    """``nodes`` with the given columns of each node's parent as above_...; a parent has two sons at most, so no key is hot."""
    above = nodes.select(F.col("node").alias("_above"), *[F.col(c).alias(f"above_{c}") for c in columns])
    return nodes.join(above, F.expr("shiftright(node, 1)") == F.col("_above"), "left").drop("_above")


def pages(nodes: DataFrame, references: int = REFERENCES) -> DataFrame:
    """External pages: node (the page's topmost), kind (leaf, upper), n_references.

    A leaf page is a largest subtree of at most ``references`` buckets, but not a single bucket; an upper page is a largest subtree above leaf pages with
    at most as many references to leaf pages and to buckets outside of them. What is above upper pages stays in memory.
    """
    small = F.col("n_buckets") <= references
    marked = with_parent(nodes.select("node", "is_bucket", "n_buckets"), "n_buckets")
    units = marked.where(small & (F.col("above_n_buckets") > references))  # leaf pages, and buckets outside
    leaves = units.where("NOT is_bucket").select("node", F.lit("leaf").alias("kind"), F.col("n_buckets").alias("n_references"))
    up = units.select(F.explode(F.expr("transform(sequence(1, length(bin(node)) - 1), i -> shiftright(node, i))")).alias("node"))
    counted = with_parent(up.groupBy("node").agg(F.count("*").alias("n_references")), "n_references")
    upper = counted.where((F.col("n_references") <= references) & (F.col("above_n_references") > references)).select("node", F.lit("upper").alias("kind"), "n_references")
    return leaves.unionByName(upper)


def region_of(nodes: DataFrame, k: int, p: Sequence[float], tight_for: str) -> DataFrame:
    """``nodes`` with ``d``, the distance of the region by which a node is queued.

    tight_for: ``references`` measures buckets by the region of what is stored and inner nodes by the union of
    cells; ``all`` and ``none`` measure all nodes one way. In each of them no node is nearer than the one above it. (Were topmost nodes of pages measured by what is stored
    too, cells below them could be nearer than they are.)
    """
    cells = mindist([f"lo{d}" for d in range(k)], [f"hi{d}" for d in range(k)], p)
    tight = mindist([f"tight_lo{d}" for d in range(k)], [f"tight_hi{d}" for d in range(k)], p)
    if tight_for == "references":
        return nodes.withColumn("d", F.when(F.col("is_bucket"), tight).otherwise(cells))
    if tight_for not in ("all", "none"):
        raise ValueError(tight_for)
    return nodes.withColumn("d", tight if tight_for == "all" else cells)


def _greedy(nodes: DataFrame) -> DataFrame:
    """One line for each bucket: the walk steps down from the ``head`` taken from the queue, always to the nearer son, and queues the other ones."""
    other = nodes.select(F.col("node").alias("_other"), F.col("d").alias("_d"))
    n = nodes.join(other, F.expr("node ^ 1L") == F.col("_other"), "left")
    n = n.withColumn("pair", F.col("_other").isNotNull() & (F.col("node") > 1))
    # a lone son is stepped to without a choice; at equal distances the lower one is nearer
    n = n.withColumn("near", (F.col("node") > 1) & (~F.col("pair") | (F.col("d") < F.col("_d")) | (F.col("d") == F.col("_d")) & (F.expr("node & 1L") == 0)))
    table = written(n.select("node", "level", "d", "pair", "near", "is_bucket", "bucket_id", "n_rows", "page"), "nodes")
    paths = table.where("is_bucket").select("bucket_id", "n_rows", F.explode(F.expr("transform(sequence(0, level), i -> shiftright(node, i))")).alias("node"))
    on = bounded(table.select("node", "level", "d", "pair", "near", "page"), 48)
    chain = paths.join(on, "node").groupBy("bucket_id", "n_rows").agg(F.array_sort(F.collect_list(F.struct("level", "node", "d", "pair", "near", "page"))).alias("path"))
    head = F.expr("array_max(transform(path, (x, i) -> if(x.near, -1, i)))")
    chain = chain.withColumn("at", head).withColumn("tail", F.expr("slice(path, at + 2, size(path))"))
    return chain.select(
        F.expr("path[at].node").alias("node"), F.expr("path[at].level").alias("level"), F.expr("path[at].d").alias("d"), "bucket_id", "n_rows",
        F.expr("cast(size(filter(tail, x -> x.pair)) - 1 as bigint)").alias("change"), F.expr("cast(size(filter(slice(path, at + 1, size(path)), x -> x.page)) as bigint)").alias("loaded"),
    )


def events(directory: SplitDirectory, p: Sequence[float], tight_for: str = "references", descent: str = "best_first", references: int = REFERENCES) -> DataFrame:
    """What a full scan takes from its region queue, in order: step, bucket_id (null for inner nodes), n_rows (0 for inner nodes), d, change (regions queued less the one taken),
    queue (regions waiting afterwards), opened, examined and loaded (buckets, objects and external pages until then), and next_d (null at the end).

    descent: ``best_first`` queues all sons of a node and takes the first; ``nearer`` steps down to the nearer son at once and queues the other.
    """
    nodes = node_table(directory)
    nodes = written(nodes, "nodes")
    top = pages(nodes, references).select("node", F.lit(True).alias("page"))
    nodes = region_of(nodes.join(top, "node", "left").withColumn("page", F.coalesce("page", F.lit(False))), directory.spec.k, p, tight_for)
    if descent == "best_first":
        rows = nodes.select("node", "level", "d", "bucket_id", F.when(F.col("is_bucket"), F.col("n_rows")).otherwise(0).cast("bigint").alias("n_rows"), F.when(F.col("is_bucket"), -1).otherwise(F.col("sons") - 1).cast("bigint").alias("change"), F.col("page").cast("bigint").alias("loaded"))
    elif descent == "nearer":
        rows = _greedy(nodes)
    else:
        raise ValueError(descent)
    return queue_order(written(rows, "queue-events"))


def queue_order(rows: DataFrame) -> DataFrame:
    """Lines (node, level, d, bucket_id, n_rows, change, loaded) of what is taken from a region queue, in order and added up."""
    made = running(rows.withColumnRenamed("loaded", "page_root"), "d", ["level", "node"], {"step": F.lit(1), "queue": F.col("change"), "opened": F.col("bucket_id").isNotNull().cast("int"), "examined": F.col("n_rows"), "loaded": F.col("page_root")})
    made = written(made.select("step", "node", "bucket_id", "n_rows", "d", "change", (F.col("queue") + 1).alias("queue"), "opened", "examined", "loaded"), "queue-order")
    return made.join(made.select((F.col("step") - 1).alias("step"), F.col("d").alias("next_d")), "step", "left")


def packed_events(nodes: DataFrame, k: int, p: Sequence[float]) -> DataFrame:
    """The same for a tree of any fan-out with overlapping regions (``packed_nodes``): all sons of a node are queued, the first region is taken. No pages."""
    d = mindist([f"tight_lo{x}" for x in range(k)], [f"tight_hi{x}" for x in range(k)], p)
    leaf = F.col("bucket_id").isNotNull()
    # nearer the root first where distances are equal
    return queue_order(written(nodes.select("node", (-F.col("level")).alias("level"), d.alias("d"), "bucket_id", F.when(leaf, F.col("n_rows")).otherwise(0).cast("bigint").alias("n_rows"), (F.col("sons") - 1).cast("bigint").alias("change"), F.lit(0).cast("bigint").alias("loaded")), "queue-events"))


__all__ = ["REFERENCES", "events", "heap_number", "node_table", "packed_events", "pages", "queue_order", "region_of", "with_parent"]
