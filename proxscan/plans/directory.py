"""Split directories: binary partitions of the data space with buckets of bounded size at the leaves.

``middle`` splits every region at its middle, dimension by dimension in turn. It doesn't depend on
the order of insertion, so the whole directory follows from counts of path prefixes: one aggregation of the
finest cells and one roll-up over levels, without a loop over levels of the data. Other rules
(mean, median, widest, max_variance, interval) ask the objects of every overfull node where to split
and work level by level, with one aggregate of the still overfull rows for each.
"""

from __future__ import annotations

import math
from collections.abc import Sequence
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.geometry import maxdist, mindist
from ..objects import IntervalSpec, PointSpec
from ..sources.shared import BROADCAST_BYTES, bounded, written

BITS = 20
#: Rules that work level by level number buckets like nodes of a binary tree (1; 2, 3; 4 ..); the path is what is behind the highest bit.
_OWN_PREFIX = "bucket_id - shiftleft(1L, length(bin(bucket_id)) - 1)"


def cell(unit: Column, bits: int) -> Column:
    """Number of the half-open cell (i / 2^bits, (i + 1) / 2^bits] that holds a coordinate; 0 belongs to the first."""
    top = 1 << bits
    return F.least(F.greatest(F.ceil(unit * float(top)).cast("bigint") - 1, F.lit(0).cast("bigint")), F.lit(top - 1).cast("bigint"))


def path_code(spec: PointSpec, bits: int) -> Column:
    """The cells' bits in turn, first the highest of each: the path from the root to the finest cell."""
    cells = [cell(u, bits) for u in spec.unit()]
    depth = bits * spec.k
    parts = [F.shiftleft(F.shiftright(cells[level % spec.k], bits - 1 - level // spec.k).bitwiseAND(1), depth - 1 - level) for level in range(depth)]
    return reduce(lambda a, b: a.bitwiseOR(b), parts)


def cell_bounds(bucket_id: str, level: str, bits: int, k: int, d: int) -> tuple[Column, Column]:
    """Lower and upper bound, in unit coordinates, of a bucket's cell in dimension d: the dimension's bits, taken out of the path."""
    depth = bits * k
    number = F.expr(" | ".join(f"(shiftleft(shiftright({bucket_id}, {depth - 1 - lv}) & 1L, {bits - 1 - lv // k}))" for lv in range(d, depth, k)))
    low = number / float(1 << bits)
    return low, low + F.pow(F.lit(2.0), -F.floor((F.col(level) + (k - 1 - d)) / k))


@dataclass(frozen=True)
class SplitDirectory:
    """Buckets of a point set: bucket_id (path order), level, prefix, n_rows, overflow, lo0, hi0, ... and tight bounds.

    ``data`` are the objects with their bucket_id.
    """

    spec: PointSpec
    data: DataFrame
    buckets: DataFrame
    capacity: int
    bits: int
    nodes: DataFrame | None = None

    @property
    def depth(self) -> int:
        return self.bits * self.spec.k

    def stats(self) -> DataFrame:
        """n_objects, n_buckets, utilisation in millionths, deepest level, overflow buckets."""
        return self.buckets.agg(
            F.sum("n_rows").cast("bigint").alias("n_objects"), F.count("*").cast("bigint").alias("n_buckets"),
            F.floor(F.sum("n_rows") * 1000000.0 / (F.count("*") * float(self.capacity))).cast("bigint").alias("utilisation_u"),
            F.max("level").cast("bigint").alias("deepest"), F.sum(F.col("overflow").cast("bigint")).alias("overflow_buckets"),
        )

    def region(self, tight: bool = True) -> tuple[list[str], list[str]]:
        name = "tight_" if tight else ""
        return [f"{name}lo{d}" for d in range(self.spec.k)], [f"{name}hi{d}" for d in range(self.spec.k)]


#: Levels down to which buckets are few whatever the data: at most 2 ** (SHALLOW + 1) together.
SHALLOW = 16


def _cut(prefixes: DataFrame, depth: int, capacity: int, above: bool) -> tuple[DataFrame, DataFrame]:
    """Of (level, prefix, n) lines of nodes, added up: the nodes that are buckets, as they fit but the one above doesn't, and the nodes that don't fit.

    ``above``: whether the nodes above the first level given are known not to fit (else there are none). A node meets only the one above it, so no key has more than two lines.
    """
    nodes = written(prefixes.groupBy("level", "prefix").agg(F.sum("n").alias("total")).withColumn("fits", (F.col("total") <= capacity) | (F.col("level") == depth)), "node-counts")
    up = nodes.select((F.col("level") + 1).alias("level"), F.col("prefix").alias("_up"), F.col("fits").alias("_above"))
    marked = nodes.withColumn("_up", F.expr("shiftright(prefix, 1)")).join(up, ["level", "_up"], "left")
    return marked.where(F.col("fits") & ~F.coalesce("_above", F.lit(False))).select("level", "prefix"), nodes.where(~F.col("fits")).select("level", "prefix")


def bucket_nodes(codes: DataFrame, depth: int, capacity: int) -> DataFrame:
    """``codes`` (code, n, base) -> (level, prefix) of the buckets: of each finest cell, the shortest prefix from level ``base`` on that holds at most
    ``capacity`` objects, or the cell itself.

    Counts go up from a level at which most cells fit already, so a finest cell is not counted once for each of its levels; only cells
    below a node that is still too full there go deeper.
    """
    total = codes.agg(F.sum("n")).first()[0] or 0
    middle = min(depth, max(1, (max(1, total // max(1, capacity))).bit_length() + 2))
    to_middle = codes.select(F.expr(f"shiftright(code, {depth - middle})").alias("top"), "n", "base").groupBy("top").agg(F.sum("n").alias("n"), F.max("base").alias("base"))
    lines = to_middle.where(F.col("base") <= middle).select("n", F.expr("top"), F.explode(F.sequence(F.col("base"), F.lit(middle))).alias("level"))
    found, full = _cut(lines.select("level", F.expr(f"shiftright(top, {middle} - level)").alias("prefix"), "n"), depth, capacity, False)
    if middle == depth:
        return found
    # cells below full nodes of the middle level, or of buckets that are deeper themselves
    deep = codes.withColumn("top", F.expr(f"shiftright(code, {depth - middle})"))
    below = deep.join(full.where(F.col("level") == middle).select(F.col("prefix").alias("top")), "top", "left_semi").where(F.col("base") <= middle)
    below = below.select("code", "n", F.lit(middle + 1).alias("base")).unionByName(deep.where(F.col("base") > middle).select("code", "n", "base"))
    lines = below.select("code", "n", F.explode(F.sequence(F.col("base"), F.lit(depth))).alias("level"))
    return found.unionByName(_cut(lines.select("level", F.expr(f"shiftright(code, {depth} - level)").alias("prefix"), "n"), depth, capacity, True)[0])


def placed(rows: DataFrame, buckets: DataFrame, depth: int, code: str = "code") -> DataFrame:
    """``rows`` that lie in a bucket (level, prefix, ...), with the bucket's columns; each row is in one bucket at most.

    A row looks at the levels that have buckets. A small bucket table is sent to the rows, and so are buckets of the upper levels in any case, as these
    are few; the rest meet by (level, prefix).
    """
    levels = sorted(r[0] for r in buckets.select("level").distinct().collect())  # at most one for each bit of the path
    if not levels:
        return rows.limit(0).join(buckets, F.lit(False))

    def met(table: DataFrame, among: list[int]) -> DataFrame:
        at = rows.withColumn("level", F.explode(F.array(*[F.lit(x).cast(buckets.schema["level"].dataType) for x in among]))).withColumn("prefix", F.expr(f"shiftright({code}, {depth} - cast(level as int))"))
        return at.join(table, ["level", "prefix"])

    if buckets.count() * 64 <= BROADCAST_BYTES:
        return met(F.broadcast(buckets), levels)
    upper, lower = [x for x in levels if x <= SHALLOW], [x for x in levels if x > SHALLOW]
    parts = [met(F.broadcast(buckets.where(F.col("level") <= SHALLOW)), upper)] if upper else []
    parts += [met(buckets.where(F.col("level") > SHALLOW), lower)] if lower else []
    return reduce(DataFrame.unionByName, parts)


def _parted(data: DataFrame, spec: PointSpec, capacity: int, bits: int) -> tuple[DataFrame, DataFrame]:
    """``data`` (with code and base) -> the rows with bucket_id, and the bucket table."""
    depth = bits * spec.k
    sides = [(f"{t}{d}", f, c) for d, c in enumerate(spec.coords) for t, f in (("tight_lo", F.min), ("tight_hi", F.max))]
    codes = written(data.groupBy("code").agg(F.count("*").alias("n"), F.max("base").alias("base"), *[f(c).alias(t) for t, f, c in sides]), "cells")
    ids = written(bucket_nodes(codes.select("code", "n", "base"), depth, capacity).withColumn("bucket_id", F.expr(f"shiftleft(prefix, {depth} - level)")), "bucket-nodes")
    buckets = placed(codes.drop("base"), ids, depth).groupBy("level", "prefix", "bucket_id").agg(F.sum("n").cast("bigint").alias("n_rows"), *[f(t).alias(t) for t, f, _ in sides])
    bounds = [cell_bounds("bucket_id", "level", bits, spec.k, d) for d in range(spec.k)]
    scaled = [[F.lit(float(a)) + u * F.lit(float(b - a)) if (a, b) != (0.0, 1.0) else u for u in pair] for pair, a, b in zip(bounds, spec.lo, spec.hi)]
    buckets = buckets.select(
        "bucket_id", "level", "prefix", "n_rows", (F.col("n_rows") > capacity).alias("overflow"),
        *[e.alias(f"{n}{d}") for d, pair in enumerate(scaled) for n, e in zip(("lo", "hi"), pair)], *[f"{t}{d}" for d in range(spec.k) for t in ("tight_lo", "tight_hi")],
    )
    return placed(data.drop("base"), ids, depth).drop("level", "prefix"), written(buckets, "bucket-table")


def build_middle(df: DataFrame, spec: PointSpec, capacity: int = 10, bits: int = BITS) -> SplitDirectory:
    """The directory of the ``middle`` rule. Rows with null or NaN coordinates are left out."""
    if bits * spec.k > 62:
        raise ValueError("bits * k must be at most 62")
    data = df.where(spec.usable()).withColumn("code", path_code(spec, bits)).withColumn("base", F.lit(0))
    return SplitDirectory(spec, *_parted(data, spec, capacity, bits), capacity, bits)


def insert(directory: SplitDirectory, more: DataFrame) -> SplitDirectory:
    """The directory after ``more`` came. ``middle`` splits don't depend on the order of arrival, so only the
    buckets that new rows fall into are counted and split again, each from its own level on; rows
    that fall into an empty cell open it as a bucket below the deepest inner node above them."""
    spec, depth, bits = directory.spec, directory.depth, directory.bits
    columns = [c for c in directory.data.columns if c not in ("code", "bucket_id")]
    new = more.where(spec.usable()).select(*columns).withColumn("code", path_code(spec, bits))
    cells = written(new.select("code").distinct(), "new-cells")
    hit = placed(cells, directory.buckets.select("level", "prefix", "bucket_id"), depth).select("code", "bucket_id", F.col("level").alias("own"))
    # a cell that no bucket holds goes below the deepest inner node above it
    inner = written(inner_nodes(directory).select(F.col("node_level").alias("level"), F.col("node_prefix").alias("prefix")), "inner-nodes")
    below = placed(cells, inner, depth).groupBy("code").agg((F.max("level") + 1).alias("under"))
    base = F.coalesce("own", "under", F.lit(0)).cast("int")
    fresh = new.join(hit.select("code", "own"), "code", "left").join(below, "code", "left").withColumn("base", base).select(*columns, "code", "base")
    touched = hit.select("bucket_id", "own").distinct()
    old = directory.data.join(touched, "bucket_id").select(*columns, "code", F.col("own").cast("int").alias("base"))
    data, buckets = _parted(old.unionByName(fresh), spec, directory.capacity, bits)
    gone = touched.select("bucket_id")
    return SplitDirectory(
        spec, directory.data.join(gone, "bucket_id", "left_anti").unionByName(data.select(*directory.data.columns)), directory.buckets.join(gone, "bucket_id", "left_anti").unionByName(buckets), directory.capacity, bits
    )


def inner_nodes(directory: SplitDirectory) -> DataFrame:
    """Inner nodes of a ``middle`` directory: node_level, node_prefix, n_rows, n_buckets, first bucket_id below; the proper prefixes of bucket paths."""
    up = directory.buckets.where("level > 0").select("level", "prefix", "n_rows", "bucket_id", F.explode(F.expr("sequence(0, level - 1)")).alias("node_level"))
    return up.withColumn("node_prefix", F.expr("shiftright(prefix, cast(level - node_level as int))")).groupBy("node_level", "node_prefix").agg(
        F.sum("n_rows").cast("bigint").alias("n_rows"), F.count("*").cast("bigint").alias("n_buckets"), F.min("bucket_id").alias("first_bucket")
    )


def locate(directory: SplitDirectory, points: DataFrame, spec: PointSpec | None = None) -> DataFrame:
    """``points`` (each row once, whatever its id) with the bucket whose cell holds it; null where the cell is empty (not stored).

    Distinct cells, not rows, meet the bucket table.
    """
    spec = spec or directory.spec
    depth = directory.depth
    code = points.where(spec.usable()).withColumn("_code", path_code(spec, directory.bits))
    cells = code.select("_code").distinct()
    hit = placed(cells, directory.buckets.select("level", "prefix", "bucket_id"), depth, "_code").select("_code", "bucket_id")
    return code.join(hit, "_code", "left").drop("_code")


def level_directory(df: DataFrame, spec: PointSpec, capacity: int = 10, split: str = "mean", max_levels: int = 60) -> SplitDirectory:
    """A directory by a data-dependent rule, built level by level.

    split: ``mean`` or ``median`` of the cyclic dimension; ``widest`` (middle of the widest side of
    the tight region); ``max_variance`` (mean of the dimension that varies most); ``principal`` (mean along the direction in which the node's
    objects vary most, so that correlated dimensions are parted together). A node whose objects coincide is an overflow bucket; a level that doesn't part a node gives it one son.
    Only rows of overfull nodes are read and written again.
    """
    if split not in ("mean", "median", "widest", "max_variance", "principal"):
        raise ValueError(split)
    k, coords = spec.k, spec.coords
    data = written(df.where(spec.usable()).withColumn("bucket_id", F.lit(1).cast("bigint")), "level")
    finished: list[DataFrame] = []
    for level in range(max_levels):
        own = [f(c).alias(f"{n}{d}") for d, c in enumerate(coords) for n, f in (("tight_lo", F.min), ("tight_hi", F.max), ("avg", F.avg), ("var", F.var_pop))]
        if split == "median":
            own += [F.percentile(F.col(c), 0.5).alias(f"med{d}") for d, c in enumerate(coords)]
        if split == "principal":
            own += [F.covar_pop(coords[a], coords[b]).alias(f"cov{a}_{b}") for a in range(k) for b in range(a)]
        nodes = data.groupBy("bucket_id").agg(F.count("*").alias("n_rows"), *own)
        weights = [F.lit(0.0)] * k
        if split in ("mean", "median"):
            d = level % k
            dim, at = F.lit(d), F.col(f"avg{d}")
            if split == "median":  # a median that is the greatest value parts nothing
                at = F.when(F.col(f"med{d}") < F.col(f"tight_hi{d}"), F.col(f"med{d}")).otherwise(at)
        elif split == "widest":
            widths = F.array(*[F.col(f"tight_hi{d}") - F.col(f"tight_lo{d}") for d in range(k)])
            dim = (F.array_position(widths, F.array_max(widths)) - 1).cast("int")
            at = F.array(*[(F.col(f"tight_hi{d}") + F.col(f"tight_lo{d}")) / 2.0 for d in range(k)])[dim]
        else:
            spread = F.array(*[F.col(f"var{d}") for d in range(k)])
            dim = (F.array_position(spread, F.array_max(spread)) - 1).cast("int")
            at = F.array(*[F.col(f"avg{d}") for d in range(k)])[dim]
            if split == "principal":
                weights = _principal(k)
                at = reduce(lambda x, y: x + y, [w * F.col(f"avg{d}") for d, w in enumerate(weights)])
        top = F.array(*[F.col(f"tight_hi{d}") for d in range(k)])[dim]
        parts = (top > at) if split != "principal" else reduce(lambda a, b: a | b, [F.col(f"tight_lo{d}") < F.col(f"tight_hi{d}") for d in range(k)])
        if split in ("mean", "median"):  # the cyclic rule passes a dimension that doesn't vary; a node whose objects coincide is done
            parts = reduce(lambda a, b: a | b, [F.col(f"tight_lo{d}") < F.col(f"tight_hi{d}") for d in range(k)])
        cuts = written(nodes.where((F.col("n_rows") > capacity) & parts).select("bucket_id", dim.alias("_dim"), at.alias("_at"), *[w.alias(f"_w{d}") for d, w in enumerate(weights)]), "cuts")
        cuts = bounded(cuts, 32 + 8 * k)
        finished.append(written(data.join(cuts, "bucket_id", "left_anti"), "level-buckets"))
        value = F.array(*[F.col(c) for c in coords])[F.col("_dim")] if split != "principal" else reduce(lambda a, b: a + b, [F.col(f"_w{d}") * F.col(c) for d, c in enumerate(coords)])
        data = data.join(cuts, "bucket_id").withColumn("bucket_id", F.col("bucket_id") * 2 + F.when(value <= F.col("_at"), 0).otherwise(1)).drop("_dim", "_at", *[f"_w{d}" for d in range(k)])
        data = written(data, "level")
        if data.isEmpty():
            break
    else:
        finished.append(data)
    data = reduce(DataFrame.unionByName, finished)
    sides = [f(c).alias(f"tight_{n}{d}") for d, c in enumerate(coords) for n, f in (("lo", F.min), ("hi", F.max))]
    buckets = data.groupBy("bucket_id").agg(F.count("*").cast("bigint").alias("n_rows"), *sides)
    tight = [f"{t}{d}" for d in range(k) for t in ("tight_lo", "tight_hi")]
    buckets = buckets.select("bucket_id", (F.length(F.bin("bucket_id")) - 1).alias("level"), F.expr(_OWN_PREFIX).alias("prefix"), "n_rows", (F.col("n_rows") > capacity).alias("overflow"), *[F.col(f"tight_{n}{d}").alias(f"{n}{d}") for d in range(k) for n in ("lo", "hi")], *tight)
    return SplitDirectory(spec, data.select(*df.columns, "bucket_id"), written(buckets, "bucket-table"), capacity, BITS)


def _principal(k: int) -> list[Column]:
    """The direction in which a node's objects vary most: powers of their covariance matrix, applied to its column of greatest variance.

    Eight squarings reach the first eigenvector unless the first two are within half a percent of each other; any direction parts the node then.
    """
    m = [[F.col(f"var{a}") if a == b else F.col(f"cov{max(a, b)}_{min(a, b)}") for b in range(k)] for a in range(k)]
    flat = F.array(*[x for row in m for x in row])
    power = flat
    for _ in range(8):
        power = F.transform(F.array(power), lambda m: F.transform(F.array(_scaled(m)), lambda n: _squared(n, k))[0])[0]
    column = (F.array_position(F.array(*[F.col(f"var{d}") for d in range(k)]), F.greatest(*[F.col(f"var{d}") for d in range(k)]) if k > 1 else F.col("var0")) - 1).cast("int")
    return [F.element_at(power, (column + d * k + 1).cast("int")) for d in range(k)]


def _scaled(m: Column) -> Column:
    top = F.aggregate(m, F.lit(0.0), lambda s, x: F.greatest(s, F.abs(x)))
    return F.transform(m, lambda x: x / F.when(top > 0, top).otherwise(1.0))


def _squared(n: Column, k: int) -> Column:
    return F.array(*[reduce(lambda a, b: a + b, [n[a * k + j] * n[j * k + b] for j in range(k)]) for a in range(k) for b in range(k)])


def interval_directory(df: DataFrame, spec: IntervalSpec, capacity: int = 10, split: str = "interval", max_levels: int = 60, domain: tuple[Sequence[float], Sequence[float]] | None = None) -> SplitDirectory:
    """Boxes as points of center and half extension, split level by level.

    ``interval``: on level i, dimension i mod k is split either at the middle of the node's centers' region or at the
    mean of its half extensions, whichever leaves the smaller summed area of the two sons' tight regions; a rule that parts nothing is not chosen if the other does.
    ``image``: the middle of the node's region in each of the 2k image dimensions in turn. ``domain``: lower and upper bounds of the centers (the
    unit box if none is given); half extensions reach from 0 to the greatest that there is. A node of equal boxes is
    an overflow bucket at once. Only the rows of overfull nodes are read and written again; rows of finished buckets are put aside.
    """
    if split not in ("interval", "image"):
        raise ValueError(split)
    k = spec.k
    lower, upper = domain or ([0.0] * k, [1.0] * k)
    image = [x for d in range(k) for x in (f"_c{d}", f"_h{d}")]
    data = df.where(spec.usable()).withColumns({f"_c{d}": (F.col(a) + F.col(b)) / 2.0 for d, (a, b) in enumerate(zip(spec.lo, spec.hi))} | {f"_h{d}": (F.col(b) - F.col(a)) / 2.0 for d, (a, b) in enumerate(zip(spec.lo, spec.hi))})
    widest = [float(x or 0.0) for x in data.agg(*[F.max(f"_h{d}") for d in range(k)]).first()]
    # bounds of a node's region: centers _r.. _s, half extensions _t .. _u
    data = data.withColumn("bucket_id", F.lit(1).cast("bigint")).withColumns(
        {f"_r{d}": F.lit(float(lower[d])) for d in range(k)} | {f"_s{d}": F.lit(float(upper[d])) for d in range(k)} | {f"_t{d}": F.lit(0.0) for d in range(k)} | {f"_u{d}": F.lit(widest[d]) for d in range(k)}
    )
    finished: list[DataFrame] = []
    data = written(data, "interval-level")
    for level in range(max_levels):
        d = level % k if split == "interval" else (level // 2) % k
        equal = reduce(lambda a, b: a & b, [F.min(c) == F.max(c) for c in image])
        sizes = data.groupBy("bucket_id").agg(F.count("*").alias("_n"), F.avg(f"_h{d}").alias("_mean"), equal.alias("_equal"))
        over = sizes.where((F.col("_n") > capacity) & ~F.col("_equal")).select("bucket_id", "_mean")
        over = bounded(written(over, "overfull"), 48)
        done = data.join(over, "bucket_id", "left_anti")
        rows = data.join(over, "bucket_id")
        finished.append(written(done, "interval-buckets"))
        middle = (F.col(f"_r{d}") + F.col(f"_s{d}")) / 2.0
        if split == "interval":
            c_left, h_left = F.col(f"_c{d}") <= middle, F.col(f"_h{d}") <= F.col("_mean")
            areas = []
            for t in (c_left, h_left):
                for side in (t, ~t):
                    areas.append(reduce(lambda a, b: a * b, [F.coalesce(F.max(F.when(side, F.col(b))) - F.min(F.when(side, F.col(a))), F.lit(0.0)) for a, b in zip(spec.lo, spec.hi)]))
            picked = rows.groupBy("bucket_id").agg(
                (areas[0] + areas[1]).alias("_ac"), (areas[2] + areas[3]).alias("_ah"), F.sum(c_left.cast("int")).alias("_nc"), F.sum(h_left.cast("int")).alias("_nh"), F.count("*").alias("_n"),
            )
            c_parts, h_parts = (F.col("_nc") > 0) & (F.col("_nc") < F.col("_n")), (F.col("_nh") > 0) & (F.col("_nh") < F.col("_n"))
            picked = picked.select("bucket_id", F.when(c_parts & h_parts, F.col("_ac") <= F.col("_ah")).otherwise(~h_parts).alias("_use_c"))
            rows = rows.join(bounded(written(picked, "picked"), 32), "bucket_id")
            half = F.col("_mean")
        else:
            half, h_left = (F.col(f"_t{d}") + F.col(f"_u{d}")) / 2.0, None
            rows = rows.withColumn("_use_c", F.lit(level % 2 == 0))
            c_left, h_left = F.col(f"_c{d}") <= middle, F.col(f"_h{d}") <= half
        left, use_c = F.when(F.col("_use_c"), c_left).otherwise(h_left), F.col("_use_c")
        rows = rows.withColumn("_left", left).withColumns({
            "bucket_id": F.col("bucket_id") * 2 + F.when(F.col("_left"), 0).otherwise(1),
            f"_s{d}": F.when(use_c & F.col("_left"), middle).otherwise(F.col(f"_s{d}")), f"_r{d}": F.when(use_c & ~F.col("_left"), middle).otherwise(F.col(f"_r{d}")),
            f"_u{d}": F.when(~use_c & F.col("_left"), half).otherwise(F.col(f"_u{d}")), f"_t{d}": F.when(~use_c & ~F.col("_left"), half).otherwise(F.col(f"_t{d}")),
        }).drop("_mean", "_use_c", "_left")
        data = written(rows, "interval-level")
        if data.isEmpty():
            break
    else:
        finished.append(data)
    data = reduce(DataFrame.unionByName, finished)
    tight = [f(c).alias(f"{n}{d}") for d in range(k) for n, f, c in (("tight_lo", F.min, spec.lo[d]), ("tight_hi", F.max, spec.hi[d]))]
    # centers may lie outside the domain, so the region also takes in what is there
    wide = [F.least(F.min(f"_r{d}"), F.min(f"_c{d}")).alias(f"_r{d}") for d in range(k)] + [F.greatest(F.max(f"_s{d}"), F.max(f"_c{d}")).alias(f"_s{d}") for d in range(k)] + [F.max(f"_u{d}").alias(f"_u{d}") for d in range(k)]
    buckets = data.groupBy("bucket_id").agg(F.count("*").cast("bigint").alias("n_rows"), *tight, *wide)
    buckets = buckets.select(
        "bucket_id", (F.length(F.bin("bucket_id")) - 1).alias("level"), F.expr(_OWN_PREFIX).alias("prefix"), "n_rows", (F.col("n_rows") > capacity).alias("overflow"),
        *[e.alias(f"{n}{d}") for d in range(k) for n, e in (("lo", F.col(f"_r{d}") - F.col(f"_u{d}")), ("hi", F.col(f"_s{d}") + F.col(f"_u{d}")))], *[f"{t}{d}" for d in range(k) for t in ("tight_lo", "tight_hi")],
    )
    point = PointSpec(spec.id, tuple(f"c{d}" for d in range(k)))
    return SplitDirectory(point, data.select(*df.columns, "bucket_id"), written(buckets, "bucket-table"), capacity, BITS)


def grid_buckets(df: DataFrame, spec: PointSpec, m: int) -> DataFrame:
    """The equal-cell grid of 2^m cells a side as a region source: cells with objects, their bounds and tight bounds."""
    cells = [cell(u, m) for u in spec.unit()]
    keyed = df.where(spec.usable()).withColumns({f"_g{d}": c for d, c in enumerate(cells)})
    width = 1.0 / (1 << m)
    tight = [f(c).alias(f"{n}{d}") for d, c in enumerate(spec.coords) for n, f in (("tight_lo", F.min), ("tight_hi", F.max))]
    g = keyed.groupBy(*[f"_g{d}" for d in range(spec.k)]).agg(F.count("*").cast("bigint").alias("n_rows"), *tight)
    bid = reduce(lambda a, b: a * (1 << m) + b, [F.col(f"_g{d}") for d in range(spec.k)])
    return g.select(bid.alias("bucket_id"), "n_rows", *[e.alias(f"{n}{d}") for d in range(spec.k) for n, e in (("lo", F.col(f"_g{d}") * width), ("hi", (F.col(f"_g{d}") + 1) * width))], *[f"{t}{d}" for d in range(spec.k) for t in ("tight_lo", "tight_hi")])


def packed_boxes(df: DataFrame, spec: IntervalSpec, per_box: int = 100) -> DataFrame:
    """Leaf boxes of a packed region tree: sorted into slices by the first center, inside a slice by the last,
    cut every ``per_box`` objects. bucket_id numbers them in that order, so neighbours have near numbers. Two global sorts; no slice passes through one task."""
    from .ranks import ranked

    c0, c1 = (F.col(spec.lo[0]) + F.col(spec.hi[0])) / 2.0, (F.col(spec.lo[-1]) + F.col(spec.hi[-1])) / 2.0
    rows = df.where(spec.usable()).select(spec.id, *spec.lo, *spec.hi, c0.alias("_c0"), c1.alias("_c1"))
    first = ranked(rows, "_c0", spec.id, name="_rank")
    slice_rows = per_box * max(1, math.ceil((first.count() / per_box) ** 0.5))
    second = ranked(first.withColumn("_slice", F.expr(f"(_rank - 1) div {slice_rows}")), "_slice", "_c1", spec.id, name="_rank")
    tight = [f(c).alias(f"{n}{d}") for d in range(spec.k) for n, f, c in (("tight_lo", F.min, spec.lo[d]), ("tight_hi", F.max, spec.hi[d]))]
    return second.groupBy(F.expr(f"(_rank - 1) div {per_box}").alias("bucket_id")).agg(F.count("*").cast("bigint").alias("n_rows"), *tight)


def packed_nodes(leaves: DataFrame, k: int, fanout: int = 16) -> DataFrame:
    """All nodes of the region tree over packed leaf boxes: level (0: leaves), node, sons, n_rows, bucket_id (null above the leaves), tight_lo.., tight_hi...

    A node holds ``fanout`` consecutive nodes of the level below; regions may overlap. Each level is an aggregate of the one below, which is ``fanout`` times as long.
    """
    sides = [(f"tight_{s}{d}", f) for s, f in (("lo", F.min), ("hi", F.max)) for d in range(k)]
    below = leaves.select(F.lit(0).alias("level"), F.col("bucket_id").alias("node"), F.lit(0).alias("sons"), "n_rows", "bucket_id", *[n for n, _ in sides])
    out, level, n = [below], 0, leaves.count()
    while n > 1:
        level, n = level + 1, -(-n // fanout)
        up = below.groupBy(F.expr(f"node div {fanout}").alias("node")).agg(F.count("*").cast("int").alias("sons"), F.sum("n_rows").cast("bigint").alias("n_rows"), *[f(c).alias(c) for c, f in sides])
        below = written(up.select(F.lit(level).alias("level"), "node", "sons", "n_rows", F.lit(None).cast("bigint").alias("bucket_id"), *[c for c, _ in sides]), "packed-level")
        out.append(below)
    return reduce(DataFrame.unionByName, out)


def region_codes(directory: SplitDirectory, bits: int = 8) -> DataFrame:
    """The bucket table with code_lo.., code_hi..: bounds of the tight region in steps of the region that is computed, rounded outwards."""
    top, k = float((1 << bits) - 1), directory.spec.k
    part = lambda t, d: F.coalesce(F.try_divide(F.col(t) - F.col(f"lo{d}"), F.col(f"hi{d}") - F.col(f"lo{d}")), F.lit(0.0)) * top
    return directory.buckets.withColumns(
        {f"code_lo{d}": F.floor(part(f"tight_lo{d}", d)).cast("bigint") for d in range(k)} | {f"code_hi{d}": F.ceil(part(f"tight_hi{d}", d)).cast("bigint") for d in range(k)}
    )


def with_coded_regions(directory: SplitDirectory, bits: int = 8) -> SplitDirectory:
    """The directory with tight regions as their codes give them back: never smaller, so scans stay exact, and in 2 * k * ``bits`` bits a reference."""
    top, k = float((1 << bits) - 1), directory.spec.k
    at = lambda c, d: F.col(f"lo{d}") + F.col(c) / top * (F.col(f"hi{d}") - F.col(f"lo{d}"))
    # least and greatest: a step's product may be rounded past the bound itself
    back = {f"tight_lo{d}": F.least(f"tight_lo{d}", at(f"code_lo{d}", d)) for d in range(k)} | {f"tight_hi{d}": F.greatest(f"tight_hi{d}", at(f"code_hi{d}", d)) for d in range(k)}
    buckets = region_codes(directory, bits).withColumns(back).select(*directory.buckets.columns)
    return SplitDirectory(directory.spec, directory.data, buckets, directory.capacity, directory.bits)


def with_distances(buckets: DataFrame, p: Sequence[float], lo: Sequence[str], hi: Sequence[str]) -> DataFrame:
    return buckets.withColumn("mind", mindist(lo, hi, p)).withColumn("maxd", maxdist(lo, hi, p))


__all__ = ["SplitDirectory", "build_middle", "grid_buckets", "inner_nodes", "interval_directory", "level_directory", "locate", "packed_boxes", "packed_nodes", "region_codes", "with_coded_regions", "with_distances"]
