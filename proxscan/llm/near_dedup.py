"""Near-duplicate texts: improved consistent weighted sampling over TF-IDF shingles, banded and verified.

A text is the weighted set of its runs of five words; a run weighs its count in the text times the
mean inverse document frequency of its words (frequencies over all documents, in a table of hashed
cells of fixed size). Consistent weighted samples of two texts agree with the probability
of their weighted Jaccard similarity; texts that share a band of samples are candidates.

A bucket is worked on in rounds. In each, its first members lead and all others are compared with them, unless
they are in one class already; then the leaders leave. A bucket is done as soon as all that is left in it is one
class, so a group of near copies takes one round, and texts that only look alike are all compared once. The
exact weighted similarity of both whole texts decides each link; classes are connected components.
"""

from __future__ import annotations

import sys
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .components import components
from .storage import written
from .textvec import CLASSES, FOLD, groups, hashes, joined, mix, tokens, utf8

SHINGLE, SIMILARITY = 5, 0.8
#: Samples of one band and bands: texts of similarity 0.8 share a band with probability 0.997.
ROWS, BANDS = 3, 8
#: Cells of the hashed table of document frequencies.
CELL_BITS = 18
#: Members of a bucket that lead it in one round (the first round has one leader), and members compared with them in one run of rows.
LEADERS, RUN = 512, 1024
#: Bits of a shingle's hash; those above them number the text, so that many texts can be worked on together.
KEY_BITS = 54
_TEXTS = 1 << 64 - KEY_BITS
_QUANTILES = 16
_WORDS = np.where(CLASSES == 1, 1, 0).astype(np.uint8)


def document_frequencies(docs: DataFrame, bits: int = CELL_BITS) -> np.ndarray:
    """In how many texts some word of each cell occurs, and last the number of texts. Every task adds up its own texts first."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((1 << bits) + 1, np.int64)
        for batch in batches:
            buf, offsets = utf8(batch.column(0))
            total[-1] += len(batch)
            for a, b in groups(offsets):
                part, at = buf[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a]
                starts, ends, doc, _ = tokens(part, at, _WORDS)
                cell = (hashes(part, starts, ends, FOLD) >> np.uint64(64 - bits)).astype(np.int64) if len(starts) else starts
                total[:-1] += np.bincount(np.unique(doc << bits | cell) & ((1 << bits) - 1), minlength=1 << bits)
        used = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(used), pa.array(total[used])], ["cell", "n"])

    rows = docs.select(F.col("text").cast("string").alias("text")).mapInArrow(run, "cell long, n long").groupBy("cell").agg(F.sum("n").alias("n")).toArrow()
    out = np.zeros((1 << bits) + 1, np.int64)
    out[rows.column("cell").to_numpy()] = rows.column("n").to_numpy()
    return out


def inverse_frequencies(found: np.ndarray) -> np.ndarray:
    return (np.log((1.0 + found[-1]) / (1.0 + found[:-1])) + 1.0).astype(np.float32)


def shingles(buf: np.ndarray, offsets: np.ndarray, idf: np.ndarray, n: int = SHINGLE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Weighted sets of at most _TEXTS texts: text index, shingle hash (KEY_BITS), weight; sorted by text and hash.

    A text of fewer words, but not none, is one shingle of all its words.
    """
    if len(offsets) - 1 > _TEXTS:
        raise ValueError(f"{len(offsets) - 1} texts at once, {_TEXTS} at most")
    starts, ends, doc, _ = tokens(buf, offsets, _WORDS)
    if not len(starts):
        return np.zeros(0, np.int64), np.zeros(0, np.uint64), np.zeros(0)
    h = hashes(buf, starts, ends, FOLD)
    word = idf[(h >> np.uint64(64 - (len(idf) - 1).bit_length())).astype(np.int64)].astype(np.float64)
    keys, at = joined(h, doc, n)
    weight = sum(word[at + k] for k in range(n)) / n if len(at) else np.zeros(0)
    owner = doc[at]
    count = np.bincount(doc, minlength=len(offsets) - 1)
    for k in np.flatnonzero((count > 0) & (count < n)):
        own = np.flatnonzero(doc == k)
        key, _ = joined(h[own], doc[own], len(own))
        keys, weight, owner = np.append(keys, key), np.append(weight, word[own].mean()), np.append(owner, k)
    local = owner.astype(np.uint64) << np.uint64(KEY_BITS) | keys >> np.uint64(64 - KEY_BITS)
    order = np.argsort(local, kind="stable")
    local, weight = local[order], weight[order]
    first = np.flatnonzero(np.append(True, local[1:] != local[:-1]))
    times = np.diff(np.append(first, len(local)))
    return (local[first] >> np.uint64(KEY_BITS)).astype(np.int64), local[first] & np.uint64((1 << KEY_BITS) - 1), weight[first] * times


def gamma_tables() -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Quantiles r of the Gamma(2, 1) law in the middle of 2^16 equal parts, 1/r and log r."""
    kept = sys.modules.setdefault("proxscan-gamma", {})
    if "tables" not in kept:
        u = (np.arange(1 << _QUANTILES) + 0.5) / (1 << _QUANTILES)
        low, high = np.zeros(len(u)), np.full(len(u), 40.0)
        for _ in range(60):
            mid = (low + high) / 2
            below = 1 - (1 + mid) * np.exp(-mid) < u
            low, high = np.where(below, mid, low), np.where(below, high, mid)
        kept["tables"] = (low, 1 / low, np.log(low))
    return kept["tables"]


def samples(owner: np.ndarray, key: np.ndarray, weight: np.ndarray, k: int) -> np.ndarray:
    """k consistent weighted samples of each text in ``owner`` (sorted): a (texts, k) array of their minima.

    For each shingle and sample, r and c are Gamma(2, 1) and b is uniform, all fixed by the hash; the
    quantised weight is exp(r (t - b)), t = floor(log(weight) / r + b), and the shingle of least
    c / (quantised weight * exp(r)) is drawn. Its value names shingle and t, so it serves as the sample.
    """
    r, r_inverse, log_c = gamma_tables()
    first = np.flatnonzero(np.append(True, owner[1:] != owner[:-1]))
    log_w = np.log(weight)
    out = np.empty((len(first), k))
    low, shift = np.uint64((1 << _QUANTILES) - 1), np.uint64(_QUANTILES)
    for j in range(k):
        x = mix(key + np.uint64((j + 1) * 0x632BE59BD9B4E019 & (1 << 63) - 1))
        i = (x & low).astype(np.intp)
        b = (x >> np.uint64(32)).astype(np.float64) * 2.0**-32
        t = np.floor(log_w * r_inverse[i] + b)
        t += 1.0
        t -= b
        t *= r[i]
        out[:, j] = np.minimum.reduceat(log_c[((x >> shift) & low).astype(np.intp)] - t, first)
    return out


def signatures(docs: DataFrame, idf: np.ndarray, n: int = SHINGLE, rows: int = ROWS, bands: int = BANDS) -> DataFrame:
    """doc_id, two 64-bit digests of the text (as stored) and its band hashes (null if it has no words)."""
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            buf, offsets = utf8(batch.column(3))
            found = np.zeros((len(batch), bands), np.uint64)
            worded = np.zeros(len(batch), bool)
            for a, b in groups(offsets, 1 << 19, _TEXTS):
                owner, key, weight = shingles(buf[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], idf, n)
                if not len(owner):
                    continue
                bits = samples(owner, key, weight, rows * bands).view(np.uint64).reshape(-1, bands, rows)
                h = np.zeros(bits.shape[:2], np.uint64)
                for k in range(rows):
                    h = mix(h * np.uint64(31) + bits[:, :, k])
                who = np.unique(owner) + a
                found[who], worded[who] = h, True
            lists = pa.ListArray.from_arrays(pa.array(np.arange(len(batch) + 1, dtype=np.int32) * bands), pa.array(found.view(np.int64).reshape(-1)))
            nulls = pa.compute.if_else(pa.array(worded), lists, pa.scalar(None, lists.type))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), batch.column(2), nulls], ["doc_id", "h1", "h2", "bands"])

    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    columns = docs.select("doc_id", F.xxhash64(text).alias("h1"), F.xxhash64(F.lit(5), text).alias("h2"), text.alias("text"))
    return columns.mapInArrow(run, f"doc_id {kind}, h1 long, h2 long, bands array<long>")


def _compared(open_: DataFrame, texts: DataFrame, leaders: int, idf: np.ndarray, n: int, least: float) -> tuple[DataFrame, DataFrame]:
    """Links (a, b) between the first ``leaders`` members of each bucket of ``open_`` (bucket, node, root, place)
    and all its members, and what stays open: the other members.

    Members of one class are not compared, nor those that links found in the same run already join. The leaders' texts come once for each run of RUN members, before
    them; a task holds the sets of one run's leaders and one member at a time.
    """
    lead = F.col("place") <= leaders
    runs = open_.groupBy("bucket").agg(F.ceil(F.count("*") / RUN).cast("int").alias("runs"))
    placed = open_.join(runs, "bucket")
    heads = placed.where(lead).select("bucket", F.explode(F.expr("sequence(0, runs - 1)")).alias("run"), F.lit(0).alias("kind"), "node", "root")
    members = placed.select("bucket", F.pmod(F.xxhash64("node"), F.col("runs")).cast("int").alias("run"), F.when(lead, 1).otherwise(2).alias("kind"), "node", "root")
    # a leader is also a member of its own run, but its text is needed once there
    rows = heads.unionByName(members.where("kind = 2")).hint("merge").join(texts, F.col("node") == texts.id).select("bucket", "run", "kind", "node", "root", "text")

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, held, up = None, [], {}

        def top(r: int) -> int:
            """The class of a root, with what this run has linked so far."""
            while up.get(r, r) != r:
                up[r] = up.get(up[r], up[r])
                r = up[r]
            return r

        for batch in batches:
            out: list[list[int]] = [[], []]
            for bucket, run, kind, node, root, text in zip(*(c.to_pylist() for c in batch.columns)):
                if at != (bucket, run):
                    at, held, up = (bucket, run), [], {}
                raw = np.frombuffer(text.encode(), np.uint8)
                _, key, weight = shingles(raw, np.array([0, len(raw)]), idf, n)
                total = weight.sum()
                if kind == 2 or run == 0:  # leaders meet each other in the first run
                    for other, other_root, other_key, other_weight, other_total in held:
                        if min(total, other_total) < least * max(total, other_total) or top(other_root) == top(root):
                            continue
                        _, i, j = np.intersect1d(other_key, key, assume_unique=True, return_indices=True)
                        both = np.minimum(other_weight[i], weight[j]).sum()
                        if both >= least * (total + other_total - both):
                            out[0].append(other)
                            out[1].append(node)
                            up[top(root)] = top(other_root)
                if kind == 0:
                    held.append((node, root, key, weight, total))
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in out], ["a", "b"])

    dealt = rows.repartition(F.col("bucket"), F.col("run")).sortWithinPartitions("bucket", "run", "kind", "node")
    return dealt.mapInArrow(compare, "a long, b long"), open_.where(~lead).select("bucket", "node")


def near_duplicate_classes(docs: DataFrame, n: int = SHINGLE, least: float = SIMILARITY) -> DataFrame:
    """doc_id, class_id (the least doc_id of its class) and kept (doc_id = class_id) of every row.

    A class holds equal texts and, transitively, texts whose ``n``-word shingles have weighted Jaccard
    similarity of at least ``least``. Null texts count as empty; texts without words are only like equal
    texts; doc_id is an integer: rows that share one are one document, rows without one get a null class.
    An empty table gives no rows. Columns besides doc_id and text are not read.
    """
    docs = docs.select("doc_id", "text")
    idf = inverse_frequencies(document_frequencies(docs))
    signed = written(signatures(docs.where("doc_id IS NOT NULL"), idf, n), "signatures")
    lone = docs.where("doc_id IS NULL").select(F.col("doc_id").cast("bigint"), F.lit(None).cast("bigint").alias("class_id"), F.lit(True).alias("kept"))
    same = written(signed.groupBy("h1", "h2").agg(F.min(F.col("doc_id").cast("bigint")).alias("node"), F.max("bands").alias("bands")), "texts")
    cells = same.where("bands IS NOT NULL").select("node", F.posexplode("bands").alias("band", "hash")).select("node", F.xxhash64("band", "hash").alias("bucket"))
    shared = cells.groupBy("bucket").agg(F.count("*").alias("k")).where("k > 1").select("bucket")
    open_ = written(cells.join(shared, "bucket"), "buckets")
    candidates = open_.select(F.col("node").alias("id")).distinct()
    wanted = docs.select(F.col("doc_id").cast("bigint").alias("id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")).join(candidates.hint("merge"), "id")  # the same plan at every size
    texts = written(wanted, "candidate-texts")
    links = roots = None
    leaders = 1
    while True:
        open_ = written(_open(open_, roots), "open")
        if open_.isEmpty():
            break
        found, rest = _compared(open_, texts, leaders, idf, n, least)
        found = written(found.distinct(), "links")
        if not found.isEmpty():
            links = found if links is None else written(links.union(found), "links")
            roots = written(components(links), "roots")
        open_, leaders = rest, LEADERS
    rows = signed.select(F.col("doc_id").cast("bigint"), "h1", "h2").join(same.select("h1", "h2", "node"), ["h1", "h2"])
    root: Column = F.col("node")
    if roots is not None:
        rows = rows.join(roots, "node", "left")
        root = F.coalesce("root", "node")
    return rows.select("doc_id", root.alias("class_id"), (F.col("doc_id") == root).alias("kept")).unionByName(lone)


def _open(rows: DataFrame, roots: DataFrame | None) -> DataFrame:
    """``rows`` (bucket, node) of the buckets that hold more than one class, with each node's root and its place in the
    bucket: members of classes with few members there come first, so that one round settles what is alone."""
    if roots is not None:
        rows = rows.join(roots, "node", "left").select("bucket", "node", F.coalesce("root", "node").alias("root"))
    else:
        rows = rows.withColumn("root", F.col("node"))
    classes = rows.groupBy("bucket", "root").agg(F.count("*").alias("k"), F.min("node").alias("first"))
    several = classes.groupBy("bucket").agg(F.count("*").alias("classes")).where("classes > 1").select("bucket")
    classes = classes.join(several, "bucket")
    # numbers of the first members of a bucket only: the classes' order gives each class's first place, its own order the rest
    upto = Window.partitionBy("bucket").orderBy("k", "root").rowsBetween(Window.unboundedPreceding, -1)
    starts = classes.withColumn("before", F.coalesce(F.sum("k").over(upto), F.lit(0))).select("bucket", "root", "before")
    rows = rows.join(starts, ["bucket", "root"])
    return rows.withColumn("place", F.row_number().over(Window.partitionBy("bucket", "root").orderBy("node")) + F.col("before")).select("bucket", "node", "root", "place")


def without_near_duplicates(docs: DataFrame, n: int = SHINGLE, least: float = SIMILARITY) -> DataFrame:
    """One row of each class of near_duplicate_classes (its least doc_id), with all columns; rows without an id stay.

    Of rows that share a doc_id one stays."""
    classes = near_duplicate_classes(docs, n, least)
    out = classes.where("NOT kept").select("doc_id").distinct()
    left = docs.join(out, docs["doc_id"] == out["doc_id"], "left_anti")
    again = classes.where("kept AND doc_id IS NOT NULL").groupBy("doc_id").agg(F.count("*").alias("k")).where("k > 1").select("doc_id")
    if again.isEmpty():
        return left
    once = left.join(again, "doc_id", "left_semi").dropDuplicates(["doc_id"])
    return left.join(again, left["doc_id"] == again["doc_id"], "left_anti").unionByName(once)
