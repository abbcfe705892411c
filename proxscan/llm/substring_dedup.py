"""Repeated passages by content-defined chunks.

A gear hash rolls over the bytes of a text (each byte's value from a table of random words, shifted
once per byte, so it depends on the last GEAR bytes only). A chunk ends where that hash is below those of the
RADIUS bytes before and not above those of the RADIUS bytes behind. Ends thus depend on nearby content alone: an insertion moves no
end farther away, and two texts that share a passage share its inner chunks. Chunks are deduplicated by
a digest of 128 bits; runs of chunks that occur in other places too are the repeated passages.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .storage import written
from .textvec import groups, utf8

#: Bytes that the gear hash depends on, and reach of the minimum; chunks have 2 * RADIUS + 1 bytes on average, over RADIUS at least (the last of a text may be shorter).
GEAR, RADIUS = 16, 24
#: A passage is reported if so many words begin in its repeated chunks.
LEAST_WORDS = 10
_PAD = 64
#: Longest chunk: a stretch without a single least hash (one byte over and over, a short period) is cut every so many bytes from its
#: beginning. A place is first byte << 32 | bytes << 16 | words that begin.
LONGEST = 2_048


def gear_table(seed: int = 3) -> np.ndarray:
    return np.random.default_rng(seed).integers(0, 1 << 32, 256, dtype=np.uint32)


def gear_hashes(buf: np.ndarray, table: np.ndarray) -> np.ndarray:
    """The hash behind each byte: sum of table[byte] << age over the last GEAR bytes, mod 2^32."""
    h = table[buf]
    span = 1
    while span < GEAR:
        older = np.zeros_like(h)
        older[span:] = h[:-span]
        h = h + (older << np.uint32(span))
        span *= 2
    return h


def chunk_ends(buf: np.ndarray, table: np.ndarray) -> np.ndarray:
    """Indices behind which a chunk may end, for texts that are parted by _PAD zero bytes."""
    h = gear_hashes(buf, table)
    least, span = h, 1
    while span < RADIUS:  # least[i]: the minimum of the next ``span`` hashes, RADIUS in the end
        step = min(span, RADIUS - span)
        shifted = np.full_like(least, np.uint32(0xFFFFFFFF))
        shifted[:-step] = least[step:]
        least = np.minimum(least, shifted)
        span += step
    inner = h[RADIUS : len(h) - RADIUS]
    # of equal hashes the first counts, and only if none is as low before it
    return np.flatnonzero((inner < least[: len(inner)]) & (inner <= least[RADIUS + 1 : RADIUS + 1 + len(inner)])) + RADIUS


def chunk_group(buf: np.ndarray, offsets: np.ndarray, table: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Chunks of several texts: text index, first byte in the text, length; in order and without gaps."""
    n, size = len(offsets) - 1, np.diff(offsets)
    padded = np.zeros(int(offsets[-1] - offsets[0]) + _PAD * (n + 1), np.uint8)
    at = offsets[:-1] - offsets[0] + _PAD * np.arange(1, n + 1)
    for k in range(n):
        padded[at[k] : at[k] + size[k]] = buf[offsets[k] : offsets[k + 1]]
    ends = chunk_ends(padded, table) + 1
    doc = np.searchsorted(at, ends - 1, side="right") - 1
    inside = (doc >= 0) & (ends < at[doc] + size[doc])
    full = size > 0
    ends = np.concatenate([ends[inside], (at + size)[full]])
    doc = np.concatenate([doc[inside], np.flatnonzero(full)])
    order = np.argsort(ends, kind="stable")
    ends, doc = ends[order], doc[order]
    begin = np.append(0, ends[:-1])
    fresh = np.append(True, doc[1:] != doc[:-1]) if len(doc) else np.zeros(0, bool)
    begin[fresh] = at[doc[fresh]]
    for k in np.flatnonzero(ends - begin > LONGEST)[::-1]:
        more = np.arange(begin[k] + LONGEST, ends[k], LONGEST)
        ends, doc = np.insert(ends, k, more), np.insert(doc, k, np.full(len(more), doc[k]))
    start = np.append(0, ends[:-1])
    new = np.append(True, doc[1:] != doc[:-1]) if len(doc) else np.zeros(0, bool)
    start[new] = at[doc[new]]
    return doc, start - at[doc], ends - start


def chunks(docs: DataFrame) -> DataFrame:
    """doc_id, digests (high and low halves) and places (first byte << 32 | bytes << 16 | words that begin in the chunk) of every text, as arrays in order.

    All bytes of a text are in one chunk each. Null and empty texts have no chunks.
    """
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = gear_table()
        digest = xxhash.xxh3_128_digest
        for batch in batches:
            buf, offsets = utf8(batch.column(1))
            for a, b in groups(offsets):
                doc, start, length = chunk_group(buf, offsets[a : b + 1], table)
                raw = memoryview(buf)
                base = start + offsets[a + doc]
                d = np.frombuffer(b"".join([digest(raw[x : x + n]) for x, n in zip(base.tolist(), length.tolist())]), np.int64).reshape(-1, 2)
                blank = np.ones(int(offsets[b] - offsets[a]) + 1, bool)
                part = buf[offsets[a] : offsets[b]]
                blank[1:] = part <= 32
                first = blank[:-1] & ~blank[1:]
                heads = (offsets[a:b] - offsets[a])[np.diff(offsets[a : b + 1]) > 0]
                first[heads] = part[heads] > 32
                words = np.append(0, np.cumsum(first))
                n_words = words[base + length - offsets[a]] - words[base - offsets[a]]
                lists = np.searchsorted(doc, np.arange(b - a + 1)).astype(np.int32)
                as_lists = lambda x: pa.ListArray.from_arrays(pa.array(lists), pa.array(x))
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(a, b - a), as_lists(d[:, 0].copy()), as_lists(d[:, 1].copy()), as_lists(start << 32 | length << 16 | n_words)], ["doc_id", "high", "low", "places"]
                )

    return docs.select("doc_id", F.col("text").cast("string")).mapInArrow(run, f"doc_id {kind}, high array<long>, low array<long>, places array<long>")


def repeated_passages(docs: DataFrame, least_words: int = LEAST_WORDS) -> DataFrame:
    """Repeated passages, one row for each place: doc_id, first_byte, n_bytes, n_words, n_chunks,
    first_doc_ids (of each chunk the least doc_id that has it, distinct and sorted), across (other documents
    have it too; else it is repeated in its own document only), kept (all chunks are in their first place here).

    A chunk is repeated if its digest occurs in two or more places (doc_id and byte), be they in one document. Its first place is the one of the
    least doc_id, there of the least byte. A passage is a run of repeated
    chunks in which at least ``least_words`` words begin, less up to a chunk and GEAR + RADIUS bytes at
    either end. A passage of which some chunks are first here and others not, or some shared with other documents and others not, comes in parts, one row each,
    however few words a part has. Bytes are those of the UTF-8 text. Null and empty texts give no rows; null ids are left out; rows with the same doc_id are one document; an
    empty table gives no rows. Only doc_id and text are read.
    """
    made = written(chunks(docs.select("doc_id", "text").where("doc_id IS NOT NULL")), "chunks")
    placed = made.select("doc_id", F.explode(F.arrays_zip("high", "low", "places")).alias("c")).select("doc_id", "c.high", "c.low", F.col("c.places").alias("place"))
    at = F.struct("doc_id", "place")
    found = placed.groupBy("high", "low").agg(F.min(at).alias("first"), F.max(at).alias("last")).where("first != last")
    found = found.select("high", "low", F.col("first.doc_id").alias("first_id"), F.col("first.place").alias("first_place"), F.expr("first.doc_id != last.doc_id").alias("across"))
    hits = placed.join(found, ["high", "low"]).select("doc_id", "place", "first_id", "first_place", "across").repartition("doc_id").dropDuplicates(["doc_id", "place"])
    by = Window.partitionBy("doc_id").orderBy("place")
    start, length = F.shiftright("place", 32), F.shiftright("place", 16).bitwiseAND(65535)
    hits = hits.withColumns({"start": start, "stop": start + length, "kept": (F.col("first_id") == F.col("doc_id")) & (F.col("first_place") == F.col("place"))})
    new = F.when(F.lag("stop").over(by) == F.col("start"), 0).otherwise(1)
    turn = F.when((F.col("new") == 0) & (F.lag("kept").over(by) == F.col("kept")) & (F.lag("across").over(by) == F.col("across")), 0).otherwise(1)
    runs = hits.withColumn("new", new).withColumn("turn", turn).withColumn("run", F.sum("new").over(by)).withColumn("part", F.sum("turn").over(by))
    parts = runs.groupBy("doc_id", "run", "part").agg(
        F.min("start").alias("first_byte"), F.max("stop").alias("stop"), F.sum(F.col("place").bitwiseAND(65535)).alias("n_words"),
        F.count("*").alias("n_chunks"), F.array_sort(F.collect_set("first_id")).alias("first_doc_ids"), F.first("across").alias("across"), F.first("kept").alias("kept"),
    )
    long = parts.withColumn("passage_words", F.sum("n_words").over(Window.partitionBy("doc_id", "run"))).where(F.col("passage_words") >= least_words)
    return long.select("doc_id", "first_byte", (F.col("stop") - F.col("first_byte")).alias("n_bytes"), "n_words", "n_chunks", "first_doc_ids", "across", "kept")


def without_repeats(docs: DataFrame, least_words: int = LEAST_WORDS) -> DataFrame:
    """``docs``, with all columns, and its text without the passages that are not kept: each repeated passage stays in its first place only.

    Cuts begin and end between characters. Rows without an id, null texts and texts without cuts stay as they are; rows that share
    an id are one document and are cut at the same places, so they should have equal texts.
    """
    cuts = repeated_passages(docs, least_words).where("NOT kept").groupBy("doc_id").agg(F.array_sort(F.collect_list(F.struct("first_byte", "n_bytes"))).alias("cuts"))
    key, spans = "_cut_id", "_cuts"
    while key in docs.columns or spans in docs.columns:
        key, spans = f"_{key}", f"_{spans}"
    cuts = cuts.select(F.col("doc_id").alias(key), F.transform("cuts", lambda c: F.array(c["first_byte"], c["first_byte"] + c["n_bytes"])).alias(spans))
    joined = docs.join(cuts, docs["doc_id"] == cuts[key], "left").drop(key)
    at, names = docs.columns.index("text"), docs.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = batch.column(at).to_pylist()
            for k, spans_ in enumerate(batch.column(len(names)).to_pylist()):
                if spans_ and texts[k]:
                    raw, out, upto = texts[k].encode(), [], 0
                    for a, b in spans_:
                        while a < len(raw) and raw[a] & 0xC0 == 0x80:
                            a += 1
                        while b < len(raw) and raw[b] & 0xC0 == 0x80:
                            b -= 1
                        out.append(raw[upto:a])
                        upto = max(a, b)
                    texts[k] = b"".join([*out, raw[upto:]]).decode()
            columns = [pa.array(texts, batch.schema.field(at).type) if k == at else c for k, c in enumerate(batch.columns[:-1])]
            yield pa.RecordBatch.from_arrays(columns, names)

    return joined.mapInArrow(run, docs.schema)
