"""Labelled rows to learn from, and scores of all rows; shared by the two text classifiers."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StructField, StructType

from .textvec import utf8

#: Most labelled rows that a classifier is fitted on: those with the smallest hashes of doc_id.
SAMPLE_ROWS = 8_000
THRESHOLD = 0.3


def remainder(parts: int) -> Column:
    return F.crc32(F.col("doc_id").cast("string").cast("binary")) % parts


def sample(docs: DataFrame, labels: DataFrame, label: str, parts: int, held: int, rows: int) -> DataFrame:
    """doc_id, text and 0/1 label of at most ``rows`` labelled rows outside the held-out part.

    The rows are chosen among the labels, so texts of no other row are moved. Rows with a null
    label or id are not learned from.
    """
    chosen = (
        labels.where(F.col(label).isNotNull() & F.col("doc_id").isNotNull() & (remainder(parts) != held))
        .groupBy("doc_id").agg(F.max(F.col(label).cast("int")).alias("label"))
        .orderBy(F.xxhash64(F.lit(label), "doc_id"), "doc_id").limit(rows)
    )
    return docs.select("doc_id", F.col("text").cast("string").alias("text")).join(F.broadcast(chosen), "doc_id").select("doc_id", "text", "label")


def fitted(rows: DataFrame, fit: Callable[[list, np.ndarray], np.ndarray]) -> np.ndarray:
    """The weights that ``fit`` finds for a sample, in one task (the sample is bounded); only weights other than 0 come to the driver."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = list(batches)
        t = pa.Table.from_batches(held) if held else None
        y = t.column("label").to_numpy().astype(np.float64) if t is not None else np.zeros(0)
        w = fit([t.column("text").combine_chunks()] if len(y) else [], y)
        used = np.append(np.flatnonzero(w[:-1]), len(w) - 1)
        yield pa.RecordBatch.from_arrays([pa.array(used), pa.array(w[used].astype(np.float64))], ["at", "weight"])

    # the order of rows must not depend on how they arrive
    one = rows.repartition(1).sortWithinPartitions("doc_id", F.xxhash64("text"))
    found = one.mapInArrow(run, "at long, weight double").toArrow()
    if not len(found):
        return fit([], np.zeros(0))
    at = found.column("at").to_numpy()
    w = np.zeros(int(at.max()) + 1, np.float32)
    w[at] = found.column("weight").to_numpy()
    return w


def scored(docs: DataFrame, score: Callable[[np.ndarray, np.ndarray], np.ndarray], parts: int, held: int) -> DataFrame:
    """doc_id, held_out, score and predicted of every row; ``score`` gets bytes and offsets of texts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            values = score(*utf8(batch.column(1)))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(values, pa.float64())], ["doc_id", "score"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return judgement(docs.select("doc_id", F.col("text").cast("string")).mapInArrow(run, f"doc_id {kind}, score double"), parts, held)


def judgement(rows: DataFrame, parts: int, held: int) -> DataFrame:
    """``rows`` (doc_id, score, ...) as doc_id, held_out, score, predicted, ...; null ids are never held out."""
    out = F.coalesce(remainder(parts) == held, F.lit(False))
    return rows.select("doc_id", out.alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"), *rows.columns[2:])


def with_scores(docs: DataFrame, score: Callable[[np.ndarray, np.ndarray], np.ndarray], name: str) -> DataFrame:
    """``docs`` with all columns and the score of its text in ``name``, row by row and without a shuffle."""
    at = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(score(*utf8(batch.column(at))), pa.float64())], [*batch.schema.names, name])

    return docs.mapInArrow(run, StructType([*docs.schema.fields, StructField(name, DoubleType())]))
