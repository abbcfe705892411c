"""Distance queries over streams: closed windows, sessions, running bests, incremental directories.

A scan of an endless input has no final order; what can be final is a window that the watermark has
closed, a running best that is updated, and a directory that grows by batches.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from typing import Any

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.geometry import euclid
from ..sources.shared import new_folder


def drain(stream: DataFrame, mode: str, label: str) -> DataFrame:
    """Run a stream over all input that there is and return its last result (complete, update) or all of it (append).

    Every micro-batch is written to a folder of its own number, so a batch that runs again replaces itself.
    """
    spark = stream.sparkSession
    out, checkpoint = new_folder(spark, f"stream-{label}"), new_folder(spark, f"offsets-{label}")
    seen: list[int] = []

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={number}")
        seen.append(number)

    stream.writeStream.foreachBatch(keep).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
    if not seen:
        return spark.createDataFrame([], stream.schema)
    paths = [f"{out}/batch={n}" for n in sorted(set(seen))]
    return spark.read.schema(stream.schema).parquet(*(paths[-1:] if mode == "complete" else paths))


def replayed(df: DataFrame, parts: int, part: Column) -> DataFrame:
    """``df`` as a stream of ``parts`` files, one for each micro-batch."""
    folder = new_folder(df.sparkSession, "replay")
    for k in range(parts):
        df.where(part == k).coalesce(1).write.mode("append").parquet(folder)
    return df.sparkSession.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(folder)


def nearest_in_windows(stream: DataFrame, p: tuple[float, float], length: str, slide: str | None = None, late: str | None = None) -> DataFrame:
    """Of each window of event time, rows and the nearest (dist, id). Its state is one row a window."""
    rows = stream.withWatermark("at", late) if late else stream
    w = F.window("at", length, slide) if slide else F.window("at", length)
    return rows.withColumn("dist", euclid(("x", "y"), p)).groupBy(w.alias("w")).agg(F.count("*").alias("n"), F.min(F.struct("dist", "id")).alias("best")).select(F.col("w.start").alias("start"), "n", F.col("best.id").alias("id"), F.col("best.dist").alias("dist"))


def nearest_in_sessions(stream: DataFrame, p: tuple[float, float], gap: str, by: str) -> DataFrame:
    """Of each session of ``by`` (pauses shorter than ``gap``), rows and the nearest."""
    return stream.withColumn("dist", euclid(("x", "y"), p)).groupBy(F.session_window("at", gap).alias("w"), by).agg(F.count("*").alias("n"), F.min(F.struct("dist", "id")).alias("best")).select(by, F.col("w.start").alias("start"), "n", F.col("best.id").alias("id"), F.col("best.dist").alias("dist"))


def running_topk(stream: DataFrame, p: tuple[float, float], k: int, by: str) -> DataFrame:
    """The k nearest so far of each ``by``, again whenever they change; the state holds k pairs a key."""
    import pandas as pd

    def update(key: tuple, frames: Iterator[pd.DataFrame], state: Any) -> Iterator[pd.DataFrame]:
        best = list(zip(*state.get)) if state.exists else []
        for f in frames:
            best = sorted(best + list(zip(f["dist"].tolist(), f["id"].tolist())))[:k]
        state.update(([d for d, _ in best], [i for _, i in best]))
        yield pd.DataFrame({by: [key[0]] * len(best), "nn_rank": range(1, len(best) + 1), "id": [i for _, i in best], "dist": [d for d, _ in best]})

    rows = stream.withColumn("dist", euclid(("x", "y"), p)).select(by, "id", "dist")
    return rows.groupBy(by).applyInPandasWithState(update, f"{by} string, nn_rank long, id long, dist double", "dists array<double>, ids array<long>", "update", "NoTimeout")


def grown_directory(spark: SparkSession, stream: DataFrame, first: Any, add: Callable[[Any, DataFrame], Any], store: tuple[Callable[[Any, str], Any], Callable[[str], Any]] | None = None, folder: str | None = None) -> Any:
    """Feed every micro-batch to ``add(directory, rows)``; returns the last directory.

    With ``store`` (write to a folder, read from a folder) each batch's directory is written to a folder of the batch's own number, made from
    the one of the number before: a batch that runs again writes the same again, and a stream that starts again in ``folder`` goes on
    where it stopped. Without it the directory lives as long as the driver.
    """
    folder = folder or new_folder(spark, "grown")
    box, seen = [first], set()

    def grow(batch: DataFrame, number: int) -> None:
        if store is None:
            if number not in seen:  # a batch that runs again is not added twice
                box[0] = add(box[0], batch)
                seen.add(number)
            return
        write, read = store
        before = first if number == 0 else read(f"{folder}/version={number - 1}")
        write(add(before, batch), f"{folder}/version={number}")
        box[0] = read(f"{folder}/version={number}")

    stream.writeStream.foreachBatch(grow).option("checkpointLocation", f"{folder}/offsets").trigger(availableNow=True).start().awaitTermination()
    return box[0]
