"""The k nearest of every group as a mergeable aggregate."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def nearest_per_group(df: DataFrame, group: str, k: int, dist: str = "dist", id_col: str = "id") -> DataFrame:
    """The k rows of least (dist, id) of each group. Every batch keeps k of each of its groups before the
    shuffle, so a group of any size moves few rows."""
    names = df.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            t = pa.Table.from_batches([b]).sort_by([(group, "ascending"), (dist, "ascending"), (id_col, "ascending")])
            key = t.column(group).combine_chunks()
            if len(key):
                code = pc.rank(key, tiebreaker="min").to_numpy()
                first = code - 1  # rows of a group start at its least rank
                keep = (pa.array(range(len(key))).to_numpy() - first) < k
                t = t.filter(pa.array(keep))
            yield from t.select(names).to_batches()

    w = Window.partitionBy(group).orderBy(dist, id_col)
    return df.mapInArrow(run, df.schema).withColumn("_rn", F.row_number().over(w)).where(F.col("_rn") <= k).drop("_rn")
