"""Intermediate tables in the folder that the driver and all executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: A table is broadcast if its rows hold at most so many bytes.
BROADCAST_BYTES = 32 << 20
#: Folders that this process has made and not deleted yet.
_MADE: list[str] = []


def shared_root(spark: SparkSession) -> str:
    """The folder of ``spark.checkpoint.dir``. Where that is unset, a local folder is set for a local master (tests); a cluster must name one."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        root = "file://" + tempfile.mkdtemp(prefix="proxscan-shared-")
        spark.conf.set("spark.checkpoint.dir", root)
    return root.rstrip("/")


def new_folder(spark: SparkSession, label: str) -> str:
    path = f"{shared_root(spark)}/proxscan-{label}-{uuid.uuid4().hex}"
    _MADE.append(path)
    return path


def bounded(df: DataFrame, row_bytes: int) -> DataFrame:
    """``df`` marked for broadcast if it is proven small: its rows are counted, at ``row_bytes`` bytes each at most."""
    return F.broadcast(df) if df.count() * row_bytes <= BROADCAST_BYTES else df


def remove_written(spark: SparkSession) -> int:
    """Delete what this process has written below the shared folder, once no result is read from it any more. Returns the number of folders."""
    jvm, conf = spark._jvm, spark._jsc.hadoopConfiguration()
    n = 0
    while _MADE:
        path = jvm.org.apache.hadoop.fs.Path(_MADE.pop())
        n += path.getFileSystem(conf).delete(path, True)
    return n


def written(df: DataFrame, label: str) -> DataFrame:
    """``df`` written as a Parquet table in the shared folder and read again: its lineage ends here,
    so the rows are the same however often an executor is lost afterwards."""
    path = new_folder(df.sparkSession, label)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
