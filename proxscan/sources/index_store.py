"""A directory and its objects on disk: data in parts of neighbouring buckets, the bucket table, and a manifest.

Every bucket lies in one part, and the bucket table says in which; a scan that knows which buckets it may open reads only
their parts (partition pruning, no file of another part is opened), and inside them only the row groups that
the comparisons on the key leave. Every write is a new version; the manifest names the current one last.
"""

from __future__ import annotations

import json
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..objects import PointSpec
from ..plans.directory import SplitDirectory
from ..plans.ranks import running
from .shared import bounded, written


def dealt(buckets: DataFrame, parts: int) -> DataFrame:
    """``buckets`` with ``part``: consecutive buckets of about equally many rows together."""
    total = buckets.agg(F.sum("n_rows")).first()[0] or 0
    each = max(1, -(-total // max(1, parts)))
    upto = running(buckets.drop("part"), "bucket_id", [], {"_upto": F.col("n_rows")})
    return upto.withColumn("part", F.expr(f"cast((_upto - 1) div {each} as int)")).drop("_upto")


def write_index(directory: SplitDirectory, path: str, files: int | None = None) -> str:
    """Write a new version below ``path`` and return its name. ``files``: parts of the data, one file each."""
    spark, version = directory.data.sparkSession, uuid.uuid4().hex
    buckets = written(dealt(directory.buckets, files or max(1, spark.sparkContext.defaultParallelism)), "dealt-buckets")
    data = directory.data.drop("part").join(bounded(buckets.select("bucket_id", "part"), 16), "bucket_id")
    data.repartition("part").sortWithinPartitions("part", "bucket_id").write.partitionBy("part").parquet(f"{path}/{version}/data")
    buckets.write.parquet(f"{path}/{version}/buckets")
    s = directory.spec
    manifest = {"version": version, "id": s.id, "coords": s.coords, "lo": s.lo, "hi": s.hi, "capacity": directory.capacity, "bits": directory.bits}
    spark.createDataFrame([(json.dumps(manifest),)], "manifest string").coalesce(1).write.mode("overwrite").text(f"{path}/manifest")
    return version


def read_index(spark: SparkSession, path: str) -> SplitDirectory:
    m = json.loads(spark.read.text(f"{path}/manifest").first()[0])
    spec = PointSpec(m["id"], tuple(m["coords"]), tuple(m["lo"]), tuple(m["hi"]))
    base = f"{path}/{m['version']}"
    return SplitDirectory(spec, spark.read.parquet(f"{base}/data"), spark.read.parquet(f"{base}/buckets"), m["capacity"], m["bits"])
