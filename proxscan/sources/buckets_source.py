"""spark.read.format("proxscan_buckets"): the bucket table of a saved index with each bucket's distances from a point.

Options: path (of the index), px, py. Comparisons on ``mind`` and ``maxd`` are applied by the reader, so buckets out of reach never
leave it. The objects themselves are read by Spark's own Parquet reader.
"""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, GreaterThan, GreaterThanOrEqual, InputPartition, LessThan, LessThanOrEqual

SCHEMA = "bucket_id bigint, n_rows bigint, tight_lo0 double, tight_lo1 double, tight_hi0 double, tight_hi1 double, mind double, maxd double"


class BucketsReader(DataSourceReader):
    def __init__(self, options: dict) -> None:
        self.path, self.p = options["path"], (float(options["px"]), float(options["py"]))
        self.tests: list[tuple[str, str, float]] = []

    def pushFilters(self, filters):
        kinds = {LessThan: "lt", LessThanOrEqual: "le", GreaterThan: "gt", GreaterThanOrEqual: "ge"}
        for f in filters:
            if type(f) in kinds and len(f.attribute) == 1 and f.attribute[0] in ("mind", "maxd"):
                self.tests.append((f.attribute[0], kinds[type(f)], float(f.value)))
            else:
                yield f

    def partitions(self):
        import json

        from pyarrow import fs

        where, root = fs.FileSystem.from_uri(self.path)
        listed = lambda at: sorted(x.path for x in where.get_file_info(fs.FileSelector(at)) if x.is_file and not x.base_name.startswith(("_", ".")))
        manifest = "".join(where.open_input_file(f).read().decode() for f in listed(f"{root}/manifest"))
        return [InputPartition(f) for f in listed(f"{root}/{json.loads(manifest)['version']}/buckets")]

    def read(self, partition):
        import operator

        import numpy as np
        import pyarrow as pa
        import pyarrow.parquet as pq
        from pyarrow import fs

        where, _ = fs.FileSystem.from_uri(self.path)
        with where.open_input_file(partition.value) as f:
            t = pq.read_table(f, columns=["bucket_id", "n_rows", "tight_lo0", "tight_lo1", "tight_hi0", "tight_hi1"])
        lo, hi = ([t.column(f"tight_{s}{d}").to_numpy() for d in (0, 1)] for s in ("lo", "hi"))
        near = np.sqrt(sum(np.maximum(np.maximum(a - v, v - b), 0.0) ** 2 for a, b, v in zip(lo, hi, self.p)))
        far = np.sqrt(sum(np.maximum(np.abs(v - a), np.abs(v - b)) ** 2 for a, b, v in zip(lo, hi, self.p)))
        t = t.append_column("mind", pa.array(near)).append_column("maxd", pa.array(far))
        keep = np.ones(len(t), bool)
        for name, test, value in self.tests:
            keep &= getattr(operator, test)(t.column(name).to_numpy(), value)
        yield from t.filter(pa.array(keep)).to_batches()


class BucketsSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "proxscan_buckets"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return BucketsReader(dict(self.options))


def register(spark: SparkSession) -> None:
    import sys

    from pyspark import cloudpickle

    cloudpickle.register_pickle_by_value(sys.modules[__name__])  # workers need no copy of this package
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")  # a setting of the running session; without it Spark refuses readers that take filters
    spark.dataSource.register(BucketsSource)
