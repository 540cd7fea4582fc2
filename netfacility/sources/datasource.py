"""A Python data source of synthetic plane nodes: spark.read.format("plane_net").option("n", ...).load()."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from netfacility.functions.portable import FIRST, PRIME, SALT, SECOND


class PlaneNet(DataSource):
    """Options: n (nodes), side (default 1000000), salt (default 1), parts (default 8)."""

    @classmethod
    def name(cls) -> str:
        return "plane_net"

    def schema(self) -> str:
        return "node bigint, x bigint, y bigint"

    def reader(self, schema):
        return PlaneReader(self.options)


class PlaneReader(DataSourceReader):
    def __init__(self, options):
        self.n, self.side = int(options.get("n", 1000)), int(options.get("side", 1_000_000))
        self.salt, self.parts = int(options.get("salt", 1)), int(options.get("parts", 8))

    def partitions(self):
        step = -(-self.n // max(1, self.parts))
        return [InputPartition((lo, min(lo + step, self.n))) for lo in range(0, self.n, max(1, step))]

    def read(self, partition):
        import numpy as np

        lo, hi = partition.value
        for at in range(lo, hi, 50_000):
            key = np.arange(at, min(at + 50_000, hi), dtype=np.int64)

            def mixed(salt, key=key):
                a = ((key + 1 + salt * SALT) * FIRST) % PRIME
                return (((a * a % PRIME) * SECOND + salt) % PRIME) % self.side

            yield pa.RecordBatch.from_arrays([pa.array(key), pa.array(mixed(self.salt)), pa.array(mixed(self.salt + 1))], names=["node", "x", "y"])


def register(spark) -> None:
    spark.dataSource.register(PlaneNet)
