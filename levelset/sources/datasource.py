"""A Python data source named ``rmat``: one input partition per range of edge ids."""

from __future__ import annotations

import hashlib

import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from levelset.sources.rmat import ADDEND, EDGE_FACTOR, MULTIPLIER, thresholds


class _Range(InputPartition):
    def __init__(self, start: int, stop: int):
        self.start, self.stop = start, stop


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.scale, self.seed = int(options.get("scale", 8)), options.get("seed", "42")
        self.factor, self.parts = int(options.get("edge_factor", EDGE_FACTOR)), int(options.get("partitions", 8))

    def partitions(self):
        n = self.factor << self.scale
        cuts = [n * k // self.parts for k in range(self.parts + 1)]
        return [_Range(a, b) for a, b in zip(cuts, cuts[1:]) if a < b]

    def read(self, partition: _Range):
        t1, t2, t3 = thresholds()
        ids, rows, cols = [], [], []
        for e in range(partition.start, partition.stop):
            r = c = 0
            for k in range(1, self.scale + 1):
                u = int(hashlib.md5(f"{self.seed}:{e}:{k}".encode()).hexdigest()[:8], 16)
                r, c = 2 * r + (u >= t2), 2 * c + (t1 <= u < t2 or u >= t3)
            ids.append(e), rows.append((r * MULTIPLIER + ADDEND) % (1 << self.scale)), cols.append((c * MULTIPLIER + ADDEND) % (1 << self.scale))
        yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in (ids, rows, cols)], names=["edge_id", "src", "dst"])


class RmatSource(DataSource):
    """``spark.read.format("rmat").option("scale", 8).load()``"""

    @classmethod
    def name(cls) -> str:
        return "rmat"

    def schema(self) -> str:
        return "edge_id bigint, src bigint, dst bigint"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(dict(self.options))


def register(spark: SparkSession) -> None:
    spark.dataSource.register(RmatSource)
