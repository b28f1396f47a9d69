"""``spark.read.format("tree_random")``: a generated complete tree as a data source, in partitions.

Options: nodes (1000000), fanout (2), labels (6), seed (7), partitions (8).
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from .shred import _heap_codes


class _Range(InputPartition):
    def __init__(self, lo: int, hi: int):
        super().__init__(lo)
        self.lo, self.hi = lo, hi


class _Reader(DataSourceReader):
    def __init__(self, options):
        self.n, self.k = int(options.get("nodes", 1_000_000)), int(options.get("fanout", 2))
        self.labels, self.seed, self.parts = int(options.get("labels", 6)), int(options.get("seed", 7)), int(options.get("partitions", 8))

    def partitions(self) -> list[_Range]:
        cuts = [self.n * i // self.parts for i in range(self.parts + 1)]
        return [_Range(a, b) for a, b in zip(cuts, cuts[1:])]

    def read(self, partition: _Range) -> Iterator[pa.RecordBatch]:
        for lo in range(partition.lo, partition.hi, 50_000):
            ids = np.arange(lo, min(lo + 50_000, partition.hi))
            c = _heap_codes(self.n, self.k, False)(pa.array(ids))
            mixed = (ids.astype(np.uint64) + np.uint64(self.seed)) * np.uint64(0x9E3779B97F4A7C15)
            label = pa.array([f"A{x + 1}" for x in ((mixed >> np.uint64(33)) % np.uint64(self.labels)).tolist()])
            columns = [pa.array(np.zeros(len(ids), np.int64)), c.field("left"), c.field("right"), c.field("level"), label, pa.array(ids)]
            yield pa.RecordBatch.from_arrays(columns, ["doc_id", "left", "right", "level", "label", "ref"])


class RandomTree(DataSource):
    @classmethod
    def name(cls) -> str:
        return "tree_random"

    def schema(self) -> str:
        return "doc_id bigint, left bigint, right bigint, level int, label string, ref bigint"

    def reader(self, schema) -> _Reader:
        return _Reader(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(RandomTree)
