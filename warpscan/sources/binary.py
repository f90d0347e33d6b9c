"""A Python data source for series stored as raw little-endian doubles.

``spark.read.format("binary_series").option("path", ...).option("block_points", ...).option("n_max", ...)``
gives blocks with halo straight from the file: each partition reads its own range of bytes.
"""

from __future__ import annotations

import os

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..schemas import BLOCK


class _Range(InputPartition):
    def __init__(self, block: int, first: int, count: int, own: int):
        self.block, self.first, self.count, self.own = block, first, count, own


class BinarySeries(DataSource):
    @classmethod
    def name(cls) -> str:
        return "binary_series"

    def schema(self) -> str:
        return BLOCK

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options)


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.path, self.name = options["path"], options.get("series_id", "file")
        self.size, self.halo = int(options.get("block_points", 1 << 20)), int(options.get("n_max", 1024)) - 1

    def partitions(self):
        total = os.path.getsize(self.path) // 8
        return [_Range(b, a, min(self.size + self.halo, total - a), min(self.size, total - a)) for b, a in enumerate(range(0, total, self.size))]

    def read(self, partition):
        import numpy as np

        with open(self.path, "rb") as f:
            f.seek(8 * partition.first)
            vals = np.frombuffer(f.read(8 * partition.count), "<f8")
        yield self.name, partition.block, partition.first + 1, partition.own, vals.tolist()
