"""A batch data source of generated small-world edges: ``spark.read.format("smallworld").option("rings", …).load()``."""

from __future__ import annotations

from collections.abc import Iterator
from hashlib import md5

import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class _Range(InputPartition):
    def __init__(self, low: int, high: int):
        self.low, self.high = low, high


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        get = lambda k, x: int(options.get(k, x))
        self.rings, self.size, self.k = get("rings", 20), get("size", 50), get("k", 6)
        self.percent, self.seed, self.parts = get("rewire_percent", 5), get("seed", 42), get("partitions", 8)

    def partitions(self) -> list[InputPartition]:
        n, p = self.rings * self.size, self.parts
        return [_Range(n * i // p, n * (i + 1) // p) for i in range(p)]

    def read(self, part: _Range) -> Iterator[pa.RecordBatch]:
        n, size = self.rings * self.size, self.size
        draw = lambda v, step, seed: int(md5(f"{v}:{step}:{seed}".encode()).hexdigest()[:8], 16)
        for low in range(part.low, part.high, 10_000):
            src, dst = [], []
            for v in range(low, min(part.high, low + 10_000)):
                for step in range(1, self.k // 2 + 1):
                    moved = draw(v, step, self.seed + 1) * 100 < self.percent << 32
                    to = draw(v, step, self.seed) % n if moved else v - v % size + (v + step) % size
                    if to != v:
                        src.append(v)
                        dst.append(to)
            yield pa.RecordBatch.from_arrays([pa.array(src, pa.int64()), pa.array(dst, pa.int64()), pa.array([1] * len(src), pa.int64())], names=["src", "dst", "w"])


class SmallWorldSource(DataSource):
    """Options: rings, size (vertices of a ring), k, rewire_percent, seed, partitions. Each partition makes its own range of vertices."""

    @classmethod
    def name(cls) -> str:
        return "smallworld"

    def schema(self) -> str:
        return "src long, dst long, w long"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options)


def register_source(spark: SparkSession) -> None:
    spark.dataSource.register(SmallWorldSource)
