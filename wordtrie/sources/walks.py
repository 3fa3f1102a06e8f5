"""A Python data source of random walks: a partition per range of ids, so it scales as far as ids go (IO5)."""

from __future__ import annotations

import numpy as np
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition, SimpleDataSourceStreamReader

from ..functions import core


class _Range(InputPartition):
    def __init__(self, begin: int, end: int):
        self.begin, self.end = begin, end


def _rows(begin: int, end: int, n: int, seed: int):
    for at in range(begin, end, 1024):
        ids = np.arange(at, min(end, at + 1024))
        for i, walk in zip(ids.tolist(), core.gaussian_walk(ids, n, seed).tolist()):
            yield i, walk


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.count, self.n, self.seed = (int(options.get(k, v)) for k, v in (("count", 1000), ("n", 256), ("seed", 0)))
        self.parts = int(options.get("parts", 8))

    def partitions(self):
        cuts = [self.count * i // self.parts for i in range(self.parts + 1)]
        return [_Range(a, b) for a, b in zip(cuts[:-1], cuts[1:]) if a < b]

    def read(self, partition: _Range):
        return _rows(partition.begin, partition.end, self.n, self.seed)


class _Stream(SimpleDataSourceStreamReader):
    def __init__(self, options: dict):
        self.count, self.n, self.seed, self.step = (int(options.get(k, v)) for k, v in (("count", 1000), ("n", 256), ("seed", 0), ("step", 100)))

    def initialOffset(self):
        return {"at": 0}

    def read(self, start: dict):
        end = min(self.count, start["at"] + self.step)
        return _rows(start["at"], end, self.n, self.seed), {"at": end}

    def readBetweenOffsets(self, start: dict, end: dict):
        return _rows(start["at"], end["at"], self.n, self.seed)

    def commit(self, end: dict):
        pass


class WalkSource(DataSource):
    """format("random_walk"), options count, n, seed, parts (batch) or step (stream)."""

    @classmethod
    def name(cls) -> str:
        return "random_walk"

    def schema(self) -> str:
        return "series_id bigint, values array<double>"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options)

    def simpleStreamReader(self, schema) -> SimpleDataSourceStreamReader:
        return _Stream(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(WalkSource)
