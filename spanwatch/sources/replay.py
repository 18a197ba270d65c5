"""A Python data source that replays a reproducible series of counts, for trying monitors without data.

``spark.read.format("counts").option("n", 1000).load()`` and the same with readStream: rows (ts, t, v), one for each
unit of a second, Poisson counts with a planted burst.  Every row depends on the seed and its unit alone, so any
partition or batch can be read again after a failure.
"""

from __future__ import annotations

import datetime
from collections.abc import Iterator

import numpy as np
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceStreamReader, InputPartition

ORIGIN = datetime.datetime(2024, 1, 1)


class Units(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


class _Counts:
    def __init__(self, options: dict):
        self.n = int(options.get("n", 1_000))
        self.rate = float(options.get("rate", 0.5))
        self.seed = int(options.get("seed", 42))
        self.batch = int(options.get("batch", 250))
        self.burst = (int(options.get("burst_start", self.n // 2)), int(options.get("burst_length", 40)))

    def rows(self, p: Units) -> Iterator[tuple]:
        for t in range(p.first, p.last):
            more = 1 if 0 <= t - self.burst[0] < self.burst[1] else 0
            yield ORIGIN + datetime.timedelta(seconds=t), t, int(np.random.default_rng([self.seed, t]).poisson(self.rate)) + more


class CountsReader(_Counts, DataSourceReader):
    def partitions(self) -> list[Units]:
        return [Units(a, min(self.n, a + self.batch)) for a in range(0, self.n, self.batch)]

    def read(self, partition: Units) -> Iterator[tuple]:
        return self.rows(partition)


class CountsStreamReader(_Counts, DataSourceStreamReader):
    def __init__(self, options: dict):
        super().__init__(options)
        self.at = 0

    def initialOffset(self) -> dict:
        return {"t": 0}

    def latestOffset(self) -> dict:
        self.at = min(self.n, self.at + self.batch)
        return {"t": self.at}

    def partitions(self, start: dict, end: dict) -> list[Units]:
        return [Units(start["t"], end["t"])]

    def read(self, partition: Units) -> Iterator[tuple]:
        return self.rows(partition)

    def commit(self, end: dict) -> None:
        pass


class Counts(DataSource):
    @classmethod
    def name(cls) -> str:
        return "counts"

    def schema(self) -> str:
        return "ts timestamp, t bigint, v bigint"

    def reader(self, schema) -> CountsReader:
        return CountsReader(dict(self.options))

    def streamReader(self, schema) -> CountsStreamReader:
        return CountsStreamReader(dict(self.options))


def register(spark: SparkSession) -> None:
    spark.dataSource.register(Counts)
