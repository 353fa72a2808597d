"""A batch source of Zipf-distributed keys and a stream source that replays a count of them."""

from __future__ import annotations

import bisect
from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition, SimpleDataSourceStreamReader


def _uniform(k: int) -> float:
    """A number in [0, 1) for row k, by the public splitmix steps."""
    x = (k + 1) * 0x9E3779B97F4A7C15 & (1 << 64) - 1
    x = (x ^ (x >> 30)) * 0xBF58476D1CE4E5B9 & (1 << 64) - 1
    x = (x ^ (x >> 27)) * 0x94D049BB133111EB & (1 << 64) - 1
    return ((x ^ (x >> 31)) >> 11) * 2.0**-53


def _law(z: float, bits: int) -> list[float]:
    total, out = 0.0, []
    for k in range(1 << bits):
        total += (k + 1) ** -z
        out.append(total)
    return [v / total for v in out]


class _Part(InputPartition):
    def __init__(self, low: int, high: int):
        self.low, self.high = low, high


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.rows, self.parts = int(options.get("rows", 1000)), int(options.get("partitions", 4))
        self.z, self.bits = float(options.get("z", 1.0)), int(options.get("bits", 14))

    def partitions(self) -> list[_Part]:
        return [_Part(self.rows * k // self.parts, self.rows * (k + 1) // self.parts) for k in range(self.parts)]

    def read(self, partition: _Part) -> Iterator[tuple[int, int]]:
        law = _law(self.z, self.bits)
        for k in range(partition.low, partition.high):
            yield k, min(bisect.bisect_right(law, _uniform(k)), len(law) - 1)


class _Stream(SimpleDataSourceStreamReader):
    def __init__(self, options: dict):
        self.reader, self.step = _Reader(options), int(options.get("step", 100))

    def initialOffset(self) -> dict:
        return {"row": 0}

    def read(self, start: dict) -> tuple[Iterator[tuple[int, int]], dict]:
        end = min(start["row"] + self.step, self.reader.rows)
        return self.reader.read(_Part(start["row"], end)), {"row": end}

    def readBetweenOffsets(self, start: dict, end: dict) -> Iterator[tuple[int, int]]:
        return self.reader.read(_Part(start["row"], end["row"]))

    def commit(self, end: dict) -> None:
        pass


class Zipf(DataSource):
    """Options rows, partitions, z, bits; step for streams. Row k is the same in every run."""

    @classmethod
    def name(cls) -> str:
        return "zipf"

    def schema(self) -> str:
        return "row bigint, key bigint"

    def reader(self, schema) -> _Reader:
        return _Reader(self.options)

    def simpleStreamReader(self, schema) -> _Stream:
        return _Stream(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(Zipf)
