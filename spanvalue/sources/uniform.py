"""Generated uniform spans as a Python data source: batch and stream."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceStreamReader, InputPartition


class _Range(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


def make(i: int, seed: int, top: int, length: int) -> tuple[int, int, int, int]:
    """Row ``i``: id, lo, hi, value; uniform by a multiplicative mix of the number and the seed."""
    x = (i * 0x9E3779B97F4A7C15 + seed * 0xBF58476D1CE4E5B9) & (2**64 - 1)
    draws = []
    for _ in range(3):
        x ^= x >> 31
        x = x * 0x94D049BB133111EB & (2**64 - 1)
        draws.append((x ^ (x >> 29)) >> 8)
    lo = 1 + draws[0] % top
    return i, lo, min(lo + draws[1] % length, top), 1 + draws[2] % top


class UniformSpans(DataSource):
    """Options: rows, seed, top, length, partitions."""

    @classmethod
    def name(cls) -> str:
        return "uniform_spans"

    def schema(self) -> str:
        return "id long, lo long, hi long, value long"

    def reader(self, schema) -> DataSourceReader:
        return _Batch(self.options)

    def streamReader(self, schema) -> DataSourceStreamReader:  # noqa: N802
        return _Stream(self.options)


class _Rows:
    def __init__(self, options):
        self.rows, self.seed = int(options.get("rows", 1000)), int(options.get("seed", 1))
        self.top, self.length = int(options.get("top", 2**25 - 1)), int(options.get("length", 2**17))
        self.parts = int(options.get("partitions", 4))

    def read(self, partition) -> Iterator[tuple]:
        for i in range(partition.first, partition.last):
            yield make(i, self.seed, self.top, self.length)

    def _split(self, a: int, b: int) -> list[_Range]:
        step = max(1, -(-(b - a) // self.parts))
        return [_Range(x, min(b, x + step)) for x in range(a, b, step)]


class _Batch(_Rows, DataSourceReader):
    def partitions(self) -> list[_Range]:
        return self._split(0, self.rows)


class _Stream(_Rows, DataSourceStreamReader):
    def initialOffset(self) -> dict:  # noqa: N802
        return {"at": 0}

    def latestOffset(self) -> dict:  # noqa: N802
        return {"at": self.rows}

    def partitions(self, start: dict, end: dict) -> list[_Range]:
        return self._split(start["at"], end["at"])

    def commit(self, end: dict) -> None:
        pass


def rows(spark: SparkSession, sf_dir: str, count: int = 2000) -> DataFrame:
    spark.dataSource.register(UniformSpans)
    return spark.read.format("uniform_spans").option("rows", count).load()
