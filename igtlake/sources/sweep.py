"""A data source of our own: the identifiers of a catalogue sweep, dealt over partitions."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..constants import BASE


class Span(InputPartition):
    def __init__(self, low: int, high: int):
        self.low, self.high = low, high


class Reader(DataSourceReader):
    """Rows (id, url) of low <= id < high; a lost partition is made again from its two numbers."""

    def __init__(self, options: dict[str, str]):
        self.low, self.high, self.parts = (int(options.get(k, v)) for k, v in (("low", "1"), ("high", "1"), ("parts", "1")))

    def partitions(self) -> list[Span]:
        n = max(self.high - self.low, 0)
        step = max(-(-n // max(self.parts, 1)), 1)
        return [Span(a, min(a + step, self.high)) for a in range(self.low, self.high, step)] or [Span(0, 0)]

    def read(self, partition: Span) -> Iterator[tuple[int, str]]:
        for i in range(partition.low, partition.high):
            yield i, f"{BASE}catalogue/{i}"


class IdSweep(DataSource):
    @classmethod
    def name(cls) -> str:
        return "igt_id_sweep"

    def schema(self) -> str:
        return "id bigint, url string"

    def reader(self, schema) -> Reader:
        return Reader(dict(self.options))


def id_sweep(spark: SparkSession, low: int, high: int, *, parts: int = 4) -> DataFrame:
    spark.dataSource.register(IdSweep)
    return spark.read.format("igt_id_sweep").options(low=low, high=high, parts=parts).load()
