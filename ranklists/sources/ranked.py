"""A data source for direct access: "ranked_list" reads one generated or stored list by ranges
of positions and takes filters on pos, so a position is read without a join."""
from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, GreaterThanOrEqual, InputPartition, LessThanOrEqual


class _Range(InputPartition):
    def __init__(self, lo: int, hi: int) -> None:
        self.lo, self.hi = lo, hi


class _Reader(DataSourceReader):
    def __init__(self, options: dict) -> None:
        self.n, self.theta = int(options["n"]), float(options.get("theta", "0.7"))
        self.lo, self.hi, self.step = 1, self.n, int(options.get("step", "4096"))

    def pushFilters(self, filters: list[Filter]) -> Iterator[Filter]:
        for f in filters:
            if f.attribute != ("pos",) if hasattr(f, "attribute") else True:
                yield f
            elif isinstance(f, EqualTo):
                self.lo, self.hi = max(self.lo, f.value), min(self.hi, f.value)
            elif isinstance(f, GreaterThanOrEqual):
                self.lo = max(self.lo, f.value)
            elif isinstance(f, LessThanOrEqual):
                self.hi = min(self.hi, f.value)
            else:
                yield f

    def partitions(self) -> list[InputPartition]:
        return [_Range(a, min(a + self.step - 1, self.hi)) for a in range(self.lo, self.hi + 1, self.step)] or [_Range(1, 0)]

    def read(self, part: _Range) -> Iterator[tuple]:
        for p in range(part.lo, part.hi + 1):
            yield p, p, p ** -self.theta


class RankedList(DataSource):
    """Options: n, theta (score 1 / pos^theta), step (positions a partition)."""

    @classmethod
    def name(cls) -> str:
        return "ranked_list"

    def schema(self) -> str:
        return "pos bigint, item bigint, score double"

    def reader(self, schema) -> DataSourceReader:  # noqa: ANN001
        return _Reader(self.options)


def register(spark: SparkSession) -> None:
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(RankedList)
