"""Python data source "report_layout": regular layouts made in parallel partitions, start range pushed down."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, GreaterThan, GreaterThanOrEqual, InputPartition, LessThan, LessThanOrEqual


class _Part(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.n, self.rd, self.shift = (int(options[k]) for k in ("n", "rd", "shift"))
        self.parts = int(options.get("parts", "4"))
        self.low, self.high = 0, self.n - self.rd

    def partitions(self) -> list[InputPartition]:
        first, last = -(-self.low // self.shift), self.high // self.shift
        step = max(1, -(-(last - first + 1) // self.parts))
        return [_Part(a, min(a + step - 1, last)) for a in range(first, last + 1, step)] or [_Part(0, -1)]

    def read(self, partition: _Part) -> Iterator[tuple]:
        for i in range(partition.first, partition.last + 1):
            yield f"rd{self.rd}-s{self.shift}", i, i * self.shift, i * self.shift + self.rd


class _PushReader(_Reader):
    """Takes bounds on start_tick; needs spark.sql.python.filterPushdown.enabled."""

    def pushFilters(self, filters):  # noqa: N802
        for f in filters:
            if getattr(f, "attribute", None) == ("start_tick",) and isinstance(f, (EqualTo, GreaterThan, GreaterThanOrEqual, LessThan, LessThanOrEqual)):
                v = int(f.value)
                if isinstance(f, (EqualTo, GreaterThan, GreaterThanOrEqual)):
                    self.low = max(self.low, v + isinstance(f, GreaterThan))
                if isinstance(f, (EqualTo, LessThan, LessThanOrEqual)):
                    self.high = min(self.high, v - isinstance(f, LessThan))
            else:
                yield f


class ReportLayoutSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "report_layout"

    def schema(self) -> str:
        return "layout_id string, report_id bigint, start_tick int, end_tick int"

    def reader(self, schema) -> DataSourceReader:
        push = str(self.options.get("pushdown", "false")).lower() == "true"
        return (_PushReader if push else _Reader)(dict(self.options))


def register(spark: SparkSession) -> None:
    spark.dataSource.register(ReportLayoutSource)


def can_push(spark: SparkSession) -> str:
    """Whether the session lets Python sources take filters."""
    return spark.conf.get("spark.sql.python.filterPushdown.enabled", "false")
