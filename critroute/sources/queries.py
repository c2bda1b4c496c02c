"""A Python data source that generates route queries, for load tests without a query table."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

#: Multipliers that spread the ends of generated queries over the vertices.
SOURCE_STEP, TARGET_STEP = 7919, 104729
#: Rows that a partition makes.
PARTITION_ROWS = 100_000


class _Range(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


class _Reader(DataSourceReader):
    def __init__(self, rows: int, vertices: int):
        self.rows, self.vertices = rows, vertices

    def partitions(self) -> list[_Range]:
        return [_Range(at, min(at + PARTITION_ROWS, self.rows)) for at in range(0, self.rows, PARTITION_ROWS)] or [_Range(0, 0)]

    def read(self, partition: _Range) -> Iterator[tuple[int, int, int]]:
        for qid in range(partition.first, partition.last):
            yield qid, qid * SOURCE_STEP % self.vertices, (qid * TARGET_STEP + 1) % self.vertices


class QuerySource(DataSource):
    """``route_queries``: (qid, s, t) for the options ``rows`` and ``vertices``; the same options give the same rows."""

    @classmethod
    def name(cls) -> str:
        return "route_queries"

    def schema(self) -> str:
        return "qid bigint, s bigint, t bigint"

    def reader(self, schema) -> _Reader:
        rows, vertices = int(self.options.get("rows", "1000")), int(self.options.get("vertices", "25"))
        if rows < 0 or vertices < 1:
            raise ValueError("route_queries needs rows >= 0 and vertices >= 1")
        return _Reader(rows, vertices)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(QuerySource)
