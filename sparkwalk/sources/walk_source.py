"""spark.read.format('walk_starts') and readStream: requests to start walks.

Options: vertices (how many), walkers (rows of a batch read), per_batch (rows of a stream's
micro-batch), partitions. Walker i starts at vertex i mod vertices.
"""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition, SimpleDataSourceStreamReader

SCHEMA = "walker long, start long"


class _Span(InputPartition):
    def __init__(self, lo: int, hi: int):
        self.lo, self.hi = lo, hi


class _Reader(DataSourceReader):
    def __init__(self, options):
        self.vertices, self.walkers = int(options.get("vertices", 1)), int(options.get("walkers", 0))
        self.parts = max(1, int(options.get("partitions", 4)))

    def partitions(self):
        cut = [self.walkers * i // self.parts for i in range(self.parts + 1)]
        return [_Span(a, b) for a, b in zip(cut, cut[1:], strict=False)]

    def read(self, partition):
        for i in range(partition.lo, partition.hi):
            yield i, i % self.vertices


class _Stream(SimpleDataSourceStreamReader):
    def __init__(self, options):
        self.vertices, self.per_batch, self.walkers = int(options.get("vertices", 1)), int(options.get("per_batch", 10)), int(options.get("walkers", 1 << 62))

    def initialOffset(self):  # noqa: N802
        return {"at": 0}

    def read(self, start):
        lo, hi = start["at"], min(self.walkers, start["at"] + self.per_batch)
        return iter([(i, i % self.vertices) for i in range(lo, hi)]), {"at": hi}

    def readBetweenOffsets(self, start, end):  # noqa: N802
        return iter([(i, i % self.vertices) for i in range(start["at"], end["at"])])


class WalkStarts(DataSource):
    @classmethod
    def name(cls):
        return "walk_starts"

    def schema(self):
        return SCHEMA

    def reader(self, schema):
        return _Reader(self.options)

    def simpleStreamReader(self, schema):  # noqa: N802
        return _Stream(self.options)


def register(spark) -> None:
    spark.dataSource.register(WalkStarts)
