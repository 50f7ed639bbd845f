"""A Python data source that serves checked-out frontier batches, in batch and as a stream."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition, SimpleDataSourceStreamReader


class _Range(InputPartition):
    def __init__(self, lo: int, hi: int) -> None:
        self.lo, self.hi = lo, hi


class FrontierFeed(DataSource):
    """Options: pages (how many ids), batch (ids of one partition or micro-batch)."""

    @classmethod
    def name(cls) -> str:
        return "frontier_feed"

    def schema(self) -> str:
        return "batch long, oid long"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(int(self.options.get("pages", 0)), int(self.options.get("batch", 100)))

    def simpleStreamReader(self, schema) -> SimpleDataSourceStreamReader:
        return _StreamReader(int(self.options.get("pages", 0)), int(self.options.get("batch", 100)))


class _Reader(DataSourceReader):
    def __init__(self, pages: int, batch: int) -> None:
        self.pages, self.batch = pages, batch

    def partitions(self) -> list[InputPartition]:
        return [_Range(i, min(i + self.batch, self.pages)) for i in range(0, self.pages, self.batch)]

    def read(self, partition: _Range) -> Iterator[tuple]:
        for i in range(partition.lo, partition.hi):
            yield partition.lo // self.batch, i


class _StreamReader(SimpleDataSourceStreamReader):
    def __init__(self, pages: int, batch: int) -> None:
        self.pages, self.batch = pages, batch

    def initialOffset(self) -> dict:
        return {"at": 0}

    def read(self, start: dict) -> tuple[Iterator[tuple], dict]:
        lo, hi = start["at"], min(start["at"] + self.batch, self.pages)
        return iter([(lo // self.batch, i) for i in range(lo, hi)]), {"at": hi}

    def readBetweenOffsets(self, start: dict, end: dict) -> Iterator[tuple]:
        return iter([(start["at"] // self.batch, i) for i in range(start["at"], end["at"])])
