"""``clip``: a Python data source of generated frames, one partition per chunk.

Options: frames, fps, seconds (of a chunk), and first and count for a range of
frames: chunks outside of it are no partitions. The range is an option and not a
pushed filter because Spark keeps one reader for all uses of a loaded DataFrame.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class Chunk(InputPartition):
    def __init__(self, first: int, end: int):
        self.first, self.end = first, end


class ClipReader(DataSourceReader):
    def __init__(self, options: dict):
        frames = int(options.get("frames", "100"))
        self.size = int(options.get("fps", "24")) * int(options.get("seconds", "1"))
        self.low = int(options.get("first", "0"))
        self.high = min(frames, self.low + int(options.get("count", str(frames))))

    def partitions(self) -> list[InputPartition]:
        edges = range(self.low - self.low % self.size, self.high, self.size)
        return [Chunk(max(at, self.low), min(at + self.size, self.high)) for at in edges] or [Chunk(0, 0)]

    def read(self, partition: Chunk) -> Iterator[tuple]:
        for pts in range(partition.first, partition.end):
            yield 0, pts, pts * 7 % 256, pts * 11 % 256, pts * 13 % 256


class ClipSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "clip"

    def schema(self) -> str:
        return "video_id long, pts long, r long, g long, b long"

    def reader(self, schema) -> ClipReader:
        return ClipReader(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(ClipSource)
