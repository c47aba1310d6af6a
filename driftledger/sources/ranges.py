"""A source for files larger than a task: byte ranges with overlap, one partition each."""

from __future__ import annotations

import glob
import os

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class Range(InputPartition):
    def __init__(self, path: str, base: int, lead: int, size: int, total: int):
        self.path, self.base, self.lead, self.size, self.total = path, base, lead, size, total


class ByteRanges(DataSource):
    """``spark.read.format("byte_ranges").option("path", pattern).option("size", n).option("overlap", k)``."""

    @classmethod
    def name(cls) -> str:
        return "byte_ranges"

    def schema(self) -> str:
        return "path string, base long, lead long, n long, part binary"

    def reader(self, schema) -> "RangeReader":
        return RangeReader(self.options)


class RangeReader(DataSourceReader):
    def __init__(self, options):
        self.pattern, self.size, self.overlap = options["path"], int(options.get("size", 64 << 20)), int(options.get("overlap", 47))

    def partitions(self) -> list[Range]:
        found = []
        for path in sorted(glob.glob(self.pattern)):
            total = os.path.getsize(path)
            for base in range(0, total, self.size):
                lead = min(base, self.overlap)
                found.append(Range(path, base, lead, min(self.size, total - base) + lead, total))
        return found

    def read(self, partition: Range):
        with open(partition.path, "rb") as f:
            f.seek(partition.base - partition.lead)
            yield partition.path, partition.base, partition.lead, partition.total, f.read(partition.size)
