"""Raw files and monitor logs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def raw_files(spark: SparkSession, folder: str, glob: str = "*") -> DataFrame:
    """path, modificationTime, length, content of files on a host's disk."""
    return spark.read.format("binaryFile").option("pathGlobFilter", glob).load(folder)


def lines(notifs: DataFrame) -> DataFrame:
    """Log lines of a file monitor."""
    return notifs.select(F.format_string("[%d] host=vm-%d event=%s path=/data/%d size=%d", "seq", "vm", "op", "path", "bytes").alias("value"))


def parse(log: DataFrame) -> DataFrame:
    """Log lines as notifications; lines that are none are left out."""
    pattern = r"^\[(\d+)\] host=vm-(\d+) event=(\w+) path=/data/(\d+) size=(\d+)$"
    part = lambda i: F.regexp_extract("value", pattern, i)
    return log.where(F.col("value").rlike(pattern)).select(
        part(1).cast("long").alias("seq"), part(2).cast("long").alias("vm"), part(4).cast("long").alias("path"), part(3).alias("op"), part(5).cast("long").alias("bytes")
    )
