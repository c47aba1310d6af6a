"""Rebuilding hosts: base image plus drift record, at once or folded day by day."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def rebuild(hosts: DataFrame, base: DataFrame, compacted: DataFrame) -> DataFrame:
    """Every host's live paths with the signature of their content.

    The base's files of the host's image, overlaid by the record: puts win, deletes take away.
    """
    image_files = hosts.select("vm", "image_id").join(base.select("image_id", "path", F.col("sig").alias("base_sig")), "image_id")
    changed = compacted.select("vm", "path", "op", "sig").withColumn("hit", F.lit(True))
    joined = image_files.select("vm", "path", "base_sig").join(changed, ["vm", "path"], "full_outer")
    return joined.where(F.col("hit").isNull() | (F.col("op") == "put")).select("vm", "path", F.coalesce("sig", "base_sig").alias("sig"))


def merge_offline(image: DataFrame, update: DataFrame) -> DataFrame:
    """Fold a period's changes into the offline record: the later change of a host and path wins."""
    both = image.unionByName(update)
    return both.groupBy("image_id", "vm", "path").agg(F.max("seq").alias("seq"), F.max_by("op", "seq").alias("op"), F.max_by("sig", "seq").alias("sig"))


def contents(recipes: DataFrame, payload: DataFrame) -> DataFrame:
    """Files put together from their blocks, in order, with a signature to verify.

    A file's blocks are one file's bytes, which some task must hold to write it; they are
    joined in one pass (as hex digits, the only text that keeps any byte).
    """
    joined = recipes.join(payload, ["agg_id", "digest"])
    parts = F.transform(F.array_sort(F.collect_list(F.struct("blk_no", "block"))), lambda x: F.hex(x["block"]))
    whole = F.unhex(F.array_join(parts, ""))
    return joined.groupBy("vm", "path", "seq").agg(whole.alias("content")).withColumn("sig", F.sha2("content", 256))


def verify(rebuilt: DataFrame, expected: DataFrame) -> DataFrame:
    """Paths where either side is missing or differs, and the number compared."""
    j = rebuilt.select("vm", "path", F.col("sig").alias("a")).join(expected.select("vm", "path", F.col("sig").alias("b")), ["vm", "path"], "full_outer")
    return j.groupBy("vm").agg(F.count(F.lit(1)).alias("files"), F.sum(F.when(F.col("a").eqNullSafe(F.col("b")), 0).otherwise(1)).cast("long").alias("wrong"))
