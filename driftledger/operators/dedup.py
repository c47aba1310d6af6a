"""Two-round transfer: hashes first, then each unseen block from one holder.

Fingerprints: vm, path, seq, agg_id, blk_no, off, len, digest. Their content is in no plan
of this module; round 2 reads it by (vm, path, off, len).
"""

from __future__ import annotations

from decimal import Decimal

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


#: Block numbers of a file take up the last 18 digits of the order, its version the 19 before: any two LONGs fit.
_BLOCKS = 10**18


def order() -> Column:
    """Total order of block writes by (version, block), as one DECIMAL: a mutable aggregation buffer, so that hash aggregation serves."""
    return F.col("seq").cast("decimal(19,0)") * F.lit(Decimal(_BLOCKS)) + F.col("blk_no").cast("decimal(19,0)")


def seed_from_images(golden_fps: DataFrame) -> DataFrame:
    """Index entries for the blocks of the base images."""
    return golden_fps.select("agg_id", "digest").distinct()


def two_round(fps: DataFrame, index: DataFrame | None = None) -> DataFrame:
    """One request for each block that the index does not have: its first writer is asked.

    The minimum over a total order combines before the shuffle, so a block written by every
    host moves one row from each task.
    """
    if index is not None:
        fps = fps.join(index, ["agg_id", "digest"], "left_anti")
    o = order()
    asked = fps.groupBy("agg_id", "digest").agg(F.min(o).alias("ord"), F.min_by("vm", o).alias("vm"), F.min_by("path", o).alias("path"), F.min_by("off", o).alias("off"), F.min_by("len", o).alias("len"))
    return asked.withColumn("blk_no", F.pmod("ord", F.lit(Decimal(_BLOCKS))).cast("long")).withColumn("seq", F.floor((F.col("ord") - F.col("blk_no")) / F.lit(Decimal(_BLOCKS))).cast("long")).select(
        "agg_id", "digest", "vm", "path", "seq", "blk_no", "off", "len")


def updated_index(index: DataFrame, requests: DataFrame) -> DataFrame:
    return index.select("agg_id", "digest").unionByName(requests.select("agg_id", "digest"))


def by_batch(fps: DataFrame, batch: Column) -> DataFrame:
    """New and all bytes of each batch: a block is new in the first batch that has it, so no loop is needed."""
    first = fps.withColumn("batch", batch).groupBy("agg_id", "digest").agg(F.min("batch").alias("batch"), F.first("len").alias("len"))
    new = first.groupBy("batch").agg(F.sum("len").alias("new_bytes"), F.count(F.lit(1)).alias("new_blocks"))
    every = fps.withColumn("batch", batch).groupBy("batch").agg(F.sum("len").alias("bytes"))
    return every.join(new, "batch", "left").select("batch", "bytes", F.coalesce("new_bytes", F.lit(0)).alias("new_bytes"), F.coalesce("new_blocks", F.lit(0)).alias("new_blocks"))


def origins(fps: DataFrame) -> DataFrame:
    """Bytes by host and origin: first copy anywhere, repeated within the host, or first here but known from another."""
    o = order()
    hosts = fps.groupBy("digest", "vm").agg(F.min(o).alias("mine"), F.sum("len").alias("bytes"), F.first("len").alias("len"))  # a row for each host at most
    first = hosts.withColumn("first", F.min("mine").over(Window.partitionBy("digest")))
    return first.groupBy("vm").agg(
        F.sum(F.when(F.col("mine") == F.col("first"), F.col("len")).otherwise(0)).alias("first_bytes"),
        F.sum(F.when(F.col("mine") != F.col("first"), F.col("len")).otherwise(0)).alias("inter_bytes"),
        F.sum(F.col("bytes") - F.col("len")).alias("intra_bytes"),
    )


def pack_messages(requests: DataFrame, most: int = 500, versions_apart: int = 1024) -> DataFrame:
    """Messages of at most ``most`` blocks for each aggregator and host, in the order of (version, block).

    The first host to move is asked for nearly everything, so its requests are numbered in
    sub-ranges of versions, each a window of its own, and the sub-ranges' sizes are added up.
    """
    part = requests.withColumn("__part", F.expr(f"seq div {versions_apart}"))
    key = ["agg_id", "vm", "__part"]
    before = Window.partitionBy("agg_id", "vm").orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)
    starts = part.groupBy(*key).agg(F.count(F.lit(1)).alias("__n")).select(*key, F.coalesce(F.sum("__n").over(before), F.lit(0)).alias("__start"))
    place = F.col("__start") + F.row_number().over(Window.partitionBy(*key).orderBy("seq", "blk_no")) - 1
    return part.join(starts, key).withColumn("msg_no", F.floor(place / most)).drop("__part", "__start")


def messages(packed: DataFrame) -> DataFrame:
    """Size of each message; payloads travel base64-encoded."""
    return packed.groupBy("agg_id", "vm", "msg_no").agg(
        F.count(F.lit(1)).alias("blocks"), F.sum("len").alias("bytes"), F.sum(F.expr("4 * ((len + 2) div 3)")).alias("text_bytes")
    )


def payloads(requests: DataFrame, versions: DataFrame) -> DataFrame:
    """Round 2: the content of the requested blocks, read by offset."""
    v = versions.select("vm", "path", "seq", "content")
    return requests.join(v, ["vm", "path", "seq"]).select(
        "agg_id", "digest", "vm", "len", F.base64(F.substring(F.col("content"), (F.col("off") + 1).cast("int"), F.col("len").cast("int"))).alias("payload")
    )


def edit_cost(before: DataFrame, after: DataFrame) -> DataFrame:
    """Bytes of the edited versions, and those of blocks the versions before do not have. Each side is read once."""
    known = before.select("digest").distinct().withColumn("known", F.lit(True))
    found = after.groupBy("digest").agg(F.sum("len").alias("bytes"), F.first("len").alias("len")).join(known, "digest", "left")
    new = F.col("known").isNull()
    return found.agg(F.sum("bytes").alias("bytes"), F.coalesce(F.sum(F.when(new, F.col("len"))), F.lit(0)).alias("resent_bytes"), F.count(F.when(new, F.lit(1))).alias("resent_blocks"))


def sampled_estimate(fps: DataFrame, k: int) -> DataFrame:
    """Estimated bytes and distinct bytes from the digests that fall in one of ``k`` classes."""
    kept = fps.where(F.conv(F.substring("digest", 57, 8), 16, 10).cast("long") % k == 0)
    return kept.groupBy("digest").agg(F.sum("len").alias("b"), F.first("len").alias("l")).agg(
        (F.coalesce(F.sum("b"), F.lit(0)) * k).alias("est_bytes"), (F.coalesce(F.sum("l"), F.lit(0)) * k).alias("est_distinct_bytes"))
