"""The drift record of base images: changes with the hosts they apply to.

Changes: seq, vm, image_id, path, op ('put' or 'delete'), sig (signature of the content).
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def latest(changes: DataFrame) -> DataFrame:
    """The last change of each host and path survives."""
    return changes.groupBy("image_id", "vm", "path").agg(F.max("seq").alias("seq"), F.max_by("op", "seq").alias("op"), F.max_by("sig", "seq").alias("sig"))


def compact(changes: DataFrame, base: DataFrame) -> DataFrame:
    """The minimal change set: what equals the base goes; a delete stays only for a path of the base."""
    b = base.select("image_id", "path", F.col("sig").alias("base_sig"))
    return latest(changes).join(b, ["image_id", "path"], "left").where(
        ((F.col("op") == "put") & ~F.col("sig").eqNullSafe(F.col("base_sig"))) | ((F.col("op") == "delete") & F.col("base_sig").isNotNull())
    ).select("image_id", "vm", "path", "op", F.when(F.col("op") == "put", F.col("sig")).alias("sig"), "seq")


def flatten(compacted: DataFrame) -> DataFrame:
    """Stored form: each change once, with the list of hosts it applies to."""
    return compacted.groupBy("image_id", "path", "op", "sig").agg(F.sort_array(F.collect_set("vm")).alias("vms"), F.max("seq").alias("seq"))


def tree_edges(flat: DataFrame) -> DataFrame:
    """Logical form: an edge from image to host for each change."""
    return flat.select("image_id", F.explode("vms").alias("vm"), "path", "op", "sig")


def size(flat: DataFrame, hosts: DataFrame) -> DataFrame:
    """By image: stored changes, edges, and nodes (hosts and the image itself)."""
    nodes = hosts.groupBy("image_id").agg((F.count(F.lit(1)) + 1).alias("nodes"))
    counted = flat.groupBy("image_id").agg(F.count(F.lit(1)).alias("changes"), F.sum(F.size("vms")).cast("long").alias("edges"))
    return nodes.join(counted, "image_id", "left").select("image_id", "nodes", F.coalesce("changes", F.lit(0)).alias("changes"), F.coalesce("edges", F.lit(0)).alias("edges"))
