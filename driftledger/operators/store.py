"""Stores: the block index bucketed by digest, payload by aggregator and round, snapshots by number; tables kept for one application."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_OWN_FOLDERS: dict[str, str] = {}


def shared_folder(spark: SparkSession) -> str:
    """A folder of this application below spark.checkpoint.dir, deleted when the application ends.

    Where the setting is missing a folder of our own serves, in local mode only: on a
    cluster executors would each write to a disk of their own.
    """
    app = spark.sparkContext.applicationId
    if app not in _OWN_FOLDERS:
        base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
        if not base:
            master = spark.sparkContext.master
            if master != "local" and not master.startswith("local["):
                raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
            base = tempfile.mkdtemp(prefix="driftledger-")
        _OWN_FOLDERS[app] = f"{base.rstrip('/')}/driftledger-{app}-{uuid.uuid4().hex[:8]}"
        path = spark._jvm.org.apache.hadoop.fs.Path(_OWN_FOLDERS[app])
        files = path.getFileSystem(spark._jsc.hadoopConfiguration())
        files.mkdirs(path)
        files.deleteOnExit(path)
    return _OWN_FOLDERS[app]


def new_folder(spark: SparkSession, label: str) -> str:
    return f"{shared_folder(spark)}/{label}-{uuid.uuid4().hex}"


def once(df: DataFrame, label: str) -> DataFrame:
    """Write a small table (fingerprints, jobs; never content) once and read it back, for plans that use it several times.

    The shuffles that made it are of no more use; Spark removes them once the driver's
    garbage is collected, by itself only every half hour.
    """
    spark = df.sparkSession
    path = new_folder(spark, label)
    df.write.option("compression", "zstd").parquet(path)
    kept = spark.read.schema(df.schema).parquet(path)
    kept.take(1)  # a job of its own, as Spark's scheduler refers to the last one
    spark._jvm.System.gc()
    return kept


def save_index(index: DataFrame, name: str, buckets: int = 64) -> DataFrame:
    """Keep the index as a table bucketed and sorted by digest, so that later rounds never shuffle it."""
    index.write.bucketBy(buckets, "digest").sortBy("digest").mode("overwrite").saveAsTable(name)
    return index.sparkSession.table(name)


def unseen(fps: DataFrame, index_table: str, buckets: int = 64) -> DataFrame:
    """Fingerprints whose digest the index lacks; only the probing side is shuffled, to the index's buckets."""
    index = fps.sparkSession.table(index_table).select("digest", "agg_id")
    return fps.repartition(buckets, "digest").join(index, ["digest", "agg_id"], "left_anti")


def save_payload(payload: DataFrame, path: str, round_no: int) -> None:
    """Blocks of one round; saving a round again replaces it."""
    payload.write.mode("overwrite").partitionBy("agg_id").parquet(f"{path}/round={round_no}")


def save_snapshot(rows: DataFrame, path: str, snap_id: int) -> None:
    """One increment in its own partition; saving it again replaces it, so a retried batch does no harm."""
    rows.write.mode("overwrite").parquet(f"{path}/snap_id={snap_id}")


def snapshots_upto(spark: SparkSession, path: str, snap_id: int) -> DataFrame:
    """Everything in the increments up to one; the others' files are not read."""
    return spark.read.parquet(path).where(f"snap_id <= {snap_id}")
