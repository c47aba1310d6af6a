"""Helpers that the operators of this package share."""

from __future__ import annotations

import ctypes
import gc
import tempfile
import uuid
from functools import wraps

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_OWN_FOLDERS: dict[str, str] = {}
#: Largest table, in bytes by our own estimate, that an operator broadcasts on purpose.
BROADCAST_BYTES = 32 << 20


def shared_folder(spark: SparkSession) -> str:
    """A folder of this application below spark.checkpoint.dir, which all executors share; it is deleted when the application ends.

    Where the setting is missing, as in tests, a folder of our own serves in local mode; on
    a cluster executors would each write to a disk of their own, so there it is an error.
    """
    app = spark.sparkContext.applicationId
    if app not in _OWN_FOLDERS:
        base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
        if not base:
            master = spark.sparkContext.master
            if master != "local" and not master.startswith("local["):
                raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
            base = tempfile.mkdtemp(prefix="driftledger-")
        _OWN_FOLDERS[app] = f"{base.rstrip('/')}/llm-{app}-{uuid.uuid4().hex[:8]}"
        path = spark._jvm.org.apache.hadoop.fs.Path(_OWN_FOLDERS[app])
        files = path.getFileSystem(spark._jsc.hadoopConfiguration())
        files.mkdirs(path)
        files.deleteOnExit(path)
    return _OWN_FOLDERS[app]


#: What operators keep in a Python worker between tasks. Workers are reused by later operators.
WORKER_MEMORY: list[dict] = []


def give_back() -> None:
    """Let the C library hand free pages back to the system, where it can."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim:
        trim(0)


def release_worker_memory() -> None:
    """Let go of what earlier operators have kept in this worker."""
    if any(WORKER_MEMORY):
        for kept in WORKER_MEMORY:
            kept.clear()
        gc.collect()
        give_back()


def lean(run):
    """Task code over Arrow batches that starts and ends with little memory: workers go on to serve other operators, or idle."""

    @wraps(run)
    def task(batches):
        release_worker_memory()
        pa.set_memory_pool(pa.system_memory_pool())
        try:
            yield from run(batches)
        finally:
            give_back()

    return task


def materialize(df: DataFrame, label: str) -> DataFrame:
    """Write ``df`` once into the shared folder and read it back: cuts lineage and survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/{label}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    kept = spark.read.schema(df.schema).parquet(path)
    kept.kept_at = path
    return kept


def settle(spark: SparkSession) -> None:
    """Let Spark remove broadcasts and shuffles that nothing refers to any more from the executors.

    It does so when the driver's garbage is collected, by itself only every half hour or
    when the driver is short of memory, while executors run out of theirs.
    """
    spark._jvm.System.gc()


def discard(kept: DataFrame) -> None:
    """Delete what ``materialize`` has written, once nothing that will still run reads it."""
    spark = kept.sparkSession
    path = spark._jvm.org.apache.hadoop.fs.Path(kept.kept_at)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def small_enough(n_rows: int, row_bytes: int) -> bool:
    """Whether a table of ``n_rows`` may be broadcast."""
    return n_rows * row_bytes <= BROADCAST_BYTES


def broadcast_if(df: DataFrame, n_rows: int, row_bytes: int) -> DataFrame:
    return F.broadcast(df) if small_enough(n_rows, row_bytes) else df
