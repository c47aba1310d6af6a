"""Notification log: slices, classification, reports and change coalescing."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from driftledger.operators import routing


def take_slice(notifs: DataFrame, upto_seq: int, excluded_prefixes: tuple[str, ...] = (), *, path_col: str = "path") -> DataFrame:
    """Entries up to a checkpoint, without device and temporary paths. Narrow."""
    out = notifs.where(F.col("seq") <= upto_seq)
    for prefix in excluded_prefixes:
        out = out.where(~F.col(path_col).cast("string").startswith(prefix))
    return out


def classify(notifs: DataFrame) -> DataFrame:
    """Content, metadata or delete; a modification becomes a delete followed by a create. Narrow."""
    kind = F.when(F.col("op") == "meta", "metadata").when(F.col("op") == "delete", "delete").otherwise("content")
    steps = F.when(F.col("op") == "modify", F.array(F.lit("delete"), F.lit("create"))).otherwise(F.array("op"))
    return notifs.withColumn("kind", kind).select(*notifs.columns, "kind", F.posexplode(steps).alias("step", "action"))


def slices(notifs: DataFrame, every: int, excluded_prefixes: tuple[str, ...] = (), *, path_col: str = "path") -> DataFrame:
    """The whole log by consecutive checkpoints: entries ``every`` numbers apart fall in one slice, excluded paths in none."""
    out = notifs.withColumn("slice_no", F.expr(f"seq div {every}"))
    for prefix in excluded_prefixes:
        out = out.where(~F.col(path_col).cast("string").startswith(prefix))
    return out


def build_reports(ops: DataFrame, owners: DataFrame, n_agg: int, batch: int = 1000) -> DataFrame:
    """Per aggregator and host what changed, without content; deletes go to every aggregator.

    ``owners`` (vm, path, agg_id) holds the owner of each file by its leading bytes; a file
    that cannot be read is one of no bytes. Reports are cut by ranges of the log, so no
    report grows with the table.
    """
    empty = routing.range_of(routing.position(F.lit("")), n_agg)
    own = F.array(F.coalesce(F.col("agg_id"), empty))
    every = F.sequence(F.lit(0).cast("long"), F.lit(n_agg - 1).cast("long"))
    routed = ops.join(owners.select("vm", "path", "agg_id"), ["vm", "path"], "left")
    return (
        routed.withColumn("agg_id", F.explode(F.when(F.col("action") == "delete", every).otherwise(own))).withColumn("batch_id", F.expr(f"seq div {batch}"))
        .groupBy("agg_id", "vm", "batch_id").agg(
            F.count(F.lit(1)).alias("n_changes"), F.sum((F.col("action") == "delete").cast("long")).alias("n_deletes"),
            F.min("seq").alias("first_seq"), F.max("seq").alias("last_seq"),
            F.array_sort(F.collect_list(F.struct("seq", "step", "path", "action"))).alias("changes"),
        )
    )


def content_ops(notifs: DataFrame) -> DataFrame:
    """Only creations and modifications put a file on the queue."""
    return notifs.where(F.col("op").isin("create", "modify"))


def _job() -> list:
    return [F.min("ts_us").alias("enq_us"), F.max("ts_us").alias("last_us"), F.max("seq").alias("last_seq"), (F.count(F.lit(1)) - 1).alias("n_absorbed"), F.max_by("bytes", "seq").alias("bytes")]


def coalesce_gap(ops: DataFrame, gap_us: int, *more: Column) -> DataFrame:
    """Writes of a file that follow one another by at most ``gap_us`` are one job; ``more`` are further aggregates of its writes."""
    by = Window.partitionBy("vm", "path").orderBy("ts_us", "seq")
    opened = F.coalesce((F.col("ts_us") - F.lag("ts_us").over(by) > gap_us).cast("long"), F.lit(1))
    numbered = ops.withColumn("job", F.sum(opened).over(by.rowsBetween(Window.unboundedPreceding, Window.currentRow)))
    return numbered.groupBy("vm", "path", "job").agg(*_job(), *more)


def coalesce_tick(ops: DataFrame, tick_us: int) -> DataFrame:
    """One job for each file and parser tick: a hash aggregation."""
    return ops.withColumn("job", F.expr(f"ts_us div {tick_us}")).groupBy("vm", "path", "job").agg(*_job())


def coalesce_none(ops: DataFrame) -> DataFrame:
    """Every write is a job of its own."""
    return ops.select("vm", "path", F.col("seq").alias("job"), F.col("ts_us").alias("enq_us"), F.col("ts_us").alias("last_us"), F.col("seq").alias("last_seq"), F.lit(0).cast("long").alias("n_absorbed"), "bytes")


def _queue_fold(service_us: int):
    """A host's log in time order; a write is absorbed while an entry for its file still waits."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        vm, free, waiting, open_jobs = None, 0, {}, {}

        def done(before: int | None) -> list[tuple]:
            out = [(vm, p, *j) for p, j in open_jobs.items() if before is None or waiting[p] <= before]
            for x in out:
                del open_jobs[x[1]]
            return out

        cols = ["vm", "path", "job", "enq_us", "deq_us", "last_seq", "n_absorbed", "bytes"]
        for frame in frames:
            rows = []
            for v, path, seq, ts, size in zip(frame["vm"], frame["path"], frame["seq"], frame["ts_us"], frame["bytes"]):
                if v != vm:
                    rows += done(None)
                    vm, free, waiting, open_jobs = v, 0, {}, {}
                if path in open_jobs and waiting[path] > ts:
                    job = open_jobs[path]
                    open_jobs[path] = (job[0], job[1], job[2], seq, job[4] + 1, size)
                    continue
                if path in open_jobs:
                    rows.append((vm, path, *open_jobs.pop(path)))
                start = max(ts, free)
                free = start + service_us
                waiting[path] = start
                open_jobs[path] = (seq, ts, start, seq, 0, size)
            yield pd.DataFrame(rows, columns=cols).astype("int64")
        yield pd.DataFrame(done(None), columns=cols).astype("int64")

    return run


def coalesce_queue(ops: DataFrame, service_us: int) -> DataFrame:
    """Queue-exact coalescing under a fixed service time. A host's log is streamed, not held."""
    rows = ops.select("vm", "path", "seq", "ts_us", "bytes").repartition("vm").sortWithinPartitions("vm", "ts_us", "seq")
    return rows.mapInPandas(_queue_fold(service_us), "vm long, path long, job long, enq_us long, deq_us long, last_seq long, n_absorbed long, bytes long")
