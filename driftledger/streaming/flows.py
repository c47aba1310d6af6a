"""Streaming forms: the same answers as the batch forms, from a log that arrives in pieces."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from driftledger.operators.store import new_folder
from driftledger.sources import tables as t


def pieces(spark: SparkSession, sf_dir: str, n: int = 4, behind_every: int = 0) -> list[DataFrame]:
    """The notification log in ``n`` pieces of equal spans of time; every ``behind_every``-th entry comes a piece late."""
    rows = t.notifications(spark, sf_dir).withColumn("ts", F.timestamp_micros("ts_us"))
    lo, hi = rows.agg(F.min("ts_us"), F.max("ts_us")).first()
    if lo is None:
        return [rows]
    piece = F.expr(f"(ts_us - {lo}) * {n} div {hi - lo + 1}")
    if behind_every:
        piece = piece + (F.col("seq") % behind_every == 7).cast("int")
    return [rows.where(piece == k) for k in range(n + bool(behind_every))]


class Arrivals:
    """A log that arrives in pieces: after each, the stream takes in what is new as one batch.

    A log that ends is ``closed``: a last piece holds a row with op "end" in the year 2200,
    which lets the watermark pass everything that waits.
    """

    def __init__(self, parts: list[DataFrame], closed: bool = False):
        self.spark, self.parts = parts[0].sparkSession, list(parts)
        self.out = new_folder(self.spark, "stream")
        if closed:
            known = {"op": F.lit("end"), "ts": F.lit("2200-01-01").cast("timestamp")}
            self.parts.append(self.spark.range(1).select(*(known.get(f.name, F.lit(None).cast(f.dataType)).alias(f.name) for f in parts[0].schema)))
        parts[0].limit(0).write.parquet(f"{self.out}/in")
        self.stream = self.spark.readStream.schema(parts[0].schema).parquet(f"{self.out}/in")

    def run(self, result: DataFrame, put, mode: str = "append") -> None:
        """Let every piece arrive and hand each batch of ``result`` to ``put(batch, batch_id)``."""
        for part in self.parts:
            part.write.mode("append").parquet(f"{self.out}/in")
            writer = result.writeStream.outputMode(mode).option("checkpointLocation", f"{self.out}/state").trigger(availableNow=True)
            writer.foreachBatch(put).start().awaitTermination()

    def rows(self, result: DataFrame) -> DataFrame:
        """All rows that ``result`` appends. A batch that is run again writes the same folder again."""
        self.run(result, lambda batch, batch_id: batch.write.mode("overwrite").parquet(f"{self.out}/data/batch={batch_id}"))
        return self.spark.read.schema(result.schema).parquet(f"{self.out}/data").select(*result.columns)


#: What coalescing looks at; "end" only moves the watermark.
_WRITES = "op IN ('create', 'modify', 'end')"


def ticks(stream: DataFrame, minutes: int = 60) -> DataFrame:
    """One job for each file and tick, under a watermark."""
    w = F.window("ts", f"{minutes} minutes")
    return stream.where(_WRITES).withWatermark("ts", "1 hour").groupBy("vm", "path", w).agg(F.count(F.lit(1)).alias("n"), F.max("seq").alias("last_seq")).select(
        "vm", "path", F.unix_micros("window.start").alias("tick_us"), "n", "last_seq")


def sessions(stream: DataFrame, gap: str = "60 minutes") -> DataFrame:
    """Look-ahead coalescing as session windows (writes exactly a gap apart merge)."""
    return stream.where(_WRITES).withWatermark("ts", "1 hour").groupBy("vm", "path", F.session_window("ts", gap)).agg(
        F.count(F.lit(1)).alias("n"), F.max("seq").alias("last_seq")).select("vm", "path", "n", "last_seq")


def snapshots(stream: DataFrame) -> DataFrame:
    """Bytes by five-minute snapshot."""
    return stream.withWatermark("ts", "10 minutes").groupBy(F.window("ts", "5 minutes")).agg(F.count(F.lit(1)).alias("n_rows"), F.sum("bytes").alias("bytes")).select(
        F.unix_micros("window.start").alias("start_us"), "n_rows", "bytes")


def sliding(stream: DataFrame) -> DataFrame:
    """Throughput over an hour, every quarter."""
    return stream.withWatermark("ts", "10 minutes").groupBy(F.window("ts", "60 minutes", "15 minutes")).agg(F.count(F.lit(1)).alias("n"), F.sum("bytes").alias("bytes")).select(
        F.unix_micros("window.start").alias("start_us"), "n", "bytes")


def first_seen(stream: DataFrame, horizon: str = "40 days") -> DataFrame:
    """The first notification of each file within a bounded horizon."""
    return stream.withWatermark("ts", horizon).dropDuplicatesWithinWatermark(["vm", "path"]).select("vm", "path")


def pending_jobs(stream: DataFrame, service_us: int) -> DataFrame:
    """Coalescing with state by file: a write joins the job in waiting, which starts a service time after its first write.

    A job leaves when a later write of its file arrives, or when the watermark passes its start.
    Late writes are folded in as they arrive. Rows with ``op`` "end" only move the watermark.
    """

    def fold(key, frames, state: GroupState):
        def job(first, last, n):
            return (*map(int, key), int(first), int(last), int(n))

        out = []
        if state.hasTimedOut:
            out.append(job(*state.get[1:]))
            state.remove()
        else:
            start, first, last, n = state.get if state.exists else (None, 0, 0, 0)
            rows = pd.concat(list(frames)).sort_values(["ts_us", "seq"])
            rows = rows[rows["op"] != "end"]
            if not len(rows):
                return
            for seq, ts in zip(rows["seq"], rows["ts_us"]):
                if start is not None and ts <= start + service_us:
                    last, n = int(seq), n + 1
                    continue
                if start is not None:
                    out.append(job(first, last, n))
                start, first, last, n = int(ts), int(seq), int(seq), 0
            state.update((start, first, last, n))
            state.setTimeoutTimestamp(max((start + service_us) // 1000 + 1, state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame(out, columns=["vm", "path", "first_seq", "last_seq", "n_absorbed"]).astype("int64")

    # Spark drops rows whose event time is behind the watermark before a fold with timers; this column never is.
    on_time = F.lit("2200-01-01").cast("timestamp").alias("on_time", metadata={"spark.watermarkDelayMs": 3_600_000})
    writes = stream.where(_WRITES).withWatermark("ts", "1 hour")
    keyed = writes.select("vm", "path", "seq", "ts_us", "op", on_time).groupBy("vm", "path")
    return keyed.applyInPandasWithState(fold, "vm long, path long, first_seq long, last_seq long, n_absorbed long", "start long, first long, last long, n long", "append", GroupStateTimeout.EventTimeTimeout)


def index_by_batch(log: Arrivals) -> DataFrame:
    """The block index kept over batches: what a batch brings that the index lacks is appended under its batch id.

    Replaying a batch writes the same folder again, so the index has each block once.
    """
    spark, index = log.spark, f"{log.out}/index"
    schema = "vm long, path long, batch long"
    spark.createDataFrame([], "vm long, path long").write.parquet(f"{index}/batch=-1")

    def put(batch: DataFrame, batch_id: int) -> None:
        known = spark.read.schema(schema).parquet(index).where(F.col("batch") < batch_id)
        batch.select("vm", "path").distinct().join(known.select("vm", "path"), ["vm", "path"], "left_anti").write.mode("overwrite").parquet(f"{index}/batch={batch_id}")

    log.run(log.stream, put)
    return spark.read.schema(schema).parquet(index).select("vm", "path")


def lag_join(stream_a: DataFrame, stream_b: DataFrame) -> DataFrame:
    """Request and delivery streams joined within a time bound: here each create with the deletes of its file in 6 hours."""
    a = stream_a.where("op = 'create'").select(F.col("vm").alias("va"), F.col("path").alias("pa"), F.col("seq").alias("seq_a"), F.col("ts").alias("ta")).withWatermark("ta", "1 hour")
    b = stream_b.where("op = 'delete'").select("vm", "path", F.col("seq").alias("seq_b"), F.col("ts").alias("tb")).withWatermark("tb", "1 hour")
    return a.join(b, F.expr("va = vm AND pa = path AND tb >= ta AND tb <= ta + INTERVAL 6 HOURS")).select("vm", "path", "seq_a", "seq_b")


def heartbeats(stream: DataFrame, timeout_ms: int) -> DataFrame:
    """State by aggregator; one whose beats stop for the timeout, in event time, is reported dead."""

    def watch(key, frames, state: GroupState):
        if state.hasTimedOut:
            (last,) = state.get
            state.remove()
            yield pd.DataFrame({"agg_id": [int(key[0])], "last_us": [int(last)]})
            return
        newest = max(int(f["ts_us"].max()) for f in frames)
        last = max(newest, state.get[0]) if state.exists else newest
        state.update((last,))
        due = last // 1000 + timeout_ms
        state.setTimeoutTimestamp(max(due, state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame({"agg_id": [], "last_us": []}).astype("int64")

    beats = stream.withWatermark("ts", "1 minute").select(F.col("vm").alias("agg_id"), "ts", "ts_us")
    return beats.groupBy("agg_id").applyInPandasWithState(watch, "agg_id long, last_us long", "last long", "append", GroupStateTimeout.EventTimeTimeout)


def split_late(log: Arrivals, allowed_us: int) -> tuple[DataFrame, DataFrame]:
    """(rows in time, late rows): lateness is judged batch by batch against the newest event of earlier batches, and late rows are kept aside.

    The newest event of each batch is kept beside its rows, so a restarted or repeated
    batch is judged as before.
    """
    spark, out = log.spark, log.out
    spark.createDataFrame([(-(1 << 62),)], "us long").write.parquet(f"{out}/newest/batch=-1")

    def put(batch: DataFrame, batch_id: int) -> None:
        newest = spark.read.schema("us long, batch long").parquet(f"{out}/newest").where(F.col("batch") < batch_id).agg(F.max("us").alias("newest"))
        judged = batch.crossJoin(F.broadcast(newest)).withColumn("late", F.col("ts_us") < F.col("newest") - allowed_us).drop("newest")
        judged.write.mode("overwrite").partitionBy("late").parquet(f"{out}/judged/batch={batch_id}")
        batch.agg(F.coalesce(F.max("ts_us"), F.lit(-(1 << 62))).alias("us")).write.mode("overwrite").parquet(f"{out}/newest/batch={batch_id}")

    log.run(log.stream, put)
    judged = spark.read.schema(f"{_ddl(log.stream)}, batch long, late boolean").parquet(f"{out}/judged")
    return tuple(judged.where(F.col("late") == side).select(*log.stream.columns) for side in (False, True))


def _ddl(df: DataFrame) -> str:
    return ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in df.schema)
