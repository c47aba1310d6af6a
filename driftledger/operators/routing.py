"""Which aggregator owns a file or block, how stable that is, and failover."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

PREFIX_BYTES = 4096


def position(value: Column) -> Column:
    """Place of a value in a hash space of 2^32."""
    return F.conv(F.substring(F.sha2(value.cast("binary"), 256), 1, 8), 16, 10).cast("long")


def range_of(pos: Column, n_agg: int) -> Column:
    """The space is split evenly: range k of ``n_agg``, found by arithmetic instead of a range join."""
    return F.shiftright(pos * n_agg, 32)


def stable_prefix(df: DataFrame, n_agg: int, prefix_bytes: int = PREFIX_BYTES) -> DataFrame:
    """Owner by the leading bytes of the content, so later edits and copies keep their owner. Narrow, in codegen."""
    return df.withColumn("agg_id", range_of(position(F.substring("content", 1, prefix_bytes)), n_agg))


def by_path(df: DataFrame, n_agg: int) -> DataFrame:
    return df.withColumn("agg_id", range_of(position(F.col("path").cast("string")), n_agg))


def by_content(df: DataFrame, n_agg: int) -> DataFrame:
    return df.withColumn("agg_id", range_of(position(F.col("content")), n_agg))


def by_seq(df: DataFrame, n_agg: int, salt: str = "r") -> DataFrame:
    """Random placement."""
    return df.withColumn("agg_id", range_of(position(F.concat(F.col("seq").cast("string"), F.lit(salt))), n_agg))


def single(df: DataFrame) -> DataFrame:
    return df.withColumn("agg_id", F.lit(0).cast("long"))


def by_digest(fps: DataFrame, n_agg: int) -> DataFrame:
    """Owner of each block by its digest."""
    return fps.withColumn("agg_id", F.shiftright(F.conv(F.substring("digest", 1, 8), 16, 10).cast("long") * n_agg, 32))


def stability(before: DataFrame, after: DataFrame) -> DataFrame:
    """Files compared, and those whose owner differs."""
    pair = before.select("vm", "path", "seq", F.col("agg_id").alias("a")).join(after.select("vm", "path", "seq", F.col("agg_id").alias("b")), ["vm", "path", "seq"])
    return pair.agg(F.count(F.lit(1)).alias("files"), F.coalesce(F.sum((F.col("a") != F.col("b")).cast("long")), F.lit(0)).alias("moved"))


def load(fps: DataFrame) -> DataFrame:
    """Blocks and bytes by aggregator."""
    return fps.groupBy("agg_id").agg(F.count(F.lit(1)).alias("blocks"), F.sum("len").cast("long").alias("bytes"))


def dead_by_heartbeat(beats: DataFrame, now_us: int, timeout_us: int) -> DataFrame:
    """Aggregators whose last beat is older than the timeout, and the lowest live one as leader."""
    last = beats.groupBy("agg_id").agg(F.max("ts_us").alias("last_us")).withColumn("dead", F.lit(now_us) - F.col("last_us") > timeout_us)
    return last.crossJoin(F.broadcast(last.agg(F.min(F.when(~F.col("dead"), F.col("agg_id"))).alias("leader"))))


def outages(beats: DataFrame, timeout_us: int) -> DataFrame:
    """(agg_id, last_us, found_us, back_us, leader): silences longer than the timeout, and who acts meanwhile.

    The leader is the lowest aggregator that is not silent itself at any time of the
    outage. Both sides of the cross join are small: outages, and aggregators.
    """
    after = F.lead("ts_us").over(Window.partitionBy("agg_id").orderBy("ts_us"))
    silent = beats.select("agg_id", F.col("ts_us").alias("last_us"), after.alias("back_us")).where(F.col("back_us") - F.col("last_us") > timeout_us)
    live = beats.select(F.col("agg_id").alias("other")).distinct()
    busy = silent.select(F.col("agg_id").alias("o_id"), F.col("last_us").alias("o_last"), F.col("back_us").alias("o_back"))
    pairs = silent.crossJoin(F.broadcast(live)).join(F.broadcast(busy), F.expr("other = o_id AND o_last < back_us AND o_back > last_us"), "left_anti")
    return pairs.groupBy("agg_id", "last_us", "back_us").agg(F.min("other").alias("leader")).select("agg_id", "last_us", (F.col("last_us") + timeout_us).alias("found_us"), "back_us", "leader")


def failover(df: DataFrame, outage: DataFrame) -> DataFrame:
    """While an aggregator is silent its leader takes its files (df: agg_id, ts_us): ``acting``, and epoch 0 before, 1 during, 2 after its outage.

    One outage of each aggregator is looked at; their table is as small as the number of aggregators.
    """
    joined = df.join(F.broadcast(outage.select("agg_id", "last_us", "back_us", "leader")), "agg_id", "left")
    during = (F.col("ts_us") > F.col("last_us")) & (F.col("ts_us") < F.col("back_us"))
    epoch = F.when(during, 1).when(F.col("ts_us") >= F.col("back_us"), 2).otherwise(0)
    return joined.withColumn("epoch", epoch).withColumn("acting", F.when(F.col("epoch") == 1, F.col("leader")).otherwise(F.col("agg_id"))).drop("last_us", "back_us", "leader")


def failover_balance(rows: DataFrame, saved: DataFrame) -> DataFrame:
    """What an outage costs, by failed aggregator.

    rows: fingerprints with agg_id, acting, epoch, seq, blk_no of all aggregators; saved: (agg_id, digest) that
    far snapshots give back. After the outage the aggregator has what was restored and what its leader
    hands back; blocks of neither kind are asked for anew, so none is missing.
    """
    o = F.struct("seq", "blk_no")
    failed = rows.where("epoch > 0").select("agg_id").distinct()
    own = rows.join(F.broadcast(failed), "agg_id").groupBy("agg_id", "digest").agg(
        F.first("len").alias("len"), F.max((F.col("epoch") == 0).cast("int")).alias("early"), F.max((F.col("epoch") == 1).cast("int")).alias("during"),
        F.max((F.col("epoch") == 2).cast("int")).alias("late"), F.min(F.when(F.col("epoch") == 1, o)).alias("first"), F.min(F.when(F.col("epoch") == 1, F.col("acting"))).alias("leader"))
    held = rows.where("agg_id = acting").groupBy(F.col("agg_id").alias("leader"), "digest").agg(F.min(o).alias("there"))
    found = own.join(held, ["leader", "digest"], "left").join(saved.select("agg_id", "digest").distinct().withColumn("restored", F.lit(1)), ["agg_id", "digest"], "left")
    early, during, restored = (F.coalesce(F.col(c), F.lit(0)) == 1 for c in ("early", "during", "restored"))
    asked = during & (F.col("there").isNull() | (F.col("there") > F.col("first")))
    number = lambda c: F.sum(c.cast("long"))
    size = lambda c: F.sum(F.when(c, F.col("len")).otherwise(0)).cast("long")
    again = early & ~restored & ~during
    return found.groupBy("agg_id").agg(
        number(early & restored).alias("restored_blocks"), number(early & ~restored).alias("lost_blocks"), number(during).alias("handed_back_blocks"), number(again).alias("asked_again_blocks"),
        size(again).alias("asked_again_bytes"), size(asked).alias("leader_bytes"), size(asked & early).alias("duplicate_bytes"),
        number(~early & ~during).alias("new_after_blocks"), F.count(F.lit(1)).alias("blocks"))
