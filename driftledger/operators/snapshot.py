"""Periodic snapshots of what aggregators hold, and their shipping to the far site."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

INTERVAL_US = 300_000_000


def incremental(commits: DataFrame, interval_us: int = INTERVAL_US) -> DataFrame:
    """Rows and bytes new in each interval (commits: agg_id, ts_us, len)."""
    return commits.withColumn("snap_id", F.expr(f"ts_us div {interval_us}")).groupBy("agg_id", "snap_id").agg(F.count(F.lit(1)).alias("n_rows"), F.sum("len").alias("bytes"))


def full(commits: DataFrame, interval_us: int = INTERVAL_US) -> DataFrame:
    """Cumulative sizes, as whole snapshots would have."""
    upto = Window.partitionBy("agg_id").orderBy("snap_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    inc = incremental(commits, interval_us)
    return inc.select("agg_id", "snap_id", F.sum("n_rows").over(upto).alias("n_rows"), F.sum("bytes").over(upto).alias("bytes"))


def consistent(recipes: DataFrame, arrivals: DataFrame, cut_us: int) -> DataFrame:
    """Files of which every block had arrived at their own aggregator at the cut (recipes: agg_id, vm, path, seq, digest; arrivals: agg_id, digest, ts_us)."""
    there = recipes.join(arrivals.where(F.col("ts_us") <= cut_us).select("agg_id", "digest").distinct().withColumn("here", F.lit(1)), ["agg_id", "digest"], "left")
    return there.groupBy("vm", "path", "seq").agg(F.count(F.lit(1)).alias("n_blocks"), F.count("here").alias("n_here")).where("n_blocks = n_here")


def shipping(increments: DataFrame, rate: int | Column, interval_us: int = INTERVAL_US) -> DataFrame:
    """When each increment is saved at the far site: one queue for each aggregator, bytes over rate (which may depend on ``cut_us``).

    done = S + max over earlier of (cut - S before), S the running sum of costs.
    """
    by = Window.partitionBy("agg_id").orderBy("snap_id")
    upto = by.rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return (
        increments.withColumn("cut_us", (F.col("snap_id") + 1) * interval_us).withColumn("__rate", F.lit(rate).cast("long")).withColumn("cost_us", F.expr("bytes * 1000000 div __rate"))
        .withColumn("sum_us", F.sum("cost_us").over(upto))
        .withColumn("saved_us", F.col("sum_us") + F.max(F.col("cut_us") - (F.col("sum_us") - F.col("cost_us"))).over(upto))
        .select("agg_id", "snap_id", "bytes", "cut_us", "saved_us", (F.col("saved_us") - F.col("cut_us")).alias("lag_us"))
    )
