"""Cost and accuracy measures. Ratios are whole thousandths (``_milli``), so that sums decide, not rounding."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

DIGEST_BYTES = 40


def milli(above: Column, below: Column) -> Column:
    """floor(1000 * above / below), null where there is nothing below."""
    return F.when(below > 0, F.floor((above * 1000 - F.pmod(above * 1000, below)) / below))


def dedup_by_host(written: DataFrame, requests: DataFrame) -> DataFrame:
    """Bytes written and sent by host, their ratio and the saving (written: vm, len)."""
    w = written.groupBy("vm").agg(F.sum("len").alias("written"))
    s = requests.groupBy("vm").agg(F.sum("len").alias("sent"))
    return w.join(s, "vm", "left").select("vm", "written", F.coalesce("sent", F.lit(0)).alias("sent")).select(
        "vm", "written", "sent", milli(F.col("written"), F.col("sent")).alias("dedup_milli"), milli(F.col("written") - F.col("sent"), F.col("written")).alias("saving_milli")
    )


def dedup_aggregate(written: DataFrame, requests: DataFrame) -> DataFrame:
    """Over all hosts: sum over sum, not a mean of ratios."""
    both = written.agg(F.sum("len").alias("written")).crossJoin(requests.agg(F.coalesce(F.sum("len"), F.lit(0)).alias("sent")))
    return both.select("written", "sent", milli(F.col("written"), F.col("sent")).alias("dedup_milli"), milli(F.col("written") - F.col("sent"), F.col("written")).alias("saving_milli"))


def unique_duplicate(fps: DataFrame) -> DataFrame:
    """Bytes by host of content on no other host, and of content also elsewhere.

    A digest's least and greatest host tell whether it has others, and combine before the shuffle; what is not unique is duplicate.
    """
    named = F.count("vm")
    alone = ((named == F.count(F.lit(1))) & (F.min("vm") == F.max("vm"))) | (named == 0)
    unique = fps.groupBy("digest").agg(alone.alias("alone"), F.min("vm").alias("vm"), F.sum("len").alias("unique")).where("alone").select("vm", F.lit(0).cast("long").alias("bytes"), "unique")
    rows = fps.select("vm", F.col("len").alias("bytes"), F.lit(0).cast("long").alias("unique")).unionByName(unique)
    return rows.groupBy("vm").agg(F.sum("unique").alias("unique_bytes"), (F.sum("bytes") - F.sum("unique")).alias("dup_bytes"))


def reduction(ops: DataFrame, jobs: DataFrame) -> DataFrame:
    """Notifications before and after coalescing."""
    t, p = ops.groupBy("vm").agg(F.count(F.lit(1)).alias("total")), jobs.groupBy("vm").agg(F.count(F.lit(1)).alias("processed"))
    return t.join(p, "vm", "left").select("vm", "total", F.coalesce("processed", F.lit(0)).alias("processed"), milli(F.col("total"), F.col("processed")).alias("factor_milli"))


def route_loss(fps: DataFrame) -> DataFrame:
    """Bytes sent more than once because equal blocks have different owners."""
    owned = fps.groupBy("agg_id", "digest").agg(F.first("len").alias("len")).groupBy("digest").agg(F.sum("len").alias("scoped"), F.first("len").alias("once"))
    return owned.agg(F.sum("scoped").alias("scoped"), F.sum("once").alias("once")).select("scoped", "once", (F.col("scoped") - F.col("once")).alias("loss_bytes"))


def lag_by_file(ran: DataFrame) -> DataFrame:
    return ran.select("vm", "job", "arr_us", (F.col("done2_us") - F.col("arr_us")).alias("lag_us"))


def lag_curve(ran: DataFrame) -> DataFrame:
    """At each write: time until everything written so far is sent."""
    upto = Window.partitionBy("vm").orderBy("arr_us", "job").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return ran.select("vm", "job", "arr_us", (F.max("done2_us").over(upto) - F.col("arr_us")).alias("lag_us"))


def lag_summary(lags: DataFrame) -> DataFrame:
    """Average, greatest, median and 95th percentile lag of each host (nearest rank)."""
    rank = Window.partitionBy("vm").orderBy("lag_us", "arr_us", "job")
    n = F.count(F.lit(1)).over(Window.partitionBy("vm"))
    ranked = lags.withColumn("r", F.row_number().over(rank)).withColumn("n", n)
    at = lambda pct: F.max(F.when(F.col("r") == F.expr(f"(n * {pct} + 99) div 100"), F.col("lag_us")))
    return ranked.groupBy("vm").agg(F.expr("sum(lag_us) div count(1)").alias("avg_us"), F.max("lag_us").alias("max_us"), at(50).alias("p50_us"), at(95).alias("p95_us"))


def stage_curves(ran: DataFrame, tick_us: int) -> DataFrame:
    """Cumulative files observed, chunked and sent, by tick."""
    stages = ran.select("vm", F.explode(F.array(
        F.struct(F.lit("observed").alias("stage"), F.col("arr_us").alias("t")), F.struct(F.lit("chunked").alias("stage"), F.col("done1_us").alias("t")), F.struct(F.lit("sent").alias("stage"), F.col("done2_us").alias("t")),
    )).alias("x")).select("vm", "x.stage", F.expr(f"x.t div {tick_us}").alias("tick"))
    counted = stages.groupBy("vm", "stage", "tick").agg(F.count(F.lit(1)).alias("n"))
    upto = Window.partitionBy("vm", "stage").orderBy("tick").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return counted.select("vm", "stage", "tick", F.sum("n").over(upto).alias("files"))


def busy(ran: DataFrame) -> DataFrame:
    """Share of the time the agent works, from its costs, over the span from first write to last completion."""
    return ran.groupBy("vm").agg(F.sum(F.col("c1_us") + F.col("c2_us")).alias("busy_us"), (F.max("done2_us") - F.min("arr_us")).alias("span_us")).withColumn("busy_milli", milli(F.col("busy_us"), F.col("span_us")))


def busy_share(intervals: DataFrame) -> DataFrame:
    """Time covered by possibly overlapping intervals (vm, from_us, to_us): islands by running maximum."""
    before = Window.partitionBy("vm").orderBy("from_us", "to_us").rowsBetween(Window.unboundedPreceding, -1)
    reach = F.max("to_us").over(before)
    gain = F.greatest(F.lit(0), F.col("to_us") - F.greatest("from_us", F.coalesce(reach, F.col("from_us"))))
    return intervals.withColumn("gain", gain).groupBy("vm").agg(F.sum("gain").alias("busy_us"), (F.max("to_us") - F.min("from_us")).alias("span_us")).withColumn("busy_milli", milli(F.col("busy_us"), F.col("span_us")))


def control_bytes(fps: DataFrame, requests: DataFrame) -> DataFrame:
    """Round-1 traffic by host, and the ratio that counts it."""
    w = fps.groupBy("vm").agg(F.sum("len").alias("written"), (F.count(F.lit(1)) * DIGEST_BYTES).alias("control"))
    s = requests.groupBy("vm").agg(F.sum("len").alias("sent"))
    return w.join(s, "vm", "left").select("vm", "control", milli(F.col("written"), F.coalesce("sent", F.lit(0)) + F.col("control")).alias("net_dedup_milli"))


def mean_held(ran: DataFrame) -> DataFrame:
    """Average bytes between cutting and sending: each job's bytes for the time they wait, over the span."""
    span = F.max("done2_us") - F.min("arr_us")
    held = F.sum(F.col("sent").cast("decimal(38,0)") * (F.col("done2_us") - F.col("done1_us")))
    return ran.groupBy("vm").agg(held.alias("held"), span.alias("span")).select("vm", F.when(F.col("span") > 0, F.expr("held div span")).cast("long").alias("held_bytes"))


def held_curve(ran: DataFrame, tick_us: int) -> DataFrame:
    """Bytes that are cut but not sent at the end of each tick in which that changes."""
    moves = ran.where("sent > 0").select("vm", F.explode(F.array(F.struct(F.col("done1_us").alias("t"), F.col("sent").alias("d")), F.struct(F.col("done2_us").alias("t"), (-F.col("sent")).alias("d")))).alias("x"))
    net = moves.groupBy("vm", F.expr(f"x.t div {tick_us}").alias("tick")).agg(F.sum("x.d").alias("d"))
    upto = Window.partitionBy("vm").orderBy("tick").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return net.select("vm", "tick", F.sum("d").over(upto).alias("held_bytes"))


def busy_curve(clocked: DataFrame, wake_us: int, sleep_us: int) -> DataFrame:
    """Share of each cycle that the agent works, from stage times in its awake clock (done1_us, done2_us, c1_us, c2_us).

    A stage's work ends at its completion and has no break in that clock, so it covers one
    interval, which is dealt out to the cycles it meets; both stages together may fill two.
    """
    work = clocked.select("vm", F.explode(F.array(*(F.struct((F.col(f"done{k}_us") - F.col(f"c{k}_us")).alias("a"), F.col(f"done{k}_us").alias("b")) for k in (1, 2)))).alias("x")).select("vm", "x.a", "x.b")
    ticks = work.withColumn("tick", F.explode(F.sequence(F.expr(f"a div {wake_us}"), F.expr(f"(b - 1) div {wake_us}"))))
    share = F.least("b", (F.col("tick") + 1) * wake_us) - F.greatest("a", F.col("tick") * wake_us)
    return ticks.groupBy("vm", "tick").agg(F.sum(share).alias("busy_us")).select(
        "vm", "tick", (F.col("tick") * (wake_us + sleep_us)).alias("from_us"), "busy_us", F.expr(f"busy_us * 1000 div {wake_us + sleep_us}").alias("busy_milli"))


def aggregator_load(fps: DataFrame, requests: DataFrame, span: DataFrame, lookup_us: int, intake_rate: int) -> DataFrame:
    """The aggregator's busy time and share over a span (one row), its index in bytes; it looks up every fingerprint and takes in what it asked for."""
    looked = fps.agg(F.count(F.lit(1)).alias("lookups"), F.countDistinct("vm").alias("agents"))
    got = requests.agg(F.coalesce(F.sum("len"), F.lit(0)).alias("bytes"), (F.count(F.lit(1)) * DIGEST_BYTES).alias("index_bytes"))
    return looked.crossJoin(got).crossJoin(span).withColumn("busy_us", F.expr(f"lookups * {lookup_us} + bytes * 1000000 div {intake_rate}")).withColumn("busy_milli", milli(F.col("busy_us"), F.col("span_us")))
