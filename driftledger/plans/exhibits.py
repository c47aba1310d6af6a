"""The experiments: for each workload the figures and tables that are reported of it.

Stage curves, busy shares and lag curves by host; overhead tables; bytes written, unique,
duplicate and sent; the throttle sweep; snapshots and recovery over a day.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from driftledger.operators import chunking, dedup, ledger, metrics, notify, pipeline, recover, routing, snapshot
from driftledger.operators.store import once
from driftledger.plans import core
from driftledger.plans import workloads as w
from driftledger.plans.registry import query
from driftledger.sources import tables as t

#: Cluster and day runs are throttled by two thirds, the others not at all.
THETA = {"install": "none", "patch": "none", "sort": "67", "day": "67"}


def ran(spark: SparkSession, sf: str, name: str) -> DataFrame:
    """Stage times of a workload's jobs, written once."""
    return once(w.Work(spark, sf, name).ran(core.THETAS[THETA[name]]), f"ran-{name}")


def ran_sql(name: str, theta: str | None = None) -> str:
    return core.throttled_sql(theta or THETA[name], name)


def _register(name: str, sql: str | None, build) -> None:
    build.__name__ = name
    query(sql)(build)


@query(f"""SELECT c_custkey AS vm, c_name AS name, 'g' || (c_custkey % 4) AS image_id, (1024 * (1 + c_nationkey % 3))::INT AS memory_mb,
  (CASE WHEN c_mktsegment IN ('BUILDING', 'MACHINERY') THEN 4 ELSE 2 END)::INT AS vcpus, greatest(0, floor(c_acctbal))::INT AS cpu_reservation FROM customer""")
def tab_hosts(spark, sf):
    return t.hosts_by_customer(spark, sf)


_OVERHEAD = core.LAG_SUMMARY.format(curve=core.LAG_CURVE) + """, bz AS (SELECT vm, (1000 * sum(c1_us + c2_us) // (max(done2_us) - min(arr_us)))::BIGINT AS busy_milli,
  (sum(sent::HUGEINT * (done2_us - done1_us)) // (max(done2_us) - min(arr_us)))::BIGINT AS held_bytes FROM rn GROUP BY vm),
mv AS (SELECT vm, t, sum(d) AS d FROM (SELECT vm, done1_us AS t, 1 AS d FROM rn UNION ALL SELECT vm, done2_us, -1 FROM rn) GROUP BY vm, t),
oc AS (SELECT vm, max(held)::BIGINT AS max_held FROM (SELECT vm, sum(d) OVER (PARTITION BY vm ORDER BY t) AS held FROM mv) GROUP BY vm)
SELECT lg.vm, avg_us, max_us, busy_milli, held_bytes, max_held FROM lg JOIN bz USING (vm) JOIN oc USING (vm) UNION ALL SELECT 0, NULL, NULL, (1000 * busy_us // span_us)::BIGINT, index_bytes, NULL FROM ag"""


def overhead(work: w.Work, runs: DataFrame) -> DataFrame:
    """By host: average and greatest lag, simulated busy share, average bytes between cutting and sending, most jobs there at once.

    Host 0 is the aggregator: its busy share, and the bytes of its index.
    """
    held = pipeline.occupancy(runs, "done1_us", "done2_us").select("vm", "max_held")
    lag = metrics.lag_summary(metrics.lag_curve(runs)).select("vm", "avg_us", "max_us")
    hosts = lag.join(metrics.busy(runs).select("vm", "busy_milli"), "vm").join(metrics.mean_held(runs), "vm").join(held, "vm")
    none = F.lit(None).cast("long")
    agg = core.aggregator(work, runs).select(F.lit(0).cast("long").alias("vm"), none.alias("avg_us"), none.alias("max_us"), "busy_milli", F.col("index_bytes").alias("held_bytes"), none.alias("max_held"))
    return hosts.select(agg.columns).unionByName(agg)


def _overhead(spark, sf, name):
    work = w.Work(spark, sf, name)
    return overhead(work, once(work.ran(core.THETAS[THETA[name]]), f"ran-{name}"))


_WAKE = pipeline.WAKE_US


def _curve_sql(name: str) -> str:
    """Shares of each cycle, from stage times in the awake clock (the real one where nothing is throttled)."""
    sleep = pipeline.sleep_us(core.THETAS[THETA[name]])
    clock = "ra" if sleep else "rn"
    return ran_sql(name) + f""", iv AS (SELECT vm, done1_us - c1_us AS a, done1_us AS b FROM {clock} UNION ALL SELECT vm, done2_us - c2_us, done2_us FROM {clock}),
tk AS (SELECT vm, a, b, unnest(range(a // {_WAKE}, (b - 1) // {_WAKE} + 1)) AS tick FROM iv)
SELECT vm, tick, tick * {_WAKE + sleep} AS from_us, sum(least(b, (tick + 1) * {_WAKE}) - greatest(a, tick * {_WAKE}))::BIGINT AS busy_us,
  (1000 * sum(least(b, (tick + 1) * {_WAKE}) - greatest(a, tick * {_WAKE})) // {_WAKE + sleep})::BIGINT AS busy_milli FROM tk GROUP BY vm, tick"""


def _curve(spark, sf, name):
    theta = core.THETAS[THETA[name]]
    return metrics.busy_curve(pipeline.clocked(w.Work(spark, sf, name).jobs(), theta), _WAKE, pipeline.sleep_us(theta))


_HELD = """, mv AS (SELECT vm, done1_us // 10000000 AS tick, sent AS d FROM rn WHERE sent > 0 UNION ALL SELECT vm, done2_us // 10000000, -sent FROM rn WHERE sent > 0)
SELECT vm, tick, (sum(sum(d)) OVER (PARTITION BY vm ORDER BY tick))::BIGINT AS held_bytes FROM mv GROUP BY vm, tick"""

for _n in ("install", "patch", "sort", "day"):
    _register(f"tab_overhead_{_n}", core.aggregator_sql(THETA[_n], _n) + _OVERHEAD, lambda spark, sf, n=_n: _overhead(spark, sf, n))
for _n in ("install", "patch", "sort"):
    _register(f"fig_stages_{_n}", ran_sql(_n) + core.STAGES, lambda spark, sf, n=_n: metrics.stage_curves(w.Work(spark, sf, n).ran(core.THETAS[THETA[n]]), 10_000_000))
    _register(f"fig_busy_{_n}", _curve_sql(_n), lambda spark, sf, n=_n: _curve(spark, sf, n))
    _register(f"fig_held_{_n}", ran_sql(_n) + _HELD, lambda spark, sf, n=_n: metrics.held_curve(ran(spark, sf, n), 10_000_000))
for _n in ("install", "patch"):
    _register(f"fig_lag_{_n}", ran_sql(_n) + " " + core.LAG_CURVE, lambda spark, sf, n=_n: metrics.lag_curve(w.Work(spark, sf, n).ran(core.THETAS[THETA[n]])))


def _sweep_jobs(spark, sf, measure, run=pipeline.throttled, slow: int = 1) -> DataFrame:
    """A measure of the sort run under each throttle; the jobs are made once."""
    jobs = once(w.Work(spark, sf, "sort").jobs().withColumn("c2_us", F.col("c2_us") * slow), "jobs")
    out = None
    for theta, share in core.THETAS.items():
        one = measure(run(jobs, share)).withColumn("theta", F.lit(theta))
        out = one if out is None else out.unionByName(one)
    return out


def _sweep(spark, sf) -> DataFrame:
    return _sweep_jobs(spark, sf, metrics.lag_curve)


def _swept(select: str) -> str:
    """One SELECT over each throttle's run of the sort workload; blocks and jobs are SQL of one text and the run another."""
    return " UNION ALL ".join(f"SELECT *, '{k}' AS theta FROM ({core.throttled_sql(k, 'sort')} {select})" for k in core.THETAS)


def _sweep_sql() -> str:
    return _swept(core.LAG_CURVE)


_register("fig_lag_throttle", _sweep_sql(), _sweep)


_BOTH = f"SELECT l.vm, l.lag, b.busy FROM (SELECT vm, (sum(lag_us) // count(*))::BIGINT AS lag FROM ({core.LAG_CURVE}) GROUP BY vm) l JOIN (SELECT vm, (1000 * sum(c1_us + c2_us) // (max(done2_us) - min(arr_us)))::BIGINT AS busy FROM rn GROUP BY vm) b USING (vm)"


@query(f"SELECT vm, " + ", ".join(f"max(lag) FILTER (theta = '{k}') AS t_{k}, max(busy) FILTER (theta = '{k}') AS busy_{k}" for k in core.THETAS) + f" FROM ({_swept(_BOTH)}) GROUP BY vm")
def tab_throttle(spark, sf):
    """Average lag and busy share by throttle, two columns for each."""

    def both(run):
        lag = metrics.lag_curve(run).groupBy("vm").agg(F.expr("sum(lag_us) div count(1)").alias("lag"))
        return lag.join(metrics.busy(run).select("vm", F.col("busy_milli").alias("busy")), "vm")

    by = _sweep_jobs(spark, sf, both).groupBy("vm").pivot("theta", list(core.THETAS)).agg(F.max("lag").alias("lag"), F.max("busy").alias("busy"))
    return by.select("vm", *(c for k in core.THETAS for c in (F.col(f"{k}_lag").alias(f"t_{k}"), F.col(f"{k}_busy").alias(f"busy_{k}"))))


@query(f"SELECT theta, max(lag_us) AS max_us, (sum(lag_us) // count(*))::BIGINT AS avg_us FROM ({_sweep_sql()}) GROUP BY theta")
def agg_pivot_throttle(spark, sf):
    return _sweep(spark, sf).groupBy("theta").agg(F.max("lag_us").alias("max_us"), F.expr("sum(lag_us) div count(1)").alias("avg_us"))


@query()
def tab_throttle_gated(spark, sf):
    """The sweep where sleep only holds back starts and the link takes most of the time (20 times its usual cost)."""
    out = _sweep_jobs(spark, sf, metrics.lag_curve, pipeline.gated, 20)
    by = out.groupBy("vm").pivot("theta", list(core.THETAS)).agg(F.expr("sum(lag_us) div count(1)"))
    return by.select("vm", *(F.col(k).alias(f"t_{k}") for k in core.THETAS))


def dedup_table(work: w.Work) -> DataFrame:
    """By host: writes, jobs after coalescing, bytes written, unique and duplicate, sent, ratio; and a row of totals (vm 0)."""
    sent = work.requests.groupBy("vm").agg(F.sum("len").alias("sent"))
    counts = metrics.reduction(work.writes(), work.coalesced()).select("vm", F.col("total").alias("notifications"), "processed")
    rows = counts.join(metrics.unique_duplicate(work.bytes()), "vm").join(sent, "vm", "left").select("vm", "notifications", "processed", "unique_bytes", "dup_bytes", F.coalesce("sent", F.lit(0)).alias("sent"))
    sums = rows.rollup("vm").agg(*(F.sum(c).alias(c) for c in rows.columns[1:])).withColumn("vm", F.coalesce("vm", F.lit(0)))
    written = F.col("unique_bytes") + F.col("dup_bytes")
    return sums.select(*rows.columns, written.alias("written"), metrics.milli(written, F.col("sent")).alias("dedup_milli"))


_DEDUP = """, h AS (SELECT digest, vm, sum(len) AS b FROM wb GROUP BY ALL), s AS (SELECT digest, count(*) AS k FROM h GROUP BY digest),
ud AS (SELECT vm, sum(CASE WHEN k = 1 THEN b ELSE 0 END) AS u, sum(CASE WHEN k > 1 THEN b ELSE 0 END) AS d FROM h JOIN s USING (digest) GROUP BY vm),
ct AS (SELECT vm, nt, pr FROM (SELECT vm, sum(notifs) AS nt FROM wf GROUP BY vm) JOIN (SELECT vm, count(*) AS pr FROM wq GROUP BY vm) USING (vm)), sn AS (SELECT vm, sum(len) AS x FROM wr GROUP BY vm),
rw AS (SELECT coalesce(ct.vm, 0) AS vm, sum(nt)::BIGINT AS notifications, sum(pr)::BIGINT AS processed, sum(u)::BIGINT AS unique_bytes, sum(d)::BIGINT AS dup_bytes, sum(coalesce(x, 0))::BIGINT AS sent
  FROM ct JOIN ud USING (vm) LEFT JOIN sn USING (vm) GROUP BY ROLLUP (ct.vm))
SELECT *, unique_bytes + dup_bytes AS written, (1000 * (unique_bytes + dup_bytes) // nullif(sent, 0))::BIGINT AS dedup_milli FROM rw"""


def _fixed_blocks_sql(files: str) -> str:
    """wb and wr of equal blocks, for the contrast with content-defined ones."""
    return f"""{files}, wb AS MATERIALIZED (SELECT *, seq::HUGEINT * 1000000000000000000 + blk_no AS ord FROM (SELECT vm, seq, off // {w.FIXED} AS blk_no, least({w.FIXED}, n - off) AS len, sha256(c[off+1:off+{w.FIXED}]) AS digest
  FROM (SELECT vm, seq, c, n, unnest(range(0, n, {w.FIXED})) AS off FROM wf))), wr AS (SELECT digest, arg_min(vm, ord) AS vm, arg_min(len, ord) AS len FROM wb GROUP BY digest)"""


def _fixed_cut(df: DataFrame) -> DataFrame:
    return chunking.fixed_blocks(df, w.FIXED)


for _n in ("install", "patch", "sort"):
    _files, _jobs = w.WORKLOADS[_n][1], w.coalesced(w.BURST[_n])
    _register(f"tab_dedup_{_n}", f"WITH {w.work_blocks(_files)}, {_jobs}{_DEDUP}", lambda spark, sf, n=_n: dedup_table(w.Work(spark, sf, n)))
    _register(f"tab_dedup_{_n}_fixed", f"WITH {_fixed_blocks_sql(_files)}, {_jobs}{_DEDUP}", lambda spark, sf, n=_n: dedup_table(w.Work(spark, sf, n, _fixed_cut)))


# --- the day -------------------------------------------------------------------------------


@query(core.APP + " SELECT vm, run, from_us, to_us, coalesce(from_us - lag(to_us) OVER (PARTITION BY vm ORDER BY run), 0) AS think_us FROM ap")
def fig_gantt(spark, sf):
    """Each cluster run of the day, and the time since the one before; the longest holds the patch window."""
    by = Window.partitionBy("vm").orderBy("run")
    return core.app_intervals(spark, sf).select("vm", "run", "from_us", "to_us", F.coalesce(F.col("from_us") - F.lag("to_us").over(by), F.lit(0)).alias("think_us"))


def _increments(runs: DataFrame) -> DataFrame:
    """What aggregators receive, in snapshots: each job's requested bytes at its completion."""
    return snapshot.incremental(runs.where("sent > 0").select(F.lit(0).alias("agg_id"), F.col("done2_us").alias("ts_us"), F.col("sent").alias("len")))


def _day_sql(rate: str) -> str:
    return ran_sql("day") + f""", ic AS (SELECT 0 AS agg_id, done2_us // 300000000 AS snap_id, sum(sent)::BIGINT AS bytes FROM rn WHERE sent > 0 GROUP BY 2),
sh AS (SELECT *, bytes * 1000000 // rate AS cost_us FROM (SELECT *, (snap_id + 1) * 300000000 AS cut_us, {rate} AS rate FROM ic)), sx AS (SELECT *, sum(cost_us) OVER (ORDER BY snap_id) AS s FROM sh),
sp AS (SELECT agg_id, snap_id, bytes, cut_us, (s + max(cut_us - (s - cost_us)) OVER (ORDER BY snap_id))::BIGINT AS saved_us FROM sx)"""


_HOURLY = f"[{', '.join(map(str, w.WAN_BY_HOUR))}][((snap_id + 1) * 300000000 // {w.HOUR_US}) % 24 + 1]"
_DAY_FIXED, _DAY_HOURLY = _day_sql(str(w.WAN_RATE)), _day_sql(_HOURLY)


def _hourly():
    """The WAN's rate in the hour of the cut."""
    return F.element_at(F.array(*map(F.lit, w.WAN_BY_HOUR)), (F.expr(f"cut_us div {w.HOUR_US}") % 24 + 1).cast("int"))


@query(_DAY_FIXED + " SELECT *, saved_us - cut_us AS lag_us FROM sp")
def fig_snapshots(spark, sf):
    """Size and lag of each snapshot of the day at the WAN's usual rate."""
    return snapshot.shipping(_increments(ran(spark, sf, "day")), w.WAN_RATE)


@query(_DAY_HOURLY + " SELECT *, saved_us - cut_us AS lag_us FROM sp")
def w9_wan_day(spark, sf):
    """The same under a WAN whose rate varies by the hour."""
    return snapshot.shipping(_increments(ran(spark, sf, "day")), _hourly())


_WORST = ", wl AS (SELECT max(lag_us) AS host_us FROM (" + core.LAG_CURVE + ")), ws2 AS (SELECT max(saved_us - cut_us) AS ship_us FROM sp)"


@query(ran_sql("day") + f" SELECT max(lag_us) AS host_us, max(lag_us) + {snapshot.INTERVAL_US} AS site_us FROM ({core.LAG_CURVE})")
def m_rpo(spark, sf):
    """Over the day. Host scope: the worst lag; site scope: that and the snapshot interval."""
    worst = metrics.lag_curve(w.Work(spark, sf, "day").ran(core.THETAS["67"])).agg(F.max("lag_us").alias("host_us"))
    return worst.select("host_us", (F.col("host_us") + snapshot.INTERVAL_US).alias("site_us"))


@query(_DAY_HOURLY + _WORST + f" SELECT host_us, host_us + {snapshot.INTERVAL_US} + ship_us AS site_us FROM wl, ws2")
def m_rpo_transmit(spark, sf):
    """Site scope with the time to ship a snapshot."""
    runs = ran(spark, sf, "day")
    worst = metrics.lag_curve(runs).agg(F.max("lag_us").alias("host_us"))
    ship = snapshot.shipping(_increments(runs), _hourly()).agg(F.max("lag_us").alias("ship_us"))
    return worst.crossJoin(ship).select("host_us", (F.col("host_us") + snapshot.INTERVAL_US + F.col("ship_us")).alias("site_us"))


#: The best recovery point of commercial offers, for comparison.
COMMERCIAL_US = 15 * 60_000_000


@query(_DAY_HOURLY + _WORST + f""", rp AS (SELECT unnest([{{'scope': 'host', 'rpo_us': host_us}}, {{'scope': 'site', 'rpo_us': host_us + {snapshot.INTERVAL_US}}}, {{'scope': 'site with shipping', 'rpo_us': host_us + {snapshot.INTERVAL_US} + ship_us}},
  {{'scope': 'commercial offer', 'rpo_us': {COMMERCIAL_US}::BIGINT}}]) AS x FROM wl, ws2) SELECT x.scope AS scope, x.rpo_us AS rpo_us, x.rpo_us <= {COMMERCIAL_US} AS within FROM rp""")
def tab_rpo(spark, sf):
    """Recovery points of the day beside what commercial offers promise."""
    runs = ran(spark, sf, "day")
    worst = metrics.lag_curve(runs).agg(F.max("lag_us").alias("host_us"))
    ship = snapshot.shipping(_increments(runs), _hourly()).agg(F.max("lag_us").alias("ship_us"))
    site = F.col("host_us") + snapshot.INTERVAL_US
    rows = [("host", F.col("host_us")), ("site", site), ("site with shipping", site + F.col("ship_us")), ("commercial offer", F.lit(COMMERCIAL_US).cast("long"))]
    out = worst.crossJoin(ship).select(F.explode(F.array(*(F.struct(F.lit(n).alias("scope"), c.alias("rpo_us")) for n, c in rows))).alias("x"))
    return out.select("x.*").withColumn("within", F.col("rpo_us") <= COMMERCIAL_US)


FAILED_HOST, RESTORE_RATE, QUARTER_US = 1, 21_190, 6 * w.HOUR_US


class DayState:
    """What the day leaves at the far site: base files, changes known there at the failure, recipes."""

    def __init__(self, spark: SparkSession, sf: str):
        self.work = w.Work(spark, sf, "day")
        self.work.requests = once(self.work.requests, "requests")
        self.recipe = once(self.recipes(self.work.bytes(), "seq"), "recipes")
        self.runs = once(self.work.ran(core.THETAS["67"]), "ran-day")
        v = t.versions(spark, sf).where("vm < 4").select("vm", F.col("seq").alias("path"), "content")
        self.base_blocks = once(chunking.rabin_blocks(v), "base-blocks")
        self.base = self.recipes(self.base_blocks.withColumn("digest", F.unhex("digest")), "path").join(v.select("vm", "path"), "path", "right").select(
            F.concat(F.lit("g"), F.col("vm").cast("string")).alias("image_id"), "path", F.coalesce("sig", F.sha2(F.lit(""), 256)).alias("sig"), F.coalesce("n", F.lit(0)).alias("n"))
        hosts = spark.range(1, w.DAY_HOSTS + 1).withColumnRenamed("id", "vm")
        self.hosts = hosts.withColumn("image_id", F.concat(F.lit("g"), (F.col("vm") % 4).cast("string")))
        there = self.runs.where(F.col("opened") & (F.col("done2_us") <= w.DAY_US)).select(F.expr("job div 16").alias("seq"))
        puts = self.work.files.join(there, "seq").join(self.recipe.select("seq", "sig"), "seq", "left")
        ts = F.col("ts_us") - 1704067200000000
        gone = t.notifications(spark, sf, 30).where("op = 'delete'").select(
            ((ts * 4 + 3) * 8 + F.col("vm")).alias("seq"), "vm", (F.col("path") + w.BACKGROUND_PATH).alias("path"), F.lit("delete").alias("op"), F.lit(None).cast("string").alias("sig"))
        changes = puts.select("seq", "vm", "path", F.lit("put").alias("op"), F.coalesce("sig", F.sha2(F.lit(""), 256)).alias("sig")).unionByName(gone).join(F.broadcast(self.hosts), "vm")
        self.changes = once(changes, "changes")

    @staticmethod
    def recipes(blocks: DataFrame, key: str) -> DataFrame:
        """The signature of a version: a hash of its blocks' digests (given as bytes) in order, as hex digits."""
        digests = F.transform(F.array_sort(F.collect_list(F.struct("blk_no", "digest"))), lambda x: F.lower(F.hex(x["digest"])))
        return blocks.groupBy(key).agg(F.sha2(F.array_join(digests, ""), 256).alias("sig"), F.sum("len").alias("n"))

    def folded(self) -> DataFrame:
        """The drift record, folded into the offline image every quarter of the day."""
        image = None
        for k in range(-(-w.DAY_US // QUARTER_US)):
            part = ledger.latest(self.changes.where(F.expr(f"seq div 32 div {QUARTER_US}") == k))
            image = part if image is None else recover.merge_offline(image, part)
        return ledger.compact(image, self.base)

    def rebuilt(self) -> DataFrame:
        """Every host's files with their versions: ``seq`` is null for a file of the base image."""
        drift = self.folded()
        files = recover.rebuild(self.hosts, self.base, drift)
        return files.join(drift.where("op = 'put'").select("vm", "path", "seq"), ["vm", "path"], "left").join(F.broadcast(self.hosts), "vm")


_STATE = ran_sql("day") + f""", dv AS (SELECT doc_id % 20 AS img, doc_id AS path, encode(text) AS c, octet_length(encode(text))::BIGINT AS n FROM documents WHERE doc_id % 20 < 4),
dsrc AS (SELECT path AS k, c, n FROM dv), {{base}},
bs AS (SELECT img, path, n, sha256(coalesce(string_agg(digest, '' ORDER BY blk_no), '')) AS sig FROM dv LEFT JOIN dbl ON dbl.k = dv.path GROUP BY img, path, n),
sg AS (SELECT wf.seq, wf.vm, wf.path, wf.n, sha256(coalesce(string_agg(digest, '' ORDER BY blk_no), '')) AS sig FROM wf LEFT JOIN wb USING (seq) GROUP BY ALL),
chg AS (SELECT seq, vm, path, 'put' AS op, sig, n FROM sg WHERE seq IN (SELECT job // 16 FROM rn WHERE opened AND done2_us <= {w.DAY_US})
  UNION ALL SELECT ((ts_us - 1704067200000000) * 4 + 3) * 8 + vm, vm, path + {w.BACKGROUND_PATH}, 'delete', NULL, 0 FROM nt WHERE op = 'delete'),
lt AS (SELECT * FROM chg QUALIFY row_number() OVER (PARTITION BY vm, path ORDER BY seq DESC) = 1),
bf AS (SELECT h.vm, bs.path, bs.sig, bs.n FROM range(1, {w.DAY_HOSTS + 1}) h(vm) JOIN bs ON bs.img = h.vm % 4),
fin AS (SELECT vm, path, sig, n, NULL::BIGINT AS seq FROM bf WHERE NOT EXISTS (FROM lt WHERE lt.vm = bf.vm AND lt.path = bf.path)
  UNION ALL SELECT lt.vm, lt.path, lt.sig, lt.n, CASE WHEN lt.sig IS DISTINCT FROM bf.sig THEN lt.seq END FROM lt LEFT JOIN bf USING (vm, path) WHERE op = 'put')"""


def _base_pieces() -> str:
    """The same chain of CTEs for base files, under names of their own."""
    text = w.pieces("dsrc")
    for name in ("wby", "wsh", "wtb", "nat", "cp", "bo", "bl"):
        text = re.sub(rf"\b{name}\b", f"d{name}", text)
    return text


_STATE = _STATE.format(base=_base_pieces())


@query(_STATE + """ SELECT vm, count(*) AS files, count(seq) AS drifted, sum(n)::BIGINT AS bytes, sha256(string_agg(path || ':' || sig, ',' ORDER BY path)) AS state_sha FROM fin GROUP BY vm""")
def w10_recover_host(spark, sf):
    """Every host of the day as the far site rebuilds it at the end: files, those that differ from the image, bytes, and a hash of paths and signatures.

    The hash goes over one host's list of files, which one task holds as text.
    """
    day = DayState(spark, sf)
    sizes = day.base.select("sig", "n").unionByName(day.recipe.select("sig", "n")).groupBy("sig").agg(F.first("n").alias("n"))
    files = day.rebuilt().join(sizes, "sig", "left")
    line = F.transform(F.array_sort(F.collect_list(F.struct("path", "sig"))), lambda x: F.concat_ws(":", x["path"].cast("string"), x["sig"]))
    return files.groupBy("vm").agg(F.count(F.lit(1)).alias("files"), F.count("seq").alias("drifted"), F.sum(F.coalesce("n", F.lit(0))).alias("bytes"), F.sha2(F.array_join(line, ","), 256).alias("state_sha"))


@query(_STATE + f""", {_DAY_HOURLY[len(ran_sql('day')) + 2:]}, own AS (SELECT * FROM fin WHERE vm = {FAILED_HOST}),
fl2 AS (SELECT own.path, own.n, own.sig, sha256(wf.c) AS want, sha256(unhex(string_agg(hex(h.c[wb2.off+1:wb2.off+wb2.len]), '' ORDER BY b.blk_no))) AS got
  FROM own JOIN wf USING (seq) LEFT JOIN wb b ON b.seq = own.seq LEFT JOIN (SELECT digest, arg_min(seq, ord) AS seq, arg_min(off, ord) AS off, arg_min(len, ord) AS len FROM wb GROUP BY digest) wb2 ON wb2.digest = b.digest
  LEFT JOIN wf h ON h.seq = wb2.seq GROUP BY own.path, own.n, own.sig, wf.c),
wt AS (SELECT greatest(0, coalesce(max(saved_us), 0) - {w.DAY_US}) AS wait_us FROM sp WHERE cut_us <= {w.DAY_US})
SELECT {FAILED_HOST}::BIGINT AS vm, count(*) AS files, (SELECT count(*) FROM fl2) AS drifted, (SELECT count(*) FROM fl2 WHERE n > 0 AND want IS DISTINCT FROM got) AS wrong, sum(n)::BIGINT AS bytes, {RESTORE_RATE}::BIGINT AS rate,
  (sum(n) * 1000000 // {RESTORE_RATE})::BIGINT AS rto_us, any_value(wait_us) AS wait_us, (sum(n) * 1000000 // {RESTORE_RATE})::BIGINT + any_value(wait_us) AS rto_wait_us FROM own, wt""")
def tab_recovery(spark, sf):
    """The failed host put together again from stored blocks: files, bytes, time at the given rate, and the wait for the snapshot in flight."""
    day = DayState(spark, sf)
    files = once(day.rebuilt().where(F.col("vm") == FAILED_HOST), "rebuilt")
    content = w.day_case(spark, sf).select(F.col("seq").alias("holder"), F.col("content"))
    recipe = day.work.bytes().join(files.where("seq IS NOT NULL").select("seq", F.col("path").alias("own")), "seq").select("agg_id", "digest", "vm", "path", "seq", "blk_no", "len")
    recipe = once(recipe, "recipe")
    held = once(day.work.requests.join(recipe.select("agg_id", "digest").distinct(), ["agg_id", "digest"], "left_semi").select("agg_id", "digest", F.col("seq").alias("holder"), "off", "len"), "held")
    holders = once(held.select("holder").distinct(), "holders")  # content of other versions is not moved
    stored = held.join(content.join(holders, "holder", "left_semi"), "holder").select("agg_id", "digest", F.substring(F.col("content"), (F.col("off") + 1).cast("int"), F.col("len").cast("int")).alias("block"))
    built = recover.contents(recipe.select("agg_id", "digest", "vm", "path", "seq", "blk_no"), stored).select("seq", "sig")
    want = content.join(files.select(F.col("seq").alias("holder")).where("holder IS NOT NULL"), "holder", "left_semi").where(F.octet_length("content") > 0).select(F.col("holder").alias("seq"), F.sha2("content", 256).alias("want"))
    wrong = want.join(built, "seq", "left").agg(F.coalesce(F.sum((~F.col("want").eqNullSafe(F.col("sig"))).cast("long")), F.lit(0)).alias("wrong"))
    sizes = day.base.select("sig", "n").unionByName(day.recipe.select("sig", "n")).groupBy("sig").agg(F.first("n").alias("n"))
    total = files.join(sizes, "sig", "left").agg(F.count(F.lit(1)).alias("files"), F.count("seq").alias("drifted"), F.sum(F.coalesce("n", F.lit(0))).alias("bytes"))
    ship = snapshot.shipping(_increments(day.runs), _hourly()).where(F.col("cut_us") <= w.DAY_US)
    wait = ship.agg(F.greatest(F.lit(0), F.coalesce(F.max("saved_us"), F.lit(0)) - w.DAY_US).alias("wait_us"))
    rto = F.expr(f"bytes * 1000000 div {RESTORE_RATE}")
    return total.crossJoin(wrong).crossJoin(wait).select(
        F.lit(FAILED_HOST).cast("long").alias("vm"), "files", "drifted", "wrong", "bytes", F.lit(RESTORE_RATE).cast("long").alias("rate"), rto.alias("rto_us"), "wait_us", (rto + F.col("wait_us")).alias("rto_wait_us"))


# --- workloads that no exhibit above covers -------------------------------------------------


@query(f"WITH {w.INSTALL} SELECT vm, pkg::BIGINT AS pkg, count(*) AS files, sum(n)::BIGINT AS bytes, sum(notifs)::BIGINT AS notifications, min(arr_us) AS first_us, max(arr_us)::BIGINT AS last_us FROM wf GROUP BY ALL")
def w_install_files(spark, sf):
    return w.install(spark, sf).groupBy("vm", "pkg").agg(F.count(F.lit(1)).alias("files"), F.sum(F.octet_length("content")).cast("long").alias("bytes"), F.sum("notifs").alias("notifications"), F.min("arr_us").alias("first_us"), F.max("arr_us").alias("last_us"))


@query(f"WITH {w.PATCH} SELECT vm, count(DISTINCT pkg) AS patches, count(*) AS files FROM wf GROUP BY vm")
def w_patch_relevance(spark, sf):
    return w.patch(spark, sf).groupBy("vm").agg(F.countDistinct("pkg").alias("patches"), F.count(F.lit(1)).alias("files"))


@query(f"WITH {w.SORT} SELECT path, count(DISTINCT vm) AS hosts, count(DISTINCT octet_length(c)) AS sizes FROM wf GROUP BY path")
def w_sort_replicas(spark, sf):
    return w.sort_cluster(spark, sf).groupBy("path").agg(F.countDistinct("vm").alias("hosts"), F.countDistinct(F.octet_length("content")).alias("sizes"))


_SCALE = """WITH b AS (SELECT l_suppkey AS vm, l_partkey AS d, p_size::BIGINT * 1024 AS len, l_shipdate, l_orderkey, l_linenumber FROM lineitem JOIN part ON l_partkey = p_partkey),
g AS (SELECT *, (('0x' || sha256(d::VARCHAR)[1:8])::BIGINT) AS pos FROM b)"""


def _scale(spark, sf) -> DataFrame:
    """Many hosts: supplier = host, part = block, its size in KiB."""
    li, part = t.table(spark, sf, "lineitem"), t.table(spark, sf, "part")
    return li.join(part, li.l_partkey == part.p_partkey).select(F.col("l_suppkey").alias("vm"), F.col("l_partkey").alias("d"), (F.col("p_size").cast("long") * 1024).alias("len"))


@query(_SCALE + """ SELECT a AS n_agg, (pos * a) >> 32 AS agg_id, count(*) AS blocks, sum(len)::BIGINT AS bytes, count(DISTINCT d) AS held FROM g, (SELECT unnest([1, 2, 4, 8, 16]) AS a) GROUP BY ALL""")
def w6_scale_out(spark, sf):
    """Load of 1 to 16 aggregators. Blocks are counted by digest first, so hot blocks combine before the shuffle."""
    once = _scale(spark, sf).groupBy("d").agg(F.count(F.lit(1)).alias("n"), F.sum("len").alias("b"))
    placed = once.withColumn("n_agg", F.explode(F.array(*map(F.lit, (1, 2, 4, 8, 16))))).withColumn("agg_id", F.shiftright(routing.position(F.col("d").cast("string")) * F.col("n_agg"), 32))
    return placed.groupBy("n_agg", "agg_id").agg(F.sum("n").alias("blocks"), F.sum("b").alias("bytes"), F.count(F.lit(1)).alias("held"))


@query(_SCALE + " SELECT (SELECT sum(len) FROM b)::BIGINT AS written, sum(len)::BIGINT AS sent, (1000 * (SELECT sum(len) FROM b) // sum(len))::BIGINT AS dedup_milli FROM (SELECT any_value(len) AS len FROM b GROUP BY d)")
def w6_scale_dedup(spark, sf):
    b = _scale(spark, sf).groupBy("d").agg(F.sum("len").alias("w"), F.first("len").alias("s"))
    return b.agg(F.sum("w").alias("written"), F.sum("s").alias("sent")).withColumn("dedup_milli", metrics.milli(F.col("written"), F.col("sent")))


@query(f"""WITH cv AS (SELECT conv_id % 6 + 1 AS vm, encode(string_agg(text, chr(10)) OVER (PARTITION BY conv_id ORDER BY turn)) AS c FROM conversations), cb AS (SELECT vm, sha256(c[off+1:off+{w.FIXED}]) AS digest, least({w.FIXED}, n - off) AS len
FROM (SELECT vm, c, octet_length(c)::BIGINT AS n, unnest(range(0, octet_length(c)::BIGINT, {w.FIXED})) AS off FROM cv))
SELECT (SELECT sum(len) FROM cb)::BIGINT AS written, sum(len)::BIGINT AS sent, (1000 * (SELECT sum(len) FROM cb) // sum(len))::BIGINT AS dedup_milli FROM (SELECT any_value(len) AS len FROM cb GROUP BY digest)""")
def w7_append_edit(spark, sf):
    """Append-only growth, where equal blocks do well, as appends do not shift offsets."""
    f = chunking.fixed_blocks(t.conversation_versions(spark, sf), w.FIXED).groupBy("digest").agg(F.sum("len").alias("w"), F.first("len").alias("s"))
    return f.agg(F.sum("w").alias("written"), F.sum("s").alias("sent")).withColumn("dedup_milli", metrics.milli(F.col("written"), F.col("sent")))


@query(f"""WITH src AS (SELECT conv_id * 1000 + turn AS k, c, octet_length(c)::BIGINT AS n FROM (SELECT conv_id, turn, encode(string_agg(text, chr(10)) OVER (PARTITION BY conv_id ORDER BY turn)) AS c FROM conversations)), {w.pieces('src')}
SELECT (SELECT sum(len) FROM bl)::BIGINT AS written, sum(len)::BIGINT AS sent, (1000 * (SELECT sum(len) FROM bl) // sum(len))::BIGINT AS dedup_milli FROM (SELECT any_value(len) AS len FROM bl GROUP BY digest)""")
def w7_append_edit_rabin(spark, sf):
    f = chunking.rabin_blocks(t.conversation_versions(spark, sf)).groupBy("digest").agg(F.sum("len").alias("w"), F.first("len").alias("s"))
    return f.agg(F.sum("w").alias("written"), F.sum("s").alias("sent")).withColumn("dedup_milli", metrics.milli(F.col("written"), F.col("sent")))


@query()
def w8_cache_stress(spark, sf):
    """The cluster run under caches of 10, 100 and 1000 entries and each policy, in one pass over its blocks."""
    return pipeline.cache(core._cache_blocks(spark, sf), [(cap, p) for cap in (10, 100, 1000) for p in core.POLICIES])


@query("""SELECT substr(source, 4)::BIGINT AS vm, count(*) AS reports, count(*) FILTER (quality = 0) AS quality_changes, count(*) FILTER (toxic = 1) AS toxic_changes, 0::BIGINT AS jobs FROM labels JOIN documents USING (doc_id) GROUP BY 1""")
def w11_meta_only(spark, sf):
    """Metadata-only changes: they are reported, and none puts a file on the queue."""
    d, lab = t.table(spark, sf, "documents"), t.table(spark, sf, "labels")
    n = lab.join(d.select("doc_id", F.substring("source", 4, 9).cast("long").alias("vm")), "doc_id").withColumn("op", F.lit("meta"))
    jobs = notify.content_ops(n).groupBy("vm").agg(F.count(F.lit(1)).alias("jobs"))
    return n.groupBy("vm").agg(F.count(F.lit(1)).alias("reports"), F.sum((F.col("quality") == 0).cast("long")).alias("quality_changes"), F.sum((F.col("toxic") == 1).cast("long")).alias("toxic_changes")).join(jobs, "vm", "left").withColumn("jobs", F.coalesce("jobs", F.lit(0)))
