"""Streaming queries, each run over what is there and compared with its batch form."""

from __future__ import annotations

from pyspark.sql import functions as F

from driftledger.plans import core
from driftledger.plans.registry import query
from driftledger.sources import tables as t
from driftledger.streaming import flows

NT = core.NT
PIECES = 4
#: The pieces that a row comes in, of which there are so many.
_PIECE = f"pc AS (SELECT *, (ts_us - min(ts_us) OVER ()) * {PIECES} // (max(ts_us) OVER () - min(ts_us) OVER () + 1) AS piece FROM nt)"


def _log(spark, sf, closed=False):
    return flows.Arrivals(flows.pieces(spark, sf, PIECES), closed)


def _closed(spark, sf, build):
    """All rows of a streaming result over a log that ends."""
    log = _log(spark, sf, True)
    return log.rows(build(log.stream))


@query(f"{NT} SELECT vm, path, (ts_us // 3600000000) * 3600000000 AS tick_us, count(*) AS n, max(seq) AS last_seq FROM ops GROUP BY ALL")
def stream_coalesce(spark, sf):
    return _closed(spark, sf, flows.ticks)


@query(f"""{NT}, g AS (SELECT *, sum(o) OVER (PARTITION BY vm, path ORDER BY ts_us, seq) AS job FROM (SELECT *, coalesce((ts_us - lag(ts_us) OVER (PARTITION BY vm, path ORDER BY ts_us, seq) > 3600000000)::INT, 1) AS o FROM ops))
SELECT vm, path, count(*) AS n, max(seq) AS last_seq FROM g GROUP BY vm, path, job""")
def stream_session(spark, sf):
    return _closed(spark, sf, flows.sessions)


@query(f"{NT} SELECT (ts_us // 300000000) * 300000000 AS start_us, count(*) AS n_rows, sum(bytes)::BIGINT AS bytes FROM nt GROUP BY 1")
def stream_snapshot(spark, sf):
    return _closed(spark, sf, flows.snapshots)


@query(f"{NT}, s AS (SELECT unnest([0, 1, 2, 3]) AS k) SELECT ((ts_us // 900000000) - k) * 900000000 AS start_us, count(*) AS n, sum(bytes)::BIGINT AS bytes FROM nt, s GROUP BY 1")
def stream_sliding(spark, sf):
    return _closed(spark, sf, flows.sliding)


@query(f"{NT} SELECT DISTINCT vm, path FROM nt")
def stream_first_seen(spark, sf):
    log = _log(spark, sf)
    return log.rows(flows.first_seen(log.stream))


@query(f"{NT} SELECT DISTINCT vm, path FROM nt")
def stream_dedup(spark, sf):
    return flows.index_by_batch(_log(spark, sf))


@query(f"""WITH RECURSIVE {NT.removeprefix('WITH ')}, st AS (SELECT vm, path, min(ts_us) AS ts FROM ops GROUP BY vm, path
  UNION ALL SELECT st.vm, st.path, min(o.ts_us) FROM st JOIN ops o ON o.vm = st.vm AND o.path = st.path AND o.ts_us > st.ts + {core.SERVICE_US * 60} GROUP BY st.vm, st.path)
SELECT st.vm, st.path, arg_min(o.seq, o.ts_us::HUGEINT * 1000000000000 + o.seq) AS first_seq, arg_max(o.seq, o.ts_us::HUGEINT * 1000000000000 + o.seq) AS last_seq, count(*) - 1 AS n_absorbed
FROM st JOIN ops o ON o.vm = st.vm AND o.path = st.path AND o.ts_us >= st.ts AND o.ts_us <= st.ts + {core.SERVICE_US * 60} GROUP BY st.vm, st.path, st.ts""")
def stream_pending(spark, sf):
    return _closed(spark, sf, lambda stream: flows.pending_jobs(stream, core.SERVICE_US * 60))


@query(f"{NT} SELECT a.vm, a.path, a.seq AS seq_a, b.seq AS seq_b FROM nt a JOIN nt b ON a.op = 'create' AND b.op = 'delete' AND a.vm = b.vm AND a.path = b.path AND b.ts_us >= a.ts_us AND b.ts_us <= a.ts_us + 21600000000")
def stream_join(spark, sf):
    log = _log(spark, sf)
    return log.rows(flows.lag_join(log.stream, log.stream))


@query(f"{NT} SELECT seq, 'vm-' || vm AS name, op FROM nt WHERE op <> 'meta'")
def stream_static(spark, sf):
    hosts, log = t.hosts6(spark).select("vm", "name"), _log(spark, sf)
    return log.rows(log.stream.where("op <> 'meta'").join(F.broadcast(hosts), "vm").select("seq", "name", "op"))


@query(f"""{NT}, {_PIECE}, up AS (SELECT k, vm AS agg_id, max(ts_us) AS last_us FROM pc, range(0, {PIECES}) x(k) WHERE piece <= k GROUP BY k, vm), ed AS (SELECT k, max(last_us) AS newest FROM up GROUP BY k)
SELECT DISTINCT agg_id, last_us FROM up JOIN ed USING (k) WHERE last_us // 1000 + 60000 < newest // 1000 - 60000""")
def stream_heartbeat(spark, sf):
    """Hosts as aggregators, their notifications as beats: those found silent for a minute when a piece of the log is in."""
    log = _log(spark, sf)
    return log.rows(flows.heartbeats(log.stream, 60_000))


@query(f"""{NT}, {_PIECE}, ar AS (SELECT *, piece + (seq % 20 = 7)::INT AS k FROM pc), nw AS (SELECT k, max(ts_us) AS newest FROM ar GROUP BY k),
bf AS (SELECT a.k, max(b.newest) AS newest FROM nw a LEFT JOIN nw b ON b.k < a.k GROUP BY a.k)
SELECT count(*) FILTER (NOT l) AS in_time, count(*) FILTER (l) AS late FROM (SELECT coalesce(ts_us < newest - 3600000000, false) AS l FROM ar JOIN bf USING (k))""")
def stream_late(spark, sf):
    """Every twentieth entry comes a piece behind; what is then more than an hour older than the newest goes aside."""
    in_time, late = flows.split_late(flows.Arrivals(flows.pieces(spark, sf, PIECES, 20)), 3_600_000_000)
    return in_time.agg(F.count(F.lit(1)).alias("in_time")).crossJoin(late.agg(F.count(F.lit(1)).alias("late")))
