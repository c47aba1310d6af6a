"""Queries of the core methods, baselines and measures."""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from driftledger.operators import baselines, chunking, dedup, ledger, metrics, notify, pipeline, recover, routing, snapshot
from driftledger.operators.store import once
from driftledger.plans import workloads as w
from driftledger.plans.registry import query
from driftledger.sources import tables as t

FIXED = w.FIXED
GAP_US, TICK_US, SERVICE_US = 60_000_000, 30_000_000, 40_000_000


def docs(spark, sf, n_agg=1, prefix=routing.PREFIX_BYTES):
    return routing.stable_prefix(t.versions(spark, sf), n_agg, prefix)


def fps(spark, sf, n_agg=1, profile=chunking.TEST):
    """Content-defined blocks of the documents with their aggregator."""
    return chunking.rabin_blocks(docs(spark, sf, n_agg).drop("n_bytes"), profile)


def kept(spark, sf, n_agg=1):
    """The same, written once, for what reads them several times."""
    return once(fps(spark, sf, n_agg), "fingerprints")


NT = f"WITH {w.notifs()}"
FX = f"WITH {w.content_defined(4)}"
FX1 = f"WITH {w.content_defined(1)}"
FIXED1 = f"WITH {w.fixed(1)}"

# --- notifications -----------------------------------------------------------------------


@query(f"{NT} SELECT seq, vm, path, op, ts_us, bytes FROM nt WHERE seq <= 4000 AND NOT starts_with(path::VARCHAR, '9')")
def notify_slice(spark: SparkSession, sf: str) -> DataFrame:
    return notify.take_slice(t.notifications(spark, sf), 4000, ("9",))


@query(f"""{NT} SELECT seq // 1000 AS slice_no, count(*) AS entries, count(*) FILTER (op IN ('create', 'modify')) AS content_entries, min(seq) AS first_seq, max(seq) AS last_seq
FROM nt WHERE NOT starts_with(path::VARCHAR, '9') GROUP BY 1""")
def notify_slices(spark, sf):
    """The whole log, checkpoint by checkpoint."""
    return notify.slices(t.notifications(spark, sf), 1000, ("9",)).groupBy("slice_no").agg(
        F.count(F.lit(1)).alias("entries"), F.sum(F.col("op").isin("create", "modify").cast("long")).alias("content_entries"), F.min("seq").alias("first_seq"), F.max("seq").alias("last_seq"))


_CLASS = f"""{NT}, cl AS (SELECT *, CASE op WHEN 'meta' THEN 'metadata' WHEN 'delete' THEN 'delete' ELSE 'content' END AS kind,
  unnest(CASE WHEN op = 'modify' THEN [{{'step': 0, 'action': 'delete'}}, {{'step': 1, 'action': 'create'}}] ELSE [{{'step': 0, 'action': op}}] END) AS s FROM nt),
cls AS (SELECT seq, vm, path, op, ts_us, bytes, kind, s.step AS step, s.action AS action FROM cl)"""


@query(f"{_CLASS} SELECT * FROM cls")
def notify_classify(spark, sf):
    return notify.classify(t.notifications(spark, sf))


@query(f"""{_CLASS}, {w.V}, ow AS (SELECT cls.*, (('0x' || sha256(coalesce(c[1:4096], ''::BLOB))[1:8])::BIGINT * 4) >> 32 AS own FROM cls LEFT JOIN v ON v.vm = cls.vm AND v.path = cls.path),
rp AS (SELECT *, unnest(CASE WHEN action = 'delete' THEN range(0, 4) ELSE [own] END) AS agg_id FROM ow)
SELECT agg_id, vm, seq // 1000 AS batch_id, count(*) AS n_changes, count(*) FILTER (action = 'delete') AS n_deletes, min(seq) AS first_seq, max(seq) AS last_seq,
  sha256(string_agg(seq || ':' || step || ':' || path || ':' || action, ',' ORDER BY seq, step)) AS changes_sha FROM rp GROUP BY ALL""")
def notify_reports(spark, sf):
    """The content of host v's file k is that of the document with these numbers; other files cannot be read."""
    r = notify.build_reports(notify.classify(t.notifications(spark, sf)), docs(spark, sf, 4), 4)
    line = F.transform("changes", lambda x: F.concat_ws(":", x["seq"].cast("string"), x["step"].cast("string"), x["path"].cast("string"), x["action"]))
    return r.withColumn("changes_sha", F.sha2(F.array_join(line, ","), 256)).drop("changes")


_JOBCOLS = "min(ts_us) AS enq_us, max(ts_us) AS last_us, max(seq) AS last_seq, count(*) - 1 AS n_absorbed, arg_max(bytes, seq) AS bytes"
_GAP = f"""{NT}, gp AS (SELECT *, sum(o) OVER (PARTITION BY vm, path ORDER BY ts_us, seq)::BIGINT AS job FROM (
  SELECT *, coalesce((ts_us - lag(ts_us) OVER (PARTITION BY vm, path ORDER BY ts_us, seq) > {GAP_US * 60})::INT, 1) AS o FROM ops)),
jb AS (SELECT vm, path, job, {_JOBCOLS} FROM gp GROUP BY vm, path, job)"""


@query(f"{_GAP} SELECT * FROM jb")
def coalesce_gap(spark, sf):
    return notify.coalesce_gap(notify.content_ops(t.notifications(spark, sf)), GAP_US * 60)


_TICK = f"{NT}, jb AS (SELECT vm, path, ts_us // {TICK_US * 120} AS job, {_JOBCOLS} FROM ops GROUP BY vm, path, job)"


@query(f"{_TICK} SELECT * FROM jb")
def coalesce_tick(spark, sf):
    return notify.coalesce_tick(notify.content_ops(t.notifications(spark, sf)), TICK_US * 120)


@query(f"{NT} SELECT vm, path, seq AS job, ts_us AS enq_us, ts_us AS last_us, seq AS last_seq, 0::BIGINT AS n_absorbed, bytes FROM ops")
def coalesce_none(spark, sf):
    return notify.coalesce_none(notify.content_ops(t.notifications(spark, sf)))


@query()
def coalesce_queue(spark, sf):
    return notify.coalesce_queue(notify.content_ops(t.notifications(spark, sf, t.COMPRESSION)), SERVICE_US)


@query(f"""{_TICK} SELECT o.vm, o.total, coalesce(j.processed, 0) AS processed, (1000 * o.total // j.processed)::BIGINT AS factor_milli
FROM (SELECT vm, count(*) AS total FROM ops GROUP BY vm) o LEFT JOIN (SELECT vm, count(*) AS processed FROM jb GROUP BY vm) j USING (vm)""")
def m_notifications(spark, sf):
    ops = notify.content_ops(t.notifications(spark, sf))
    return metrics.reduction(ops, notify.coalesce_tick(ops, TICK_US * 120))


# --- routing -----------------------------------------------------------------------------


@query(f"WITH {w.routed(4)} SELECT vm, path, seq, agg_id, n AS n_bytes FROM r")
def route_stable(spark, sf):
    return docs(spark, sf, 4).drop("content")


@query(f"WITH {w.routed(4, 64)} SELECT vm, path, seq, agg_id, n AS n_bytes FROM r")
def route_stable_64(spark, sf):
    return docs(spark, sf, 4, 64).drop("content")


@query(f"WITH {w.V} SELECT vm, path, seq, (('0x' || sha256(path::VARCHAR)[1:8])::BIGINT * 4) >> 32 AS agg_id FROM v")
def route_path(spark, sf):
    return routing.by_path(t.versions(spark, sf), 4).select("vm", "path", "seq", "agg_id")


@query(f"WITH {w.V} SELECT vm, path, seq, (('0x' || sha256(c)[1:8])::BIGINT * 4) >> 32 AS agg_id FROM v")
def route_fullhash(spark, sf):
    return routing.by_content(t.versions(spark, sf), 4).select("vm", "path", "seq", "agg_id")


@query(f"WITH {w.V} SELECT vm, path, seq, (('0x' || sha256(seq || 'r')[1:8])::BIGINT * 4) >> 32 AS agg_id FROM v")
def route_random(spark, sf):
    return routing.by_seq(t.versions(spark, sf), 4).select("vm", "path", "seq", "agg_id")


@query(f"{FX1} SELECT (('0x' || digest[1:8])::BIGINT * 4) >> 32 AS agg_id, count(*) AS blocks, sum(len)::BIGINT AS bytes FROM fx GROUP BY 1")
def route_digest(spark, sf):
    return routing.load(routing.by_digest(fps(spark, sf), 4))


@query(f"{FX1} SELECT 0::BIGINT AS agg_id, count(*) AS blocks, sum(len)::BIGINT AS bytes FROM fx")
def route_single(spark, sf):
    return routing.load(routing.single(fps(spark, sf)))


@query(f"{FX} SELECT agg_id, count(*) AS blocks, sum(len)::BIGINT AS bytes FROM fx GROUP BY agg_id")
def route_load(spark, sf):
    return routing.load(fps(spark, sf, 4))


def _stability_sql(edit: str, prefix: int) -> str:
    return f"""WITH {w.V}, e AS (SELECT c[1:{prefix}] AS a, ({edit})[1:{prefix}] AS b FROM v)
SELECT count(*) AS files, count(*) FILTER ((('0x' || sha256(a)[1:8])::BIGINT * 4) >> 32 <> (('0x' || sha256(b)[1:8])::BIGINT * 4) >> 32) AS moved FROM e"""


@query(_stability_sql("c || encode('##edited## ')", 64))
def route_stability(spark, sf):
    return routing.stability(docs(spark, sf, 4, 64), routing.stable_prefix(w.edited(spark, sf, "append"), 4, 64))


@query(_stability_sql("encode('##edited## ') || c", 64))
def route_stability_head(spark, sf):
    return routing.stability(docs(spark, sf, 4, 64), routing.stable_prefix(w.edited(spark, sf, "prefix"), 4, 64))


#: Aggregator 2 of 4 is silent while a fifth to three fifths of the versions are written; versions come 3 s apart, every aggregator beats at each.
FAILED, TIMEOUT_US, VERSION_US = 2, 30_000_000, 3_000_000


def _beats(spark, sf):
    seqs = t.versions(spark, sf).select("seq")
    last = seqs.agg(F.max("seq").alias("n"))
    beats = seqs.withColumn("agg_id", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(3).cast("long")))).crossJoin(F.broadcast(last))
    return beats.where(~((F.col("agg_id") == FAILED) & F.expr("seq > n div 5 AND seq < n * 3 div 5"))).select("agg_id", (F.col("seq") * VERSION_US).alias("ts_us"))


_OUT = f"""bt AS (SELECT a AS agg_id, seq * {VERSION_US} AS ts_us FROM v, range(0, 4) x(a), (SELECT max(seq) AS top FROM v) WHERE NOT (a = {FAILED} AND seq > top // 5 AND seq < top * 3 // 5)),
si AS (SELECT * FROM (SELECT agg_id, ts_us AS last_us, lead(ts_us) OVER (PARTITION BY agg_id ORDER BY ts_us) AS back_us FROM bt) WHERE back_us - last_us > {TIMEOUT_US}),
ot AS (SELECT agg_id, last_us, last_us + {TIMEOUT_US} AS found_us, back_us,
  (SELECT min(a) FROM range(0, 4) y(a) WHERE NOT EXISTS (FROM si z WHERE z.agg_id = a AND z.last_us < si.back_us AND z.back_us > si.last_us)) AS leader FROM si)"""


@query(f"WITH {w.V}, {_OUT} SELECT * FROM ot")
def failover_heartbeat(spark, sf):
    """Which aggregator fell silent, when that was found, when it was back, and who acted for it."""
    return routing.outages(_beats(spark, sf), TIMEOUT_US)


_ACT = f"""{_OUT}, ac AS (SELECT {{rows}}.*, CASE WHEN {{rows}}.seq * {VERSION_US} > last_us AND {{rows}}.seq * {VERSION_US} < back_us THEN 1 WHEN {{rows}}.seq * {VERSION_US} >= back_us THEN 2 ELSE 0 END AS epoch, leader
  FROM {{rows}} LEFT JOIN ot ON ot.agg_id = {{rows}}.agg_id),
fo AS (SELECT * EXCLUDE (leader), CASE WHEN epoch = 1 THEN leader ELSE agg_id END AS acting FROM ac)"""


def _acting(spark, sf, rows):
    return routing.failover(rows.withColumn("ts_us", F.col("seq") * VERSION_US), routing.outages(_beats(spark, sf), TIMEOUT_US))


@query(f"WITH {w.routed(4)}, {_ACT.format(rows='r')} SELECT vm, path, seq, agg_id, acting, epoch FROM fo")
def failover_routes(spark, sf):
    return _acting(spark, sf, docs(spark, sf, 4)).select("vm", "path", "seq", "agg_id", "acting", "epoch")


@query(f"""{FX}, {_ACT.format(rows='fx')}
SELECT a.sent AS sent_normal, b.sent AS sent_failover, b.blocks AS blocks_kept FROM (SELECT sum(len)::BIGINT AS sent FROM rq) a,
  (SELECT sum(len)::BIGINT AS sent, count(DISTINCT digest) AS blocks FROM (SELECT acting, digest, any_value(len) AS len FROM fo GROUP BY acting, digest)) b""")
def failover_loss(spark, sf):
    """Bytes sent without and with the outage; every block is kept."""
    f = kept(spark, sf, 4)
    acting = _acting(spark, sf, f).withColumn("agg_id", F.col("acting"))
    a = dedup.two_round(f).agg(F.sum("len").alias("sent_normal"))
    return a.crossJoin(dedup.two_round(acting).agg(F.sum("len").alias("sent_failover"), F.countDistinct("digest").alias("blocks_kept")))


# --- chunking ----------------------------------------------------------------------------

_CUTS = f"{w.V}, src AS (SELECT seq AS k, c, n FROM v), {w.cuts('src')}"
_CAPPED = f"{w.V}, src AS (SELECT seq AS k, c, n FROM v), {w.pieces('src')}"


def _blocks_sql(profile=chunking.TEST, hashed=False) -> str:
    return f"WITH {w.V}, src AS (SELECT seq AS k, c, n FROM v), {w.pieces('src', profile, hashed)} SELECT vm, path, seq, blk_no, off, len, digest FROM bl JOIN v ON v.seq = bl.k"


def _cut_rows(spark, sf):
    return chunking.candidates(t.versions(spark, sf).select("seq", "content")).select("seq", (F.col("off") + F.col("len")).alias("cut"))


@query(f"WITH {_CUTS} SELECT k AS seq, cut FROM nat")
def chunk_candidates(spark, sf):
    return _cut_rows(spark, sf)


@query(f"WITH {_CAPPED} SELECT k AS seq, off + len AS cut, off, len FROM bl")
def chunk_capped(spark, sf):
    return chunking.enforce_max(_cut_rows(spark, sf), ["seq"], 512)


@query(_blocks_sql())
def chunk_rabin(spark, sf):
    return chunking.rabin_blocks(t.versions(spark, sf).drop("n_bytes"))


@query(f"""WITH RECURSIVE {_CUTS}, ct AS (SELECT k, n, list(cut ORDER BY cut) AS cs FROM nat JOIN src USING (k) GROUP BY k, n),
st AS (SELECT k, n, cs, 0::BIGINT AS last, -1::BIGINT AS blk_no FROM ct
  UNION ALL SELECT k, n, cs, least(last + 512, list_min(list_filter(cs, lambda x: x >= last + 64 OR x = n)))::BIGINT, blk_no + 1 FROM st WHERE last < n)
SELECT k AS seq, blk_no, last AS cut FROM st WHERE blk_no >= 0""")
def chunk_minmax(spark, sf):
    return chunking.enforce_min_max(_cut_rows(spark, sf), ["seq"], 64, 512).select("seq", F.col("blk_no").cast("long").alias("blk_no"), "cut")


@query(_blocks_sql(hashed=True))
def chunk_poly(spark, sf):
    return chunking.poly_blocks(t.versions(spark, sf).drop("n_bytes"))


@query(_blocks_sql(chunking.PROD))
def chunk_prod(spark, sf):
    return chunking.rabin_blocks(t.versions(spark, sf).drop("n_bytes"), chunking.PROD)


@query(f"{FIXED1} SELECT vm, path, seq, blk_no, off, len, digest FROM fx")
def chunk_fixed(spark, sf):
    return chunking.fixed_blocks(t.versions(spark, sf).drop("n_bytes"), FIXED)


@query(f"WITH {w.V} SELECT vm, path, seq, 0::BIGINT AS blk_no, 0::BIGINT AS off, n AS len, sha256(c) AS digest FROM v WHERE n > 0")
def chunk_whole(spark, sf):
    return chunking.whole_files(t.versions(spark, sf).drop("n_bytes"))


# --- two-round transfer ------------------------------------------------------------------


@query(f"{FX} SELECT agg_id, digest, vm, path, seq, blk_no, off, len FROM rq")
def dedup_two_round(spark, sf):
    return dedup.two_round(fps(spark, sf, 4))


@query(f"""{FX}, ix AS (SELECT DISTINCT agg_id, digest FROM fx WHERE vm < 4), nw AS (SELECT * FROM fx ANTI JOIN ix USING (agg_id, digest))
SELECT agg_id, digest, arg_min(vm, ord) AS vm, arg_min(path, ord) AS path, arg_min(seq, ord) AS seq, arg_min(blk_no, ord) AS blk_no, arg_min(off, ord) AS off, arg_min(len, ord) AS len FROM nw GROUP BY ALL""")
def dedup_seeded(spark, sf):
    f = kept(spark, sf, 4)
    return dedup.two_round(f, dedup.seed_from_images(f.where("vm < 4")))


@query(f"""{FX}, fb AS (SELECT agg_id, digest, min(seq // 100) AS batch, any_value(len) AS len FROM fx GROUP BY ALL)
SELECT e.batch, e.bytes, coalesce(n.new_bytes, 0)::BIGINT AS new_bytes, coalesce(n.new_blocks, 0) AS new_blocks FROM (SELECT seq // 100 AS batch, sum(len)::BIGINT AS bytes FROM fx GROUP BY 1) e
LEFT JOIN (SELECT batch, sum(len) AS new_bytes, count(*) AS new_blocks FROM fb GROUP BY batch) n USING (batch)""")
def dedup_by_batch(spark, sf):
    return dedup.by_batch(kept(spark, sf, 4), F.expr("seq div 100"))


@query(f"""{FX1}, h AS (SELECT digest, vm, min(ord) AS mine, sum(len) AS bytes, any_value(len) AS len FROM fx GROUP BY digest, vm), f AS (SELECT *, min(mine) OVER (PARTITION BY digest) AS first FROM h)
SELECT vm, sum(CASE WHEN mine = first THEN len ELSE 0 END)::BIGINT AS first_bytes, sum(CASE WHEN mine <> first THEN len ELSE 0 END)::BIGINT AS inter_bytes, sum(bytes - len)::BIGINT AS intra_bytes FROM f GROUP BY vm""")
def dedup_origin(spark, sf):
    return dedup.origins(fps(spark, sf))


@query(f"""{FX}, p AS (SELECT *, (row_number() OVER (PARTITION BY agg_id, vm ORDER BY seq, blk_no) - 1) // 500 AS msg_no FROM rq)
SELECT agg_id, vm, msg_no, count(*) AS blocks, sum(len)::BIGINT AS bytes, sum(4 * ((len + 2) // 3))::BIGINT AS text_bytes FROM p GROUP BY ALL""")
def pack_messages(spark, sf):
    return dedup.messages(dedup.pack_messages(once(dedup.two_round(fps(spark, sf, 4)), "requests")))


@query(f"{FX} SELECT rq.agg_id, rq.digest, rq.vm, rq.len, base64(c[rq.off+1:rq.off+rq.len]) AS payload FROM rq JOIN v ON v.seq = rq.seq")
def payload_base64(spark, sf):
    v = t.versions(spark, sf)
    return dedup.payloads(dedup.two_round(fps(spark, sf, 4)), v).withColumn("payload", F.regexp_replace("payload", "\\s", ""))


def _edit_sql(edit: str) -> str:
    cut = f"sha256(x[off+1:off+{FIXED}]) AS digest, least({FIXED}, n - off) AS len"
    return f"""WITH {w.V}, b AS (SELECT DISTINCT digest FROM (SELECT {cut} FROM (SELECT c AS x, n, unnest(range(0, n, {FIXED})) AS off FROM v))),
e AS (SELECT {edit} AS x FROM v), a AS (SELECT {cut} FROM (SELECT x, octet_length(x)::BIGINT AS n, unnest(range(0, octet_length(x)::BIGINT, {FIXED})) AS off FROM e)),
nw AS (SELECT digest, any_value(len) AS len FROM a ANTI JOIN b USING (digest) GROUP BY digest)
SELECT (SELECT sum(len) FROM a)::BIGINT AS bytes, coalesce(sum(len), 0)::BIGINT AS resent_bytes, count(*) AS resent_blocks FROM nw"""


def _edit(spark, sf, where, cutter):
    return dedup.edit_cost(cutter(t.versions(spark, sf)), cutter(w.edited(spark, sf, where)))


_fixed_cut = lambda df: chunking.fixed_blocks(df, FIXED)


@query(_edit_sql("encode('##edited## ') || c"))
def edit_prefix_fixed(spark, sf):
    return _edit(spark, sf, "prefix", _fixed_cut)


@query(_edit_sql("c || encode('##edited## ')"))
def edit_append_fixed(spark, sf):
    return _edit(spark, sf, "append", _fixed_cut)


@query(_edit_sql("c[1:n//2] || encode('##edited## ') || c[n//2+1:n]"))
def edit_middle_fixed(spark, sf):
    return _edit(spark, sf, "middle", _fixed_cut)


def _edit_rabin_sql(edit: str) -> str:
    return f"""WITH {w.V}, src AS (SELECT seq AS k, c, n FROM v UNION ALL SELECT -1 - seq, x, octet_length(x)::BIGINT FROM (SELECT seq, {edit} AS x FROM v)), {w.pieces('src')},
b AS (SELECT DISTINCT digest FROM bl WHERE k >= 0), a AS (SELECT digest, len FROM bl WHERE k < 0), nw AS (SELECT digest, any_value(len) AS len FROM a ANTI JOIN b USING (digest) GROUP BY digest)
SELECT (SELECT sum(len) FROM a)::BIGINT AS bytes, coalesce(sum(len), 0)::BIGINT AS resent_bytes, count(*) AS resent_blocks FROM nw"""


@query(_edit_rabin_sql("encode('##edited## ') || c"))
def edit_prefix(spark, sf):
    return _edit(spark, sf, "prefix", chunking.rabin_blocks)


@query(_edit_rabin_sql("c[1:n//2] || encode('##edited## ') || c[n//2+1:n]"))
def edit_middle(spark, sf):
    return _edit(spark, sf, "middle", chunking.rabin_blocks)


@query(_edit_rabin_sql("c || encode('##edited## ')"))
def edit_append(spark, sf):
    return _edit(spark, sf, "append", chunking.rabin_blocks)


# --- measures on bytes -------------------------------------------------------------------

_BYHOST = """SELECT a.vm, a.written, coalesce(b.sent, 0)::BIGINT AS sent, (1000 * a.written // b.sent)::BIGINT AS dedup_milli, (1000 * (a.written - coalesce(b.sent, 0)) // a.written)::BIGINT AS saving_milli
FROM (SELECT vm, sum(len)::BIGINT AS written FROM {f} GROUP BY vm) a LEFT JOIN (SELECT vm, sum(len)::BIGINT AS sent FROM {r} GROUP BY vm) b USING (vm)"""
_ALL = """SELECT a.written, b.sent, (1000 * a.written // b.sent)::BIGINT AS dedup_milli, (1000 * (a.written - b.sent) // a.written)::BIGINT AS saving_milli
FROM (SELECT sum(len)::BIGINT AS written FROM {f}) a, (SELECT sum(len)::BIGINT AS sent FROM {r}) b"""


@query(f"{FX1} " + _BYHOST.format(f="fx", r="rq"))
def m_dedup_host(spark, sf):
    f = kept(spark, sf)
    return metrics.dedup_by_host(f, dedup.two_round(f))


@query(f"{FX} " + _ALL.format(f="fx", r="rq"))
def m_dedup_aggr(spark, sf):
    f = kept(spark, sf, 4)
    return metrics.dedup_aggregate(f, dedup.two_round(f))


@query(f"{FX1} SELECT vm, saving_milli FROM (" + _BYHOST.format(f="fx", r="rq") + ")")
def m_saving(spark, sf):
    return m_dedup_host(spark, sf).select("vm", "saving_milli")


@query(f"""{FX1}, h AS (SELECT digest, vm, sum(len) AS bytes FROM fx GROUP BY ALL), s AS (SELECT digest, count(*) AS hosts FROM h GROUP BY digest)
SELECT vm, sum(CASE WHEN hosts = 1 THEN bytes ELSE 0 END)::BIGINT AS unique_bytes, sum(CASE WHEN hosts > 1 THEN bytes ELSE 0 END)::BIGINT AS dup_bytes FROM h JOIN s USING (digest) GROUP BY vm""")
def m_unique_dup(spark, sf):
    return metrics.unique_duplicate(kept(spark, sf))


@query(f"""{FX} SELECT a.scoped, b.once, a.scoped - b.once AS loss_bytes FROM (SELECT sum(len)::BIGINT AS scoped FROM rq) a, (SELECT sum(len)::BIGINT AS once FROM (SELECT digest, any_value(len) AS len FROM fx GROUP BY digest)) b""")
def m_route_loss(spark, sf):
    return metrics.route_loss(fps(spark, sf, 4))


@query(f"""{FX1} SELECT vm, control, (1000 * written // (coalesce(sent, 0) + control))::BIGINT AS net_dedup_milli FROM (SELECT vm, sum(len)::BIGINT AS written, count(*) * 40 AS control FROM fx GROUP BY vm) a
LEFT JOIN (SELECT vm, sum(len)::BIGINT AS sent FROM rq GROUP BY vm) b USING (vm)""")
def m_control_bytes(spark, sf):
    f = kept(spark, sf)
    return metrics.control_bytes(f, dedup.two_round(f))


@query(f"""{FX} SELECT agg_id, sum(len)::BIGINT AS wan_bytes, count(*) AS blocks, (SELECT sum(len)::BIGINT FROM fx x WHERE x.agg_id = rq.agg_id) AS written FROM rq GROUP BY agg_id""")
def lan_wan_bytes(spark, sf):
    f = kept(spark, sf, 4)
    return dedup.two_round(f).groupBy("agg_id").agg(F.sum("len").alias("wan_bytes"), F.count(F.lit(1)).alias("blocks")).join(f.groupBy("agg_id").agg(F.sum("len").alias("written")), "agg_id")


@query(f"{FX} " + _ALL.format(f="fx", r="(SELECT digest, any_value(len) AS len FROM fx GROUP BY digest)"))
def m_dedup_wan(spark, sf):
    f = kept(spark, sf, 4)
    return metrics.dedup_aggregate(f, f.groupBy("digest").agg(F.first("len").alias("len")))


@query(f"{FX1} SELECT (coalesce(sum(b), 0) * 4)::BIGINT AS est_bytes, (coalesce(sum(l), 0) * 4)::BIGINT AS est_distinct_bytes FROM (SELECT digest, sum(len) AS b, any_value(len) AS l FROM fx WHERE ('0x' || digest[57:64])::BIGINT % 4 = 0 GROUP BY digest)")
def sample_dedup_estimate(spark, sf):
    return dedup.sampled_estimate(fps(spark, sf), 4)


# --- baselines ---------------------------------------------------------------------------

def _baselines(spark, sf, schemes):
    """Versions are written 1 + seq % 12 times, as in the install workload."""
    v = t.versions(spark, sf)
    writes = v.select("vm", "seq", "n_bytes", (F.col("seq") % 12 + 1).alias("writes"))
    blocks = kept(spark, sf) if len(schemes) > 1 else fps(spark, sf)
    return baselines.compare(schemes, writes, blocks, chunking.whole_files(v))


_BASE = f"""{FX1}, z AS (SELECT (SELECT sum(n * (1 + seq % 12))::BIGINT FROM v) AS total, (SELECT sum(1 + seq % 12)::BIGINT FROM v) AS hooks, (SELECT sum(len)::BIGINT FROM rq) AS once,
  (SELECT sum(len)::BIGINT FROM (SELECT any_value(len) AS len FROM fx GROUP BY vm, digest)) AS per_host, (SELECT sum(n)::BIGINT FROM (SELECT any_value(n) AS n FROM v GROUP BY c)) AS whole, (SELECT count(*) FROM v) AS files),
bs AS (SELECT 'forward' AS scheme, total AS lan_bytes, total AS wan_bytes, total AS stored_bytes, hooks, total FROM z UNION ALL SELECT 'backup_dedup', total, total, once, hooks, total FROM z
  UNION ALL SELECT 'network', total, once, once, 0, total FROM z UNION ALL SELECT 'storage', total, once, once, hooks, total FROM z UNION ALL SELECT 'whole_file', whole, whole, whole, files, total FROM z
  UNION ALL SELECT 'intra_host', per_host, per_host, per_host, files, total FROM z UNION ALL SELECT 'two_round', once, once, once, files, total FROM z)
SELECT scheme, lan_bytes, wan_bytes, stored_bytes, hooks, (1000 * (total - lan_bytes) // total)::BIGINT AS saving_milli FROM bs"""


@query(_BASE)
def baseline_matrix(spark, sf):
    """All schemes; the saving of each refers to forwarding every write."""
    return _baselines(spark, sf, list(baselines.SCHEMES))


def _one_baseline(name: str, scheme: str) -> None:
    def run(spark, sf):
        return _baselines(spark, sf, [scheme])

    run.__name__ = name
    query(f"SELECT * FROM ({_BASE}) WHERE scheme = '{scheme}'")(run)


for _name, _scheme in (("base_forward", "forward"), ("base_backup_dedup", "backup_dedup"), ("base_network", "network"), ("base_storage", "storage"), ("base_intra_host", "intra_host"), ("base_whole_file", "whole_file")):
    _one_baseline(_name, _scheme)

# --- drift record, snapshots, recovery ---------------------------------------------------


def _drift(spark, sf):
    """Hosts 4 to 19 drift from the image of hosts 0 to 3: their files are puts, every 7th version is deleted later."""
    v = t.versions(spark, sf).select("vm", "path", "seq", F.sha2("content", 256).alias("sig"))
    image = F.concat(F.lit("g"), (F.col("vm") % 4).cast("string"))
    base = v.where("vm < 4").select(image.alias("image_id"), "path", "sig")
    put = v.where("vm >= 4").select((F.col("seq") * 2).alias("seq"), "vm", image.alias("image_id"), "path", F.lit("put").alias("op"), "sig")
    gone = v.where("vm >= 4 AND seq % 7 = 0").select((F.col("seq") * 2 + 1).alias("seq"), "vm", image.alias("image_id"), "path", F.lit("delete").alias("op"), F.lit(None).cast("string").alias("sig"))
    hosts = v.where("vm >= 4").select("vm", image.alias("image_id")).distinct()
    return base, put.unionByName(gone), hosts


_DR = f"""{w.V}, sg AS (SELECT vm, path, seq, sha256(c) AS sig, 'g' || (vm % 4) AS image_id FROM v), bs AS (SELECT image_id, path, sig FROM sg WHERE vm < 4),
ch AS (SELECT seq * 2 AS seq, vm, image_id, path, 'put' AS op, sig FROM sg WHERE vm >= 4 UNION ALL SELECT seq * 2 + 1, vm, image_id, path, 'delete', NULL FROM sg WHERE vm >= 4 AND seq % 7 = 0),
la AS (SELECT * FROM ch QUALIFY row_number() OVER (PARTITION BY image_id, vm, path ORDER BY seq DESC) = 1),
cm AS (SELECT la.image_id, vm, path, op, la.sig, seq FROM la LEFT JOIN bs USING (image_id, path) WHERE (op = 'put' AND la.sig IS DISTINCT FROM bs.sig) OR (op = 'delete' AND bs.sig IS NOT NULL)),
hs AS (SELECT DISTINCT vm, image_id FROM sg WHERE vm >= 4),
fl AS (SELECT image_id, path, op, sig, list_sort(list(DISTINCT vm)) AS vms, max(seq) AS seq FROM cm GROUP BY image_id, path, op, sig),
rb AS (SELECT coalesce(i.vm, c.vm) AS vm, coalesce(i.path, c.path) AS path, coalesce(c.sig, i.sig) AS sig FROM (SELECT vm, path, sig FROM hs JOIN bs USING (image_id)) i
  FULL OUTER JOIN cm c ON i.vm = c.vm AND i.path = c.path WHERE c.op IS NULL OR c.op = 'put')"""


@query(f"WITH {_DR} SELECT image_id, vm, path, op, sig, seq FROM cm")
def ledger_compact(spark, sf):
    base, changes, _ = _drift(spark, sf)
    return ledger.compact(changes, base)


@query(f"WITH {_DR} SELECT image_id, path, op, sig, array_to_string(vms, ',') AS vms, seq FROM fl")
def ledger_flat(spark, sf):
    base, changes, _ = _drift(spark, sf)
    return ledger.flatten(ledger.compact(changes, base)).withColumn("vms", F.array_join(F.col("vms").cast("array<string>"), ","))


@query(f"WITH {_DR} SELECT image_id, vm, path, op, sig FROM cm")
def tree_edges(spark, sf):
    base, changes, _ = _drift(spark, sf)
    return ledger.tree_edges(ledger.flatten(ledger.compact(changes, base)))


@query(f"""WITH {_DR} SELECT image_id, nodes, coalesce(changes, 0) AS changes, coalesce(edges, 0)::BIGINT AS edges FROM (SELECT image_id, count(*) + 1 AS nodes FROM hs GROUP BY image_id)
LEFT JOIN (SELECT image_id, count(*) AS changes, sum(len(vms)) AS edges FROM fl GROUP BY image_id) USING (image_id)""")
def ledger_size(spark, sf):
    base, changes, hosts = _drift(spark, sf)
    return ledger.size(ledger.flatten(ledger.compact(changes, base)), hosts)


@query(f"WITH {_DR} SELECT vm, path, sig FROM rb")
def recover_full(spark, sf):
    base, changes, hosts = _drift(spark, sf)
    return recover.rebuild(hosts, base, ledger.compact(changes, base))


@query(f"WITH {_DR} SELECT vm, path, sig FROM rb")
def recover_incremental(spark, sf):
    """The record folded in two periods, then the rest on the trigger: equal to the full rebuild."""
    base, changes, hosts = _drift(spark, sf)
    image = ledger.latest(changes.where("seq < 600"))
    image = recover.merge_offline(image, ledger.latest(changes.where("seq >= 600 AND seq < 1200")))
    image = recover.merge_offline(image, ledger.latest(changes.where("seq >= 1200")))
    return recover.rebuild(hosts, base, ledger.compact(image, base))


@query(f"""WITH {_DR}, own AS (SELECT hs.vm, bs.path, bs.sig FROM hs JOIN bs USING (image_id) WHERE NOT EXISTS (FROM la WHERE la.vm = hs.vm AND la.path = bs.path)
  UNION ALL SELECT vm, path, sig FROM la WHERE op = 'put'),
ed AS (SELECT unnest(vms) AS vm, path, op, sig FROM fl), rs AS (SELECT hs.vm, bs.path, bs.sig FROM hs JOIN bs USING (image_id) WHERE NOT EXISTS (FROM ed WHERE ed.vm = hs.vm AND ed.path = bs.path)
  UNION ALL SELECT vm, path, sig FROM ed WHERE op = 'put')
SELECT coalesce(own.vm, rs.vm) AS vm, count(*) AS files, count(*) FILTER (own.sig IS DISTINCT FROM rs.sig) AS wrong FROM own FULL OUTER JOIN rs ON own.vm = rs.vm AND own.path = rs.path GROUP BY 1""")
def recover_verify(spark, sf):
    """Rebuilt from the stored form against the hosts' real last state."""
    base, changes, hosts = _drift(spark, sf)
    flat = ledger.flatten(ledger.compact(changes, base))
    rebuilt = recover.rebuild(hosts, base, ledger.tree_edges(flat))
    own = ledger.latest(changes)
    image_files = hosts.join(base, "image_id").select("vm", "path", F.col("sig").alias("base_sig"))
    real = image_files.join(own.select("vm", "path", "op", "sig"), ["vm", "path"], "full_outer").where("op IS NULL OR op = 'put'").select("vm", "path", F.coalesce("sig", "base_sig").alias("sig"))
    return recover.verify(rebuilt, real)


@query(f"{FX} SELECT vm, path, seq, sha256(c) AS sig, n AS n_bytes FROM v WHERE n > 0")
def recover_contents(spark, sf):
    """Files put together again from stored blocks."""
    v = docs(spark, sf, 4)
    f = kept(spark, sf, 4)
    block = F.substring(F.col("content"), (F.col("off") + 1).cast("int"), F.col("len").cast("int"))
    stored = dedup.two_round(f).join(v.select("vm", "path", "seq", "content"), ["vm", "path", "seq"]).select("agg_id", "digest", block.alias("block"))
    out = recover.contents(f.select("agg_id", "digest", "vm", "path", "seq", "blk_no"), stored)
    return out.select("vm", "path", "seq", "sig", F.octet_length("content").cast("long").alias("n_bytes"))


def _commits(f):
    """Blocks as they are committed: a document's blocks arrive 3 s apart from the next one's."""
    return dedup.two_round(f).withColumn("ts_us", F.col("seq") * VERSION_US)


_CI = f"{FX}, cmt AS (SELECT *, seq * 3000000 AS ts_us FROM rq), inc AS (SELECT agg_id, ts_us // 300000000 AS snap_id, count(*) AS n_rows, sum(len)::BIGINT AS bytes FROM cmt GROUP BY ALL)"


@query(f"{_CI} SELECT * FROM inc")
def snap_incremental(spark, sf):
    return snapshot.incremental(_commits(fps(spark, sf, 4)))


@query(f"{_CI} SELECT agg_id, snap_id, (sum(n_rows) OVER w)::BIGINT AS n_rows, (sum(bytes) OVER w)::BIGINT AS bytes FROM inc WINDOW w AS (PARTITION BY agg_id ORDER BY snap_id)")
def snap_full(spark, sf):
    return snapshot.full(_commits(fps(spark, sf, 4)))


@query(f"""{_CI}, av AS (SELECT DISTINCT agg_id, digest FROM cmt WHERE ts_us <= 900000000) SELECT vm, path, seq, count(*) AS n_blocks, count(av.digest) AS n_here FROM fx LEFT JOIN av USING (agg_id, digest)
GROUP BY ALL HAVING count(*) = count(av.digest)""")
def snap_consistent(spark, sf):
    f = kept(spark, sf, 4)
    return snapshot.consistent(f, _commits(f), 900_000_000)


_SHIP = f"""{_CI}, sh AS (SELECT *, (snap_id + 1) * 300000000 AS cut_us, bytes * 1000000 // {w.WAN_RATE // 8} AS cost_us FROM inc), ss AS (SELECT *, sum(cost_us) OVER (PARTITION BY agg_id ORDER BY snap_id) AS s FROM sh),
sv AS (SELECT agg_id, snap_id, bytes, cut_us, (s + max(cut_us - (s - cost_us)) OVER (PARTITION BY agg_id ORDER BY snap_id))::BIGINT AS saved_us FROM ss)"""


@query(f"{_SHIP} SELECT *, saved_us - cut_us AS lag_us FROM sv")
def m_snapshot_lag(spark, sf):
    return snapshot.shipping(snapshot.incremental(_commits(fps(spark, sf, 4))), w.WAN_RATE // 8)


#: The site fails two thirds into the log.
_SITE = f"""{_SHIP}, fa AS (SELECT max(seq) * {VERSION_US} * 2 // 3 AS fail_us FROM v), lastsnap AS (SELECT agg_id, max(snap_id) AS snap_id FROM sv, fa WHERE saved_us <= fail_us GROUP BY agg_id),
st AS (SELECT c.* FROM cmt c JOIN lastsnap l ON c.agg_id = l.agg_id AND c.ts_us // 300000000 <= l.snap_id)"""


def _site(spark, sf):
    """(fingerprints, blocks that the far site has when the site fails)."""
    f = kept(spark, sf, 4)
    commits = once(_commits(f), "commits")
    fail = t.versions(spark, sf).agg(F.expr(f"max(seq) * {VERSION_US} * 2 div 3").alias("fail_us"))
    ship = snapshot.shipping(snapshot.incremental(commits), w.WAN_RATE // 8)
    saved = ship.crossJoin(F.broadcast(fail)).where("saved_us <= fail_us").groupBy("agg_id").agg(F.max("snap_id").alias("last"))
    return f, commits.join(F.broadcast(saved), "agg_id").where(F.expr(f"ts_us div {snapshot.INTERVAL_US}") <= F.col("last")).drop("last")


@query(f"{_SITE} SELECT agg_id, count(*) AS blocks, sum(len)::BIGINT AS bytes FROM st GROUP BY agg_id")
def recover_site(spark, sf):
    """After a site failure: the index of each aggregator as the last saved snapshots give it back."""
    return _site(spark, sf)[1].groupBy("agg_id").agg(F.count(F.lit(1)).alias("blocks"), F.sum("len").alias("bytes"))


@query(f"""{_SITE}, pl AS (SELECT st.agg_id, st.digest, c[st.off+1:st.off+st.len] AS block FROM st JOIN v ON v.seq = st.seq),
wh AS (SELECT fx.vm, fx.path, fx.seq, count(*) AS n, count(pl.digest) AS here, sum(len) AS size, sha256(unhex(string_agg(hex(block), '' ORDER BY blk_no))) AS sig FROM fx LEFT JOIN pl USING (agg_id, digest) GROUP BY ALL)
SELECT wh.vm, count(*) AS files, count(*) FILTER (wh.n = here) AS rebuilt, coalesce(sum(size) FILTER (wh.n = here), 0)::BIGINT AS bytes, count(*) FILTER (wh.n = here AND sig <> sha256(c)) AS wrong
FROM wh JOIN v ON v.seq = wh.seq GROUP BY wh.vm""")
def recover_site_hosts(spark, sf):
    """Then the hosts: files all of whose blocks are there are put together again and compared with what was written."""
    f, there = _site(spark, sf)
    v = t.versions(spark, sf).select("vm", "path", "seq", "content")
    block = F.substring(F.col("content"), (F.col("off") + 1).cast("int"), F.col("len").cast("int"))
    stored = once(there.join(v, ["vm", "path", "seq"]).select("agg_id", "digest", block.alias("block")), "payload")
    known = stored.select("agg_id", "digest", F.lit(1).alias("here"))
    complete = f.join(known, ["agg_id", "digest"], "left").groupBy("vm", "path", "seq").agg(F.sum("len").alias("bytes"), (F.count("here") == F.count(F.lit(1))).alias("whole"))
    files = once(complete, "files")
    built = recover.contents(f.join(files.where("whole").select("vm", "path", "seq"), ["vm", "path", "seq"], "left_semi").select("agg_id", "digest", "vm", "path", "seq", "blk_no"), stored)
    sigs = v.select("vm", "path", "seq", F.sha2("content", 256).alias("want"))
    checked = files.join(built.select("vm", "path", "seq", "sig"), ["vm", "path", "seq"], "left").join(sigs, ["vm", "path", "seq"])
    whole = F.col("whole").cast("long")
    return checked.groupBy("vm").agg(
        F.count(F.lit(1)).alias("files"), F.sum(whole).alias("rebuilt"), F.sum(whole * F.col("bytes")).alias("bytes"),
        F.sum((F.col("whole") & ~F.col("sig").eqNullSafe(F.col("want"))).cast("long")).alias("wrong"))


@query(f"""{_SHIP}, {_ACT.format(rows='fx')}, ep AS (SELECT agg_id, digest, any_value(len) AS len, bool_or(epoch = 0) AS early, bool_or(epoch = 1) AS during, min(ord) FILTER (epoch = 1) AS first, min(ord) FILTER (epoch = 0) AS was FROM fo
  WHERE agg_id IN (SELECT agg_id FROM ot) GROUP BY agg_id, digest),
ls AS (SELECT sv.agg_id, max(snap_id) AS last FROM sv JOIN ot USING (agg_id) WHERE saved_us <= last_us GROUP BY sv.agg_id),
hd AS (SELECT agg_id AS leader, digest, min(ord) AS there FROM fo WHERE agg_id = acting GROUP BY 1, 2),
cl AS (SELECT ep.*, early AND cmt.ts_us // 300000000 <= coalesce(last, -1) AS restored, during AND (there IS NULL OR there > first) AS asked
  FROM ep JOIN ot USING (agg_id) JOIN cmt USING (agg_id, digest) LEFT JOIN ls USING (agg_id) LEFT JOIN hd ON hd.leader = ot.leader AND hd.digest = ep.digest)
SELECT agg_id, count(*) FILTER (restored) AS restored_blocks, count(*) FILTER (early AND NOT restored) AS lost_blocks, count(*) FILTER (during) AS handed_back_blocks,
  count(*) FILTER (early AND NOT restored AND NOT during) AS asked_again_blocks, coalesce(sum(len) FILTER (early AND NOT restored AND NOT during), 0)::BIGINT AS asked_again_bytes,
  coalesce(sum(len) FILTER (asked), 0)::BIGINT AS leader_bytes, coalesce(sum(len) FILTER (asked AND early), 0)::BIGINT AS duplicate_bytes,
  count(*) FILTER (NOT early AND NOT during) AS new_after_blocks, count(*) AS blocks FROM cl GROUP BY agg_id""")
def failover_recovery(spark, sf):
    """The outage from end to end: what far snapshots give back, what the leader took and hands back, what is asked for anew."""
    f = kept(spark, sf, 4)
    outage = routing.outages(_beats(spark, sf), TIMEOUT_US)
    commits = once(_commits(f), "commits")
    ship = snapshot.shipping(snapshot.incremental(commits), w.WAN_RATE // 8)
    last = ship.join(F.broadcast(outage.select("agg_id", "last_us")), "agg_id").where("saved_us <= last_us").groupBy("agg_id").agg(F.max("snap_id").alias("last"))
    saved = commits.join(F.broadcast(last), "agg_id").where(F.expr(f"ts_us div {snapshot.INTERVAL_US}") <= F.col("last"))
    return routing.failover_balance(_acting(spark, sf, f), saved)


# --- timing ------------------------------------------------------------------------------

#: Throttle shares of the sweep.
THETAS = {"none": Fraction(0), "50": Fraction(1, 2), "67": Fraction(2, 3), "75": Fraction(3, 4)}


def jobs(spark, sf, name="install"):
    return w.Work(spark, sf, name).jobs()


def timed(name="install") -> str:
    return f"WITH {w.timed(w.WORKLOADS[name][1], w.BURST[name])}, {w.ran()}"


def throttled_sql(theta: str, name="install", every=False) -> str:
    sleep = pipeline.sleep_us(THETAS[theta])
    if not sleep:
        return timed(name)
    wake, cycle = pipeline.WAKE_US, pipeline.WAKE_US + sleep
    arr = f"CASE WHEN arr_us % {cycle} >= {wake} THEN (arr_us // {cycle} + 1) * {cycle} ELSE arr_us END" if every else "arr_us"
    back = lambda u: f"CASE WHEN {u} % {wake} = 0 AND {u} > 0 THEN ({u} // {wake} - 1) * {cycle} + {wake} ELSE ({u} // {wake}) * {cycle} + {u} % {wake} END"
    return f"""WITH {w.timed(w.WORKLOADS[name][1], w.BURST[name])}, wa AS (SELECT vm, job, {arr} AS real_us, c1_us, c2_us, sent, opened FROM wj), wk AS (SELECT vm, job, real_us, (real_us // {cycle}) * {wake} + least(real_us % {cycle}, {wake}) AS arr_us, c1_us, c2_us, sent, opened FROM wa),
{w.ran('wk', 'ra')}, rn AS (SELECT vm, job, real_us AS arr_us, c1_us, c2_us, sent, opened, {back('done1_us')} AS done1_us, {back('done2_us')} AS done2_us FROM ra)"""


_RAN = ["vm", "job", "arr_us", "c1_us", "c2_us", "done1_us", "done2_us"]


@query(timed() + " SELECT vm, job, arr_us, c1_us, c2_us, done1_us, done2_us FROM rn")
def pipe_tandem(spark, sf):
    return pipeline.tandem(jobs(spark, sf)).select(*_RAN)


@query(f"WITH {w.timed(w.INSTALL, w.BURST['install'])}, {w.ran(serial=True)} SELECT vm, job, arr_us, c1_us, c2_us, done2_us FROM rn")
def pipe_serial(spark, sf):
    return pipeline.serial(jobs(spark, sf)).select("vm", "job", "arr_us", "c1_us", "c2_us", "done2_us")


def _throttle(name: str, theta: str, every: bool = False) -> None:
    def run(spark, sf):
        return pipeline.throttled(jobs(spark, sf), THETAS[theta], every_stage=every).select(*_RAN)

    run.__name__ = name
    query(throttled_sql(theta, every=every) + " SELECT vm, job, arr_us, c1_us, c2_us, done1_us, done2_us FROM rn")(run)


for _k in THETAS:
    _throttle(f"throttle_{_k}", _k)
_throttle("throttle_all", "67", True)


@query(timed() + " SELECT vm, job, arr_us, done2_us - arr_us AS lag_us FROM rn")
def m_lag_file(spark, sf):
    return metrics.lag_by_file(pipeline.tandem(jobs(spark, sf)))


LAG_CURVE = "SELECT vm, job, arr_us, (max(done2_us) OVER (PARTITION BY vm ORDER BY arr_us, job) - arr_us)::BIGINT AS lag_us FROM rn"


@query(timed() + " " + LAG_CURVE)
def m_lag_curve(spark, sf):
    return metrics.lag_curve(pipeline.tandem(jobs(spark, sf)))


LAG_SUMMARY = """, lc AS ({curve}), lr AS (SELECT *, row_number() OVER (PARTITION BY vm ORDER BY lag_us, arr_us, job) AS r, count(*) OVER (PARTITION BY vm) AS n FROM lc),
lg AS (SELECT vm, (sum(lag_us) // count(*))::BIGINT AS avg_us, max(lag_us) AS max_us, max(CASE WHEN r = (n * 50 + 99) // 100 THEN lag_us END) AS p50_us, max(CASE WHEN r = (n * 95 + 99) // 100 THEN lag_us END) AS p95_us FROM lr GROUP BY vm)"""


@query(timed() + LAG_SUMMARY.format(curve=LAG_CURVE) + " SELECT * FROM lg")
def m_lag_summary(spark, sf):
    return metrics.lag_summary(metrics.lag_curve(pipeline.tandem(jobs(spark, sf))))


STAGES = """, st AS (SELECT vm, 'observed' AS stage, arr_us AS t FROM rn UNION ALL SELECT vm, 'chunked', done1_us FROM rn UNION ALL SELECT vm, 'sent', done2_us FROM rn),
sc AS (SELECT vm, stage, t // 10000000 AS tick, count(*) AS n FROM st GROUP BY ALL) SELECT vm, stage, tick, (sum(n) OVER (PARTITION BY vm, stage ORDER BY tick))::BIGINT AS files FROM sc"""


@query(timed() + STAGES)
def m_stage_curves(spark, sf):
    return metrics.stage_curves(pipeline.tandem(jobs(spark, sf)), 10_000_000)


BUSY = " SELECT vm, sum(c1_us + c2_us)::BIGINT AS busy_us, max(done2_us) - min(arr_us) AS span_us, (1000 * sum(c1_us + c2_us) // (max(done2_us) - min(arr_us)))::BIGINT AS busy_milli FROM rn GROUP BY vm"


@query(timed() + BUSY)
def m_busy_fraction(spark, sf):
    return metrics.busy(pipeline.tandem(jobs(spark, sf)))


@query(f"""WITH {_DR}, sz AS (SELECT rb.vm, sum(n)::BIGINT AS bytes FROM rb JOIN (SELECT sha256(c) AS sig, any_value(n) AS n FROM v GROUP BY 1) USING (sig) GROUP BY rb.vm)
SELECT vm, bytes, bytes * 1000000 // 21190 AS rto_us, bytes * 1000000 // 21190 + 480000000 AS rto_wait_us FROM sz""")
def m_rto(spark, sf):
    """Time to restore a host at a given rate, without and with waiting for a snapshot in flight."""
    size = t.versions(spark, sf).select(F.sha2("content", 256).alias("sig"), "n_bytes").groupBy("sig").agg(F.first("n_bytes").alias("n"))
    sized = recover_full(spark, sf).join(size, "sig").groupBy("vm").agg(F.sum("n").alias("bytes"))
    return sized.select("vm", "bytes", F.expr("bytes * 1000000 div 21190").alias("rto_us"), F.expr("bytes * 1000000 div 21190 + 480000000").alias("rto_wait_us"))


_OCC = """, mv AS (SELECT vm, t, sum(d) AS d FROM (SELECT vm, {enter} AS t, 1 AS d FROM rn UNION ALL SELECT vm, {leave}, -1 FROM rn) GROUP BY vm, t),
oc AS (SELECT vm, sum(d) OVER (PARTITION BY vm ORDER BY t) AS held FROM mv) SELECT vm, max(held)::BIGINT AS max_held, count(*) AS moments FROM oc GROUP BY vm"""


@query(timed() + _OCC.format(enter="arr_us", leave="done1_us"))
def m_queue_len(spark, sf):
    return pipeline.occupancy(pipeline.tandem(jobs(spark, sf)), "arr_us", "done1_us")


@query(timed() + _OCC.format(enter="done1_us", leave="done2_us"))
def cache_occupancy(spark, sf):
    return pipeline.occupancy(pipeline.tandem(jobs(spark, sf)), "done1_us", "done2_us")


def _cache_blocks(spark, sf):
    """The sort run's blocks as a hand-off stream: cut at one rate, sent at another, wanted if asked for."""
    work = w.Work(spark, sf, "sort")
    asked = work.requests.select("seq", "blk_no", F.lit(True).alias("asked"))
    return work.bytes().join(asked, ["seq", "blk_no"], "left").select(
        "vm", F.col("blk_no").alias("job"), "arr_us", F.expr("len * 2").alias("c1_us"), F.expr("len * 8").alias("c2_us"), F.coalesce("asked", F.lit(False)).alias("wanted"), "digest")


POLICIES = ("block", "lru", "fifo", "random")


@query()
def cache_block(spark, sf):
    return pipeline.cache(_cache_blocks(spark, sf), [(100, "block")])


@query()
def cache_policies(spark, sf):
    return pipeline.cache(_cache_blocks(spark, sf), [(100, p) for p in (*POLICIES, "none")])


@query(f"""WITH {w.work_blocks(w.SORT)} SELECT vm, sum(len)::BIGINT AS chunk_bytes, (SELECT coalesce(sum(len), 0)::BIGINT FROM wr r WHERE r.vm = wb.vm) AS again_bytes FROM wb GROUP BY vm""")
def cache_none(spark, sf):
    """Without a cache every requested block is read from disk a second time."""
    work = w.Work(spark, sf, "sort")
    again = work.requests.groupBy("vm").agg(F.sum("len").alias("again_bytes"))
    return work.found.groupBy("vm").agg(F.sum("len").alias("chunk_bytes")).join(again, "vm", "left").select("vm", "chunk_bytes", F.coalesce("again_bytes", F.lit(0)).alias("again_bytes"))


#: What an aggregator's link takes in, bytes a second.
LINK_RATE = 500_000


def aggregator_sql(theta: str, name: str) -> str:
    """The aggregator's busy time ag over a run, from SQL with rn, wb and wr."""
    return throttled_sql(theta, name) + f""", ag AS (SELECT (SELECT count(DISTINCT vm) FROM wb) AS agents, (SELECT coalesce(sum(len), 0)::BIGINT FROM wr) AS bytes, (SELECT count(*) * 40 FROM wr) AS index_bytes,
  (SELECT max(done2_us) - min(arr_us) FROM rn) AS span_us, ((SELECT count(*) FROM wb) * {w.LOOKUP_US} + (SELECT coalesce(sum(len), 0)::BIGINT FROM wr) * 1000000 // {w.INTAKE_RATE})::BIGINT AS busy_us)"""


def aggregator(work: "w.Work", ran: DataFrame) -> DataFrame:
    span = ran.agg((F.max("done2_us") - F.min("arr_us")).alias("span_us"))
    return metrics.aggregator_load(work.found, work.requests, span, w.LOOKUP_US, w.INTAKE_RATE)


_CAPACITY = "SELECT '{k}' AS theta, agents, busy_us, span_us, (1000 * busy_us // span_us)::BIGINT AS busy_milli, (agents * span_us // busy_us)::BIGINT AS agents_by_cpu, (agents * span_us * {link} // (bytes * 1000000::HUGEINT))::BIGINT AS agents_by_link"


@query(" UNION ALL ".join(f"(SELECT * FROM ({aggregator_sql(k, 'sort')} {_CAPACITY.format(k=k, link=LINK_RATE)} FROM ag))" for k in ("none", "67")))
def agg_capacity(spark, sf):
    """Agents one aggregator can serve, by its processor and by its link, without throttle and with the default one: a throttled run takes longer, so more agents share the aggregator."""
    work = w.Work(spark, sf, "sort")
    jobs_, out = once(work.jobs(), "jobs"), None
    for k in ("none", "67"):
        one = aggregator(work, pipeline.throttled(jobs_, THETAS[k])).select(
            F.lit(k).alias("theta"), "agents", "busy_us", "span_us", "busy_milli", F.expr("agents * span_us div busy_us").alias("agents_by_cpu"),
            F.expr(f"cast(cast(agents as decimal(20,0)) * span_us * {LINK_RATE} div (cast(bytes as decimal(20,0)) * 1000000) as bigint)").alias("agents_by_link"))
        out = one if out is None else out.unionByName(one)
    return out


def app_intervals(spark, sf):
    """Runs of the day's application on each host, from the files that ``lineitem`` gives it: first write to last, until the failure."""
    writes = w.day_runs_files(spark, sf).where(F.col("arr_us") < w.DAY_US)
    return writes.groupBy("vm", F.col("r").alias("run")).agg(F.min("arr_us").alias("from_us"), F.max("arr_us").alias("to_us"))


APP = f"WITH {w.DAY_WRITES}, ap AS (SELECT vm, r AS run, min(arr_us) AS from_us, max(arr_us) AS to_us FROM wc2 WHERE arr_us < {w.DAY_US} GROUP BY vm, r)"


@query(f"""{APP} SELECT vm, sum(to_us - from_us)::BIGINT AS busy_us, max(to_us) - min(from_us) AS span_us, (1000 * sum(to_us - from_us) // (max(to_us) - min(from_us)))::BIGINT AS busy_milli FROM ap GROUP BY vm""")
def m_busy_gantt(spark, sf):
    """Share of the day that the application writes (its runs do not overlap)."""
    return metrics.busy_share(app_intervals(spark, sf))


_EVENT_RUNS = f"{NT}, ap AS (SELECT vm, ts_us AS from_us, ts_us + bytes * 10000 AS to_us FROM nt WHERE op = 'create')"


@query(f"""{_EVENT_RUNS}, gn AS (SELECT vm, from_us, to_us, greatest(0, to_us - greatest(from_us, coalesce(max(to_us) OVER (PARTITION BY vm ORDER BY from_us, to_us ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), from_us))) AS gain FROM ap)
SELECT vm, sum(gain)::BIGINT AS busy_us, max(to_us) - min(from_us) AS span_us, (1000 * sum(gain) // (max(to_us) - min(from_us)))::BIGINT AS busy_milli FROM gn GROUP BY vm""")
def m_busy_overlapping(spark, sf):
    """The same measure on intervals that overlap: each creation in ``events`` runs for 10 ms a byte."""
    runs = t.notifications(spark, sf).where("op = 'create'").select("vm", F.col("ts_us").alias("from_us"), (F.col("ts_us") + F.col("bytes") * 10_000).alias("to_us"))
    return metrics.busy_share(runs)
