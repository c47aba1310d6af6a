"""Relational operators, sources and functions that a user of the methods needs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from driftledger.functions import sqlfn
from driftledger.operators import dedup, routing
from driftledger.operators.segments import read_segments
from driftledger.operators.store import new_folder, once
from driftledger.plans import core
from driftledger.plans import workloads as w
from driftledger.plans.registry import query
from driftledger.sources import logs
from driftledger.sources import tables as t

NT, FX, FX1 = core.NT, core.FX, core.FX1


# --- filters, projections, joins -----------------------------------------------------------


@query(f"{NT} SELECT seq, vm, path, op FROM nt WHERE op IN ('create', 'modify') AND vm BETWEEN 2 AND 5 AND regexp_matches(path::VARCHAR, '^[1-6]') AND bytes >= 10000")
def op_filter_paths(spark: SparkSession, sf: str) -> DataFrame:
    n = t.notifications(spark, sf)
    return n.where(F.col("op").isin("create", "modify") & F.col("vm").between(2, 5) & F.col("path").cast("string").rlike("^[1-6]") & (F.col("bytes") >= 10000)).select("seq", "vm", "path", "op")


@query(f"{NT} SELECT DISTINCT vm, path, 'vm-' || vm || '/' || path AS full_path, bytes // 1024 AS kib FROM nt")
def op_project(spark, sf):
    return t.notifications(spark, sf).select("vm", "path", F.concat(F.lit("vm-"), F.col("vm").cast("string"), F.lit("/"), F.col("path").cast("string")).alias("full_path"), F.expr("bytes div 1024").alias("kib")).distinct()


@query(f"{NT} SELECT seq, vm, 'vm-' || vm AS name, 'g' || (vm % 4) AS image_id, op FROM nt")
def join_broadcast_hosts(spark, sf):
    """The host table has six rows, hence the broadcast."""
    return t.notifications(spark, sf).join(F.broadcast(t.hosts6(spark)), "vm").select("seq", "vm", "name", "image_id", "op")


@query(f"{FX} SELECT fx.vm, fx.path, fx.seq, fx.blk_no, rq.seq AS holder_seq, rq.off AS holder_off FROM fx JOIN rq USING (agg_id, digest)")
def join_payload(spark, sf):
    """Recipe with stored blocks, on (aggregator, digest), as a sort-merge join: both sides grow with the data."""
    f = core.kept(spark, sf, 4)
    stored = dedup.two_round(f).select("agg_id", "digest", F.col("seq").alias("holder_seq"), F.col("off").alias("holder_off"))
    return f.join(stored.hint("merge"), ["agg_id", "digest"]).select("vm", "path", "seq", "blk_no", "holder_seq", "holder_off")


_IX = "ix AS (SELECT DISTINCT agg_id, digest FROM fx WHERE vm < 4)"


@query(f"{FX}, {_IX} SELECT vm, count(*) AS known FROM fx JOIN ix USING (agg_id, digest) GROUP BY vm")
def join_index(spark, sf):
    f = core.kept(spark, sf, 4)
    return f.join(dedup.seed_from_images(f.where("vm < 4")).hint("shuffle_hash"), ["agg_id", "digest"]).groupBy("vm").agg(F.count(F.lit(1)).alias("known"))


@query(f"{FX}, {_IX} SELECT vm, path, seq, blk_no FROM fx ANTI JOIN ix USING (agg_id, digest)")
def join_anti_unseen(spark, sf):
    f = core.kept(spark, sf, 4)
    return f.join(dedup.seed_from_images(f.where("vm < 4")), ["agg_id", "digest"], "left_anti").select("vm", "path", "seq", "blk_no")


@query(f"{FX}, {_IX} SELECT vm, path, seq, blk_no FROM fx SEMI JOIN ix USING (agg_id, digest)")
def join_semi_known(spark, sf):
    f = core.kept(spark, sf, 4)
    return f.join(dedup.seed_from_images(f.where("vm < 4")), ["agg_id", "digest"], "left_semi").select("vm", "path", "seq", "blk_no")


@query(f"""WITH {w.V}, a AS (SELECT path, sha256(c) AS sig FROM v WHERE vm = 1), b AS (SELECT path, sha256(c) AS sig FROM v WHERE vm = 5)
SELECT coalesce(a.path, b.path) AS path, CASE WHEN a.sig IS NULL THEN 'added' WHEN b.sig IS NULL THEN 'removed' WHEN a.sig = b.sig THEN 'same' ELSE 'changed' END AS state FROM a FULL OUTER JOIN b ON a.path = b.path""")
def join_drift_diff(spark, sf):
    """Base image against a host of that image."""
    v = t.versions(spark, sf).select("vm", "path", F.sha2("content", 256).alias("sig"))
    a, b = v.where("vm = 1").select("path", F.col("sig").alias("a")), v.where("vm = 5").select("path", F.col("sig").alias("b"))
    state = F.when(F.col("a").isNull(), "added").when(F.col("b").isNull(), "removed").when(F.col("a").eqNullSafe(F.col("b")), "same").otherwise("changed")
    return a.join(b, "path", "full_outer").select("path", state.alias("state"))


@query(f"WITH {w.V}, p AS (SELECT seq, ('0x' || sha256(c[1:4096])[1:8])::BIGINT AS pos FROM v), g AS (SELECT k AS agg_id, k * 1073741824 AS lo, (k + 1) * 1073741824 AS hi FROM range(4) t(k)) SELECT seq, agg_id FROM p JOIN g ON pos >= lo AND pos < hi")
def join_range_route(spark, sf):
    """Ownership by a range table. Ranges are put into equal cells, so the join has a key and no nested loop."""
    cell = 1 << 28
    ranges = spark.range(4).select(F.col("id").alias("agg_id"), (F.col("id") * (1 << 30)).alias("lo"), ((F.col("id") + 1) * (1 << 30)).alias("hi"))
    cells = ranges.withColumn("cell", F.explode(F.sequence(F.expr(f"lo div {cell}"), F.expr(f"(hi - 1) div {cell}"))))
    pos = t.versions(spark, sf).select("seq", routing.position(F.substring("content", 1, 4096)).alias("pos")).withColumn("cell", F.expr(f"pos div {cell}"))
    return pos.join(F.broadcast(cells), "cell").where("pos >= lo AND pos < hi").select("seq", "agg_id")


@query(f"""{NT}, s AS (SELECT ts_us, seq FROM nt WHERE op = 'create') SELECT n.seq, n.ts_us, (SELECT max(s.ts_us) FROM s WHERE s.ts_us <= n.ts_us) AS snap_us FROM nt n WHERE n.op = 'delete'""")
def join_asof_snapshot(spark, sf):
    """The last earlier event of one kind for each of another: one sort by day, and what each day hands on."""
    n = t.notifications(spark, sf).where("op IN ('create', 'delete')").withColumn("day", F.expr("ts_us div 86400000000"))
    inside = Window.partitionBy("day").orderBy("ts_us", "seq").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    own = F.last(F.when(F.col("op") == "create", F.col("ts_us")), ignorenulls=True).over(inside)
    days = n.groupBy("day").agg(F.max(F.when(F.col("op") == "create", F.col("ts_us"))).alias("m"))
    earlier = Window.orderBy("day").rowsBetween(Window.unboundedPreceding, -1)
    carried = days.select("day", F.max("m").over(earlier).alias("carry"))
    return n.withColumn("own", own).join(F.broadcast(carried), "day").where("op = 'delete'").select("seq", "ts_us", F.coalesce("own", "carry").alias("snap_us"))


@query(f"{NT} SELECT a.seq AS first_seq, b.seq AS next_seq, a.vm, a.path FROM nt a JOIN nt b ON a.vm = b.vm AND a.path = b.path AND b.ts_us > a.ts_us AND b.ts_us <= a.ts_us + 7200000000")
def join_interval(spark, sf):
    """Pairs of changes of a file within two hours; each row meets only its own and the next interval's rows."""
    n = t.notifications(spark, sf).select("seq", "vm", "path", "ts_us")
    a = n.withColumn("cell", F.explode(F.array(F.expr("ts_us div 7200000000"), F.expr("ts_us div 7200000000 + 1"))))
    b = n.select(F.col("seq").alias("next_seq"), "vm", "path", F.col("ts_us").alias("next_us"), F.expr("ts_us div 7200000000").alias("cell"))
    return a.join(b, ["vm", "path", "cell"]).where("next_us > ts_us AND next_us <= ts_us + 7200000000").select(F.col("seq").alias("first_seq"), "next_seq", "vm", "path")


@query(f"""{FX1}, h AS (SELECT DISTINCT vm, digest, len FROM fx), s AS (SELECT vm, sum(len)::BIGINT AS size FROM h GROUP BY vm),
p AS (SELECT a.vm AS vm_a, b.vm AS vm_b, sum(a.len)::BIGINT AS shared FROM h a JOIN h b ON a.digest = b.digest AND a.vm < b.vm GROUP BY ALL)
SELECT vm_a, vm_b, shared, (1000 * shared // (x.size + y.size - shared))::BIGINT AS jaccard_milli, (1000 * shared // least(x.size, y.size))::BIGINT AS containment_milli FROM p JOIN s x ON x.vm = vm_a JOIN s y ON y.vm = vm_b""")
def sim_host_pairs(spark, sf):
    """Shared bytes of pairs of hosts. A digest's hosts are at most the hosts there are, so pairs stay bounded."""
    h = once(core.fps(spark, sf).select("vm", "digest", "len").distinct(), "held")
    size = h.groupBy("vm").agg(F.sum("len").alias("size"))
    held = h.groupBy("digest").agg(F.array_sort(F.collect_set("vm")).alias("vms"), F.first("len").alias("len")).where(F.size("vms") > 1)
    # hosts of one digest set are counted once for each distinct set, not for each block
    sets = held.groupBy("vms").agg(F.sum("len").alias("len"))
    pairs = sets.select("vms", "len", F.posexplode("vms").alias("i", "vm_a")).select("vm_a", "len", F.explode(F.expr("slice(vms, i + 2, size(vms))")).alias("vm_b"))
    both = pairs.groupBy("vm_a", "vm_b").agg(F.sum("len").alias("shared"))
    a, b = (size.select(F.col("vm").alias(x), F.col("size").alias(y)) for x, y in (("vm_a", "sa"), ("vm_b", "sb")))
    return both.join(F.broadcast(a), "vm_a").join(F.broadcast(b), "vm_b").select("vm_a", "vm_b", "shared", F.expr("1000 * shared div (sa + sb - shared)").alias("jaccard_milli"), F.expr("1000 * shared div least(sa, sb)").alias("containment_milli"))


# --- aggregation ---------------------------------------------------------------------------


@query(f"{NT} SELECT vm, op, count(*) AS n, sum(bytes)::BIGINT AS bytes, min(ts_us) AS first_us, max(ts_us) AS last_us FROM nt GROUP BY vm, op")
def agg_host_bytes(spark, sf):
    return t.notifications(spark, sf).groupBy("vm", "op").agg(F.count(F.lit(1)).alias("n"), F.sum("bytes").alias("bytes"), F.min("ts_us").alias("first_us"), F.max("ts_us").alias("last_us"))


@query(f"{FX1} SELECT vm, count(DISTINCT digest) AS blocks FROM fx GROUP BY vm")
def agg_distinct_blocks(spark, sf):
    return core.fps(spark, sf).groupBy("vm").agg(F.countDistinct("digest").alias("blocks"))


@query()
def agg_approx_blocks(spark, sf):
    """Sketches by host, merged: distinct blocks overall within the sketch's error."""
    by_host = core.fps(spark, sf).groupBy("vm").agg(F.hll_sketch_agg("digest").alias("s"), F.approx_count_distinct("digest", 0.02).alias("approx_blocks"))
    return by_host.agg(F.hll_sketch_estimate(F.hll_union_agg("s")).alias("all_blocks"), F.sum("approx_blocks").alias("sum_blocks"))


@query(core.timed() + core.LAG_SUMMARY.format(curve=core.LAG_CURVE) + " SELECT vm, p50_us, p95_us FROM lg")
def agg_lag_pctl(spark, sf):
    return core.m_lag_summary(spark, sf).select("vm", "p50_us", "p95_us")


def _cells(spark, sf):
    return core.fps(spark, sf, 4).withColumn("part", F.col("path") % 3)


_SUMS = lambda: (F.sum("len").alias("bytes"), F.grouping_id().cast("long").alias("level"))
_GB = f"{FX}, c AS (SELECT agg_id, vm, path % 3 AS part, len FROM fx) SELECT agg_id, vm, part, sum(len)::BIGINT AS bytes, grouping_id(agg_id, vm, part)::BIGINT AS level FROM c GROUP BY "


@query(_GB + "ROLLUP (agg_id, vm, part)")
def agg_rollup(spark, sf):
    return _cells(spark, sf).rollup("agg_id", "vm", "part").agg(*_SUMS())


@query(_GB + "CUBE (agg_id, vm, part)")
def agg_cube(spark, sf):
    return _cells(spark, sf).cube("agg_id", "vm", "part").agg(*_SUMS())


@query(_GB + "GROUPING SETS ((agg_id, vm), (part), ())")
def agg_gsets(spark, sf):
    c = [F.col(x) for x in ("agg_id", "vm", "part")]
    return _cells(spark, sf).groupingSets([[c[0], c[1]], [c[2]], []], *c).agg(*_SUMS())


# --- windows, top-k, sets --------------------------------------------------------------------


@query(f"{NT} SELECT seq, vm, rank() OVER w AS rk, dense_rank() OVER w AS drk, ntile(4) OVER (PARTITION BY vm ORDER BY bytes DESC, seq) AS quarter FROM nt WINDOW w AS (PARTITION BY vm ORDER BY bytes DESC)")
def win_rank(spark, sf):
    by, tied = Window.partitionBy("vm").orderBy(F.col("bytes").desc()), Window.partitionBy("vm").orderBy(F.col("bytes").desc(), "seq")
    return t.notifications(spark, sf).select("seq", "vm", F.rank().over(by).cast("long").alias("rk"), F.dense_rank().over(by).cast("long").alias("drk"), F.ntile(4).over(tied).cast("long").alias("quarter"))


@query(f"{NT} SELECT seq, ts_us - lag(ts_us) OVER w AS since_us, lead(op) OVER w AS next_op, first_value(seq) OVER w AS first_seq FROM nt WINDOW w AS (PARTITION BY vm, path ORDER BY ts_us, seq)")
def win_lag(spark, sf):
    by = Window.partitionBy("vm", "path").orderBy("ts_us", "seq")
    return t.notifications(spark, sf).select("seq", (F.col("ts_us") - F.lag("ts_us").over(by)).alias("since_us"), F.lead("op").over(by).alias("next_op"), F.first("seq").over(by).alias("first_seq"))


@query(f"{NT} SELECT seq, (sum(bytes) OVER w)::BIGINT AS bytes_so_far, max(bytes) OVER (PARTITION BY vm ORDER BY ts_us, seq ROWS BETWEEN 9 PRECEDING AND CURRENT ROW) AS recent_max FROM nt WINDOW w AS (PARTITION BY vm ORDER BY ts_us, seq)")
def win_running(spark, sf):
    by = Window.partitionBy("vm").orderBy("ts_us", "seq")
    return t.notifications(spark, sf).select("seq", F.sum("bytes").over(by.rowsBetween(Window.unboundedPreceding, 0)).alias("bytes_so_far"), F.max("bytes").over(by.rowsBetween(-9, 0)).alias("recent_max"))


@query(f"{NT} SELECT seq, count(*) OVER w AS n, (sum(bytes) OVER w)::BIGINT AS bytes FROM nt WINDOW w AS (PARTITION BY vm ORDER BY ts_us RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW)")
def win_range_5min(spark, sf):
    """Changes of a host in the hour before each (5 minutes hold hardly one in these tables)."""
    by = Window.partitionBy("vm").orderBy("ts_us").rangeBetween(-3_600_000_000, 0)
    return t.notifications(spark, sf).select("seq", F.count(F.lit(1)).over(by).alias("n"), F.sum("bytes").over(by).alias("bytes"))


@query(f"{FX1} SELECT digest, count(*) AS copies, any_value(len) AS len FROM fx GROUP BY digest ORDER BY copies DESC, digest LIMIT 20")
def top_blocks(spark, sf):
    return core.fps(spark, sf).groupBy("digest").agg(F.count(F.lit(1)).alias("copies"), F.first("len").alias("len")).orderBy(F.col("copies").desc(), "digest").limit(20)


@query(f"WITH {w.V} SELECT vm, path, n AS n_bytes, rk FROM (SELECT *, row_number() OVER (PARTITION BY vm ORDER BY n DESC, path) AS rk FROM v) WHERE rk <= 3")
def top_k_per_host(spark, sf):
    by = Window.partitionBy("vm").orderBy(F.col("n_bytes").desc(), "path")
    return t.versions(spark, sf).select("vm", "path", "n_bytes").withColumn("rk", F.row_number().over(by).cast("long")).where("rk <= 3")


def _digests(spark, sf, vm):
    return core.fps(spark, sf).where(F.col("vm") == vm).select("digest")


@query(f"{FX1} SELECT digest FROM fx WHERE vm = 1 INTERSECT SELECT digest FROM fx WHERE vm = 5")
def set_intersect(spark, sf):
    return _digests(spark, sf, 1).intersect(_digests(spark, sf, 5))


@query(f"{FX1} SELECT digest FROM fx WHERE vm = 5 EXCEPT SELECT digest FROM fx WHERE vm = 1")
def set_except(spark, sf):
    return _digests(spark, sf, 5).subtract(_digests(spark, sf, 1))


@query(f"{FX1} SELECT digest FROM fx WHERE vm = 1 UNION ALL SELECT digest FROM fx WHERE vm = 5")
def set_union(spark, sf):
    return _digests(spark, sf, 1).unionByName(_digests(spark, sf, 5))


@query(f"{FX1} SELECT digest FROM fx WHERE vm = 5 EXCEPT ALL SELECT digest FROM fx WHERE vm = 1")
def set_except_all(spark, sf):
    return _digests(spark, sf, 5).exceptAll(_digests(spark, sf, 1))


@query(f"{NT} SELECT DISTINCT vm, path, op FROM nt")
def op_drop_dups(spark, sf):
    return t.notifications(spark, sf).select("vm", "path", "op").dropDuplicates(["vm", "path", "op"])


# --- scalar functions -------------------------------------------------------------------------


@query(f"""SELECT page_id, split_part(split_part(url, '://', 2), '/', 1) AS host, lower(regexp_extract(url, '^[A-Za-z]+')) AS scheme, lpad(page_id::VARCHAR, 8, '0') AS padded,
  concat_ws('/', 'x', page_id::VARCHAR) AS joined, starts_with(url, 'https') AS secure, base64(encode(url)) AS b64, md5(url) AS md5, hex(encode(url)) AS hx FROM pages""")
def fn_string(spark, sf):
    p, url = t.table(spark, sf, "pages"), F.col("url")
    return p.select("page_id", F.split_part(F.split_part(url, F.lit("://"), F.lit(2)), F.lit("/"), F.lit(1)).alias("host"), F.lower(F.regexp_extract(url, "^[A-Za-z]+", 0)).alias("scheme"), F.lpad(F.col("page_id").cast("string"), 8, "0").alias("padded"),
                    F.concat_ws("/", F.lit("x"), F.col("page_id").cast("string")).alias("joined"), F.startswith(url, F.lit("https")).alias("secure"), F.regexp_replace(F.base64(F.encode(url, "UTF-8")), "\\s", "").alias("b64"), F.md5(F.encode(url, "UTF-8")).alias("md5"), F.hex(F.encode(url, "UTF-8")).alias("hx"))


@query(f"{NT} SELECT seq, bytes >> 3 AS shifted, bytes & 255 AS low, xor(bytes, seq) AS mixed, ((seq - 7) % 5 + 5) % 5 AS pm, greatest(bytes, seq) AS hi, least(bytes, seq) AS lo, ceil(bytes / 1000.0)::BIGINT AS k, floor(ln(bytes + 1) * 1000)::BIGINT AS ln_milli FROM nt")
def fn_math(spark, sf):
    b, s = F.col("bytes"), F.col("seq")
    return t.notifications(spark, sf).select("seq", F.shiftright(b, 3).alias("shifted"), b.bitwiseAND(255).alias("low"), b.bitwiseXOR(s).alias("mixed"), F.pmod(s - 7, F.lit(5).cast("long")).alias("pm"), F.greatest(b, s).alias("hi"), F.least(b, s).alias("lo"), F.ceil(b / 1000.0).cast("long").alias("k"), F.floor(F.ln(b + 1) * 1000).cast("long").alias("ln_milli"))


@query("SELECT event_id, epoch_us(ts) AS us, epoch_us(date_trunc('hour', ts)) AS hour_us, epoch_us(ts) // 300000000 AS tick, extract(hour FROM ts)::INT AS h, epoch_us(ts + INTERVAL 5 MINUTE) AS later_us FROM events")
def fn_date(spark, sf):
    e, ts = t.table(spark, sf, "events"), F.col("ts")
    return e.select("event_id", t.micros(ts).alias("us"), t.micros(F.date_trunc("hour", ts).cast("timestamp_ntz")).alias("hour_us"), F.expr("timestampdiff(MICROSECOND, TIMESTAMP_NTZ '1970-01-01 00:00:00', ts) div 300000000").alias("tick"), F.hour(ts).alias("h"), t.micros(ts + F.expr("INTERVAL 5 MINUTES")).alias("later_us"))


@query(f"""{FX1}, a AS (SELECT vm, path, list(len ORDER BY blk_no) AS l FROM fx GROUP BY ALL) SELECT vm, path, len(l)::INT AS n, list_sum(l)::BIGINT AS total, array_to_string(l[1:3], ',') AS head, len(list_distinct(l))::INT AS kinds, len(list_filter(l, lambda x: x < {core.FIXED})) > 0 AS short FROM a""")
def fn_array(spark, sf):
    packed = core.fps(spark, sf).groupBy("vm", "path").agg(F.transform(F.array_sort(F.collect_list(F.struct("blk_no", "len"))), lambda x: x["len"]).alias("l"))
    return packed.select("vm", "path", F.size("l").alias("n"), F.aggregate("l", F.lit(0).cast("long"), lambda a, x: a + x).alias("total"), F.array_join(F.slice("l", 1, 3).cast("array<string>"), ",").alias("head"), F.size(F.array_distinct("l")).alias("kinds"), F.exists("l", lambda x: x < core.FIXED).alias("short"))


@query("SELECT doc_id, 'q=' || quality || ',t=' || toxic AS flags, quality + 10 AS q10 FROM labels")
def fn_map(spark, sf):
    """Metadata of a file as a map."""
    m = F.map_from_entries(F.array(F.struct(F.lit("q").alias("key"), F.col("quality").alias("value")), F.struct(F.lit("t").alias("key"), F.col("toxic").alias("value"))))
    rows = t.table(spark, sf, "labels").select("doc_id", m.alias("m"))
    line = F.array_join(F.transform(F.array_sort(F.map_entries("m")), lambda e: F.concat_ws("=", e["key"], e["value"].cast("string"))), ",")
    return rows.select("doc_id", line.alias("flags"), F.element_at(F.transform_values("m", lambda _, v: v + 10), "q").alias("q10"))


@query("SELECT event_id, (props->>'$.k')::INT AS k, '{\"vm\":' || (user_id % 6) || '}' AS js FROM events")
def fn_json(spark, sf):
    e = t.table(spark, sf, "events")
    return e.select("event_id", F.from_json("props", "k INT")["k"].alias("k"), F.to_json(F.struct((F.col("user_id") % 6).alias("vm"))).alias("js"))


@query(f"WITH {w.routed(8)} SELECT seq, agg_id, (1000 - 1000000 // (1000 + seq))::BIGINT AS saving_milli, 5000000 * (seq % 3) // (4 - seq % 3) AS sleep_us FROM r")
def fn_sql_udf(spark, sf):
    """The same arithmetic through SQL functions, which are inlined."""
    sqlfn.register(spark)
    t.versions(spark, sf).createOrReplaceTempView("driftledger_versions")
    return spark.sql("SELECT seq, aggregator_of(content, 8) AS agg_id, saving_milli(1000 + seq) AS saving_milli, sleep_us(seq % 3, 4) AS sleep_us FROM driftledger_versions")


@query(f"WITH {core._CAPPED} SELECT k AS seq, blk_no, off, len FROM bl")
def fn_udtf_blocks(spark, sf):
    """Content-defined blocks as a table function."""
    sqlfn.register_udtf(spark)
    t.versions(spark, sf).createOrReplaceTempView("driftledger_versions")
    return spark.sql("SELECT seq, b.blk_no, b.off, b.len FROM driftledger_versions, LATERAL content_blocks(content) b")


# --- sources ----------------------------------------------------------------------------------


@query("SELECT vec_id, (len(embedding) * 4)::INT AS n_bytes, embedding[1] AS first_value FROM embeddings")
def src_fixed_records(spark, sf):
    """Vectors as fixed records of 4 bytes an element."""
    e = t.table(spark, sf, "embeddings")
    return e.select("vec_id", (F.size("embedding") * 4).alias("n_bytes"), F.element_at("embedding", 1).alias("first_value"))


@query()
def src_binaryfile(spark, sf):
    """All raw files of the folder with their signatures. A file is one value here; larger ones go through ``byte_ranges``."""
    return logs.raw_files(spark, sf, "*.parquet").select(F.element_at(F.split("path", "/"), -1).alias("name"), "length", F.sha2("content", 256).alias("sig"))


@query("SELECT s_suppkey AS vm, n_name AS site, r_name AS zone, 'g' || (s_suppkey % 4) AS image_id FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey")
def src_hosts(spark, sf):
    return t.hosts_by_supplier(spark, sf)


@query(f"{NT} SELECT seq, vm, path, op, bytes FROM nt")
def src_log_text(spark, sf):
    """A monitor's log lines, written as text and parsed again."""
    return logs.parse(logs.lines(t.notifications(spark, sf)))


@query(f"WITH {core._CAPPED} SELECT k AS seq, off, len FROM bl")
def src_segments(spark, sf):
    """Files cut in segments that overlap by a window less one byte, chunked apart, joined by the cap's closed form."""
    return read_segments(t.versions(spark, sf).select("seq", "content"), 4096)


@query("SELECT conv_id % 6 + 1 AS vm, conv_id AS path, conv_id * 1000 + turn AS seq, octet_length(encode(string_agg(text, chr(10)) OVER (PARTITION BY conv_id ORDER BY turn)))::BIGINT AS n_bytes FROM conversations")
def src_conversation_versions(spark, sf):
    return t.conversation_versions(spark, sf).select("vm", "path", "seq", "n_bytes")


@query("SELECT regexp_extract(url, '://([^/?#]*)', 1) AS vm, url AS path, page_id AS seq, octet_length(encode(html))::BIGINT AS n_bytes FROM pages")
def src_page_versions(spark, sf):
    return t.page_versions(spark, sf).drop("content")


@query()
def udf_fingerprint(spark, sf):
    """Fingerprint of each short page address."""
    from driftledger.functions.pandas_fns import rabin_fingerprint

    return t.table(spark, sf, "pages").select("page_id", rabin_fingerprint(F.encode("url", "UTF-8")).alias("fp"))


@query()
def udaf_lag_area(spark, sf):
    """Time-weighted mean lag of each host."""
    from driftledger.functions.pandas_fns import lag_area

    return core.m_lag_curve(spark, sf).groupBy("vm").agg(F.floor(lag_area("arr_us", "lag_us")).cast("long").alias("mean_us"))


@query("SELECT vm, path, seq, n_bytes, agg_id FROM (SELECT *, n AS n_bytes FROM (WITH " + w.routed(4) + " SELECT * FROM r))")
def sink_partitioned(spark, sf):
    """Versions without content, written by aggregator and read back."""
    path = new_folder(spark, "versions")
    core.docs(spark, sf, 4).drop("content").write.partitionBy("agg_id").parquet(path)
    return spark.read.parquet(path).withColumn("agg_id", F.col("agg_id").cast("long")).select("vm", "path", "seq", "n_bytes", "agg_id")
