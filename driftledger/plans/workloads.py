"""The experiment workloads on the given tables, each as a DataFrame and as SQL text (CTEs) for its oracle.

A workload is a table of file versions: seq (unique, in the order of time, then host), vm,
pkg, path, content, notifs (writes that the version took), arr_us. Its writes are
coalesced into jobs by the look-ahead gap, its content is cut at content-defined points,
and the first host that has a block is asked for it.
"""

from __future__ import annotations

import math
from statistics import NormalDist

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from driftledger.operators import dedup, notify, pipeline
from driftledger.operators.chunking import TEST, Profile, rabin_blocks, tables
from driftledger.operators.store import once
from driftledger.sources import tables as t
from driftledger.sources.tables import table, versions

FIXED = 128
#: Rates that make minutes of work out of megabytes: chunking, LAN and WAN, bytes a second.
CHUNK_RATE, LAN_RATE, WAN_RATE = 20_000, 40_000, 8_000
#: What the aggregator spends on a fingerprint, and bytes a second it can take in.
LOOKUP_US, INTAKE_RATE = 400, 20_000
#: The WAN's rate by the hour of the day, bytes a second.
WAN_BY_HOUR = (2800, 2800, 2800, 3200, 3600, 4000, 5600, 8000, 10400, 12000, 13200, 13200, 12800, 12000, 11200, 10400, 9600, 8000, 6400, 4800, 4000, 3600, 3200, 2800)
SLOT_US, PAUSE_US = 60_000_000, 150_000_000
PATCHES, PATCH_SLOT_US = 55, 150_000_000
#: Order of patches by host: slot = patch * multiplier mod 55, every multiplier coprime to 55.
PATCH_STEP = (3, 7, 9, 13, 17, 19)
SORT_ROWS_PER_FILE, SORT_HOSTS, SORT_FILE_US, SORT_PAUSE_US = 1000, 5, 5_000_000, 145_000_000
#: Writes of a version follow one another by STEP_US, in bursts that lie BURST_US apart; the look-ahead is GAP_US.
STEP_US, BURST_US, GAP_US = 50_000, 5_000_000, 1_000_000
#: Writes in a burst: an installer rewrites at once, patches more slowly, a cluster's files once or twice.
BURST = {"install": 12, "patch": 4, "sort": 2, "day": 4}

# --- the day -----------------------------------------------------------------------------

HOUR_US = 3_600_000_000
DAY_US = 24 * HOUR_US
DAY_HOSTS, RUNS, RUNS_BEFORE_PATCH = 6, 10, 9
RUN_US, PATCH_WINDOW_US, REBOOT_US = 125 * 60_000_000, 3 * HOUR_US, 180_000_000
#: Between two runs: quantiles of a lognormal distribution of mean 120 s and sigma 1, in a fixed mixed order.
THINK_US = tuple(int(1e6 * math.exp(math.log(120) - 0.5 + NormalDist().inv_cdf((4 * i % 9 + 0.5) / 9))) for i in range(9))


def day_runs() -> list[tuple[int, int]]:
    """(start, end) of each cluster run; the patch window and a reboot lie after the ninth, a failure ends the day."""
    out, at = [], 0
    for k in range(RUNS):
        out.append((at, min(at + RUN_US, DAY_US)))
        at += RUN_US + (THINK_US[k] if k < len(THINK_US) else 0)
        if k == RUNS_BEFORE_PATCH - 1:
            at += PATCH_WINDOW_US + REBOOT_US
    return out


DAY_RUNS = day_runs()
DAY_PATCH_US = DAY_RUNS[RUNS_BEFORE_PATCH - 1][1] + THINK_US[RUNS_BEFORE_PATCH - 1]
#: Paths: base files have the document's number, other files of the day follow at these offsets.
PATCH_PATH, BACKGROUND_PATH = 2_000_000_000_000, 3_000_000_000_000

# --- SQL text ----------------------------------------------------------------------------

V = """v AS (SELECT substr(source, 4)::BIGINT AS vm, doc_id // 20 AS path, doc_id AS seq, encode(text) AS c, octet_length(encode(text))::BIGINT AS n FROM documents)"""


def _hash_of(window: int) -> str:
    """SQL of the multiplicative hash's test: its top bits, of a sum modulo 2^64."""
    mult, powers = 0x9E3779B97F4A7C15, [1]
    for _ in range(window - 1):
        powers.append(powers[-1] * mult % (1 << 64))
    return " + ".join(f"(b{j} + 1)::HUGEINT * {p}" for j, p in enumerate(powers))


def cuts(source: str, profile: Profile = TEST, hashed: bool = False) -> str:
    """Natural cuts nat(k, cut) of the contents of a CTE (k, c, n): a table entry for each byte of the window, XORed.

    Only the low bits are compared, so only those of the table are here.
    """
    w = profile.window
    mask = profile.mask
    entries = ",".join(str(int(x) & mask) for row in tables(profile) for x in row)
    shifted = ", ".join(f"unnest(l[{w - j}:n - {j}]) AS b{j}" for j in range(w))
    found = "xor(" * (w - 1) + "t[b0 + 1]" + "".join(f", t[{256 * j + 1} + b{j}])" for j in range(1, w)) + f" = {mask}"
    if hashed:
        found = f"({_hash_of(w)}) % 18446744073709551616 // {1 << (64 - profile.bits)} = {mask}"
    return f"""wby AS (SELECT k, n, list_transform(regexp_extract_all(hex(c), '..'), lambda h: ('0x' || h)::INT) AS l FROM {source} WHERE n >= {w}),
wsh AS (SELECT k, n, unnest(range({w}, n + 1)) AS cut, {shifted} FROM wby), wtb AS (SELECT [{'0' if hashed else entries}]::INT[] AS t),
nat AS MATERIALIZED (SELECT k, cut FROM wsh, wtb WHERE {found} AND cut < n UNION ALL SELECT k, n FROM {source} WHERE n > 0)"""


def pieces(source: str, profile: Profile = TEST, hashed: bool = False) -> str:
    """Blocks bl(k, blk_no, off, len, digest) under the greatest length."""
    most = profile.max_len
    return f"""{cuts(source, profile, hashed)},
cp AS (SELECT k, unnest(CASE WHEN cut - p > {most} THEN list_append(range(p + {most}, cut, {most}), cut) ELSE [cut] END) AS cut
  FROM (SELECT k, cut, coalesce(lag(cut) OVER (PARTITION BY k ORDER BY cut), 0) AS p FROM nat)),
bo AS (SELECT k, cut, coalesce(lag(cut) OVER (PARTITION BY k ORDER BY cut), 0) AS off, row_number() OVER (PARTITION BY k ORDER BY cut) - 1 AS blk_no FROM cp),
bl AS MATERIALIZED (SELECT k, blk_no, off, cut - off AS len, sha256(c[off+1:cut]) AS digest FROM bo JOIN {source} USING (k))"""


def routed(n_agg: int, prefix: int = 4096) -> str:
    return f"""{V}, r AS (SELECT *, (('0x' || sha256(c[1:{prefix}])[1:8])::BIGINT * {n_agg}) >> 32 AS agg_id FROM v)"""


_ASKED = """rq AS (SELECT agg_id, digest, arg_min(vm, ord) AS vm, arg_min(path, ord) AS path, arg_min(seq, ord) AS seq, arg_min(blk_no, ord) AS blk_no, arg_min(off, ord) AS off, arg_min(len, ord) AS len FROM fx GROUP BY agg_id, digest)"""
_ORD = "seq::HUGEINT * 1000000000000000000 + blk_no AS ord"


def fixed(n_agg: int = 1, prefix: int = 4096) -> str:
    """Fingerprints fx of fixed blocks of the documents, routed by their prefix, and requests rq."""
    return f"""{routed(n_agg, prefix)},
fx AS (SELECT *, {_ORD} FROM (SELECT vm, path, seq, agg_id, off // {FIXED} AS blk_no, off, least({FIXED}, n - off) AS len, sha256(c[off+1:off+{FIXED}]) AS digest
  FROM (SELECT *, unnest(range(0, n, {FIXED})) AS off FROM r))),
{_ASKED}"""


def content_defined(n_agg: int = 1, prefix: int = 4096, profile: Profile = TEST) -> str:
    """The same of content-defined blocks."""
    return f"""{routed(n_agg, prefix)}, src AS (SELECT seq AS k, c, n FROM v), {pieces('src', profile)},
fx AS MATERIALIZED (SELECT vm, path, seq, agg_id, blk_no, off, len, digest, {_ORD} FROM bl JOIN r ON r.seq = bl.k),
{_ASKED}"""


def notifs(factor: int = 1) -> str:
    us = "epoch_us(ts)" if factor == 1 else f"1704067200000000 + floor((epoch_us(ts) - 1704067200000000) / {factor})::BIGINT"
    return f"""nt AS (SELECT event_id AS seq, user_id % 6 + 1 AS vm, (props->>'$.k')::BIGINT AS path,
  CASE event_type WHEN 'purchase' THEN 'create' WHEN 'click' THEN 'modify' WHEN 'view' THEN 'modify' WHEN 'signup' THEN 'meta' ELSE 'delete' END AS op,
  {us} AS ts_us, ceil(value * 1024)::BIGINT AS bytes FROM events),
ops AS (SELECT * FROM nt WHERE op IN ('create', 'modify'))"""


def _seq(kind: int = 0) -> str:
    return f"(arr_us * 4 + {kind}) * 8 + vm"


INSTALL = f"""
w0 AS (SELECT t.v AS vm, CASE WHEN n_chars <= 2500 AND doc_id % 3 = 0 THEN 0 WHEN n_chars > 5000 THEN 1 END AS pkg, doc_id AS path, encode(text) AS c,
    octet_length(encode(text))::BIGINT AS n, 1 + doc_id % 12 AS notifs FROM documents, range(1, 7) t(v) WHERE (doc_id + t.v) % 7 <> 0),
w1 AS (SELECT *, row_number() OVER (PARTITION BY vm, pkg ORDER BY path) - 1 AS k FROM w0 WHERE pkg IS NOT NULL),
w2 AS (SELECT vm, pkg, path, c, n, notifs, CASE WHEN pkg = 0 THEN (vm - 1) * {SLOT_US} + k * 200000
    ELSE coalesce(max(CASE WHEN pkg = 0 THEN (vm - 1) * {SLOT_US} + k * 200000 END) OVER (), 0) + {PAUSE_US} + (CASE WHEN vm = 6 THEN 0 ELSE vm * {SLOT_US} END) + k * 1000000 END AS arr_us FROM w1),
wf AS (SELECT *, {_seq()} AS seq FROM w2)"""

_PATCH = f"""
w0 AS (SELECT t.v AS vm, doc_id % {PATCHES} AS pkg, doc_id AS path, encode(text) AS c, octet_length(encode(text))::BIGINT AS n, 1 + doc_id % 12 AS notifs
    FROM documents, range(1, 7) t(v) WHERE CASE WHEN t.v = 6 THEN doc_id % {PATCHES} < 19 ELSE NOT (doc_id % {PATCHES} >= 45 AND (doc_id % {PATCHES} + t.v) % 2 = 0) END),
w2 AS (SELECT *, (pkg * [{', '.join(map(str, PATCH_STEP))}][vm] % {PATCHES}) * {PATCH_SLOT_US} + (row_number() OVER (PARTITION BY vm, pkg ORDER BY path) - 1) * 100000 + pkg AS arr_us FROM w0)"""
PATCH = f"{_PATCH}, wf AS (SELECT *, {_seq()} AS seq FROM w2)"

_LINE = "concat_ws('|', l_orderkey, l_partkey, l_suppkey, l_linenumber, round(l_extendedprice * 100)::BIGINT, l_returnflag, l_linestatus)"


def _sorted_files(runs: int) -> str:
    """Files fl(r, ph, f, nf, body): for each run its lines by ranges of order keys (phase 0) and of prices (phase 1)."""
    return f"""
ls AS (SELECT greatest(1, (count(*) // {runs} + {SORT_ROWS_PER_FILE - 1}) // {SORT_ROWS_PER_FILE}) AS nf, max(l_orderkey) AS mk, max(round(l_extendedprice * 100)::BIGINT) AS mc FROM lineitem),
ln AS (SELECT l_orderkey % {runs} AS r, nf, l_orderkey * nf // (mk + 1) AS gen, round(l_extendedprice * 100)::BIGINT * nf // (mc + 1) AS srt, {_LINE} AS line FROM lineitem, ls),
fl AS (SELECT r, 0 AS ph, gen AS f, nf, string_agg(line, chr(10) ORDER BY line) AS body FROM ln GROUP BY r, gen, nf
    UNION ALL SELECT r, 1, srt, nf, string_agg(line, chr(10) ORDER BY line) FROM ln GROUP BY r, srt, nf)"""


def _replicas(hosts: int, arr: str) -> str:
    return f"""SELECT (f + t.d) % {hosts} + 1 AS vm, ph AS pkg, r, (f * 2 + ph) AS path,
    encode('#host ' || repeat('x', (7 * ((f + t.d) % {hosts} + 1))::INT) || chr(10) || body) AS c, 1 + (f * 2 + ph) % 3 AS notifs, {arr} + t.d * 1000 AS arr_us
  FROM fl, (SELECT unnest([0, 1, 3]) AS d) t"""


SORT = f"""{_sorted_files(1)},
w2 AS ({_replicas(SORT_HOSTS, f'CASE WHEN ph = 0 THEN f * {SORT_FILE_US} ELSE nf * {SORT_FILE_US} + {SORT_PAUSE_US} + f * {SORT_FILE_US} + 500 END')}),
wf AS (SELECT vm, pkg, path, c, octet_length(c)::BIGINT AS n, notifs, arr_us, {_seq()} AS seq FROM w2)"""

_STARTS = "[" + ", ".join(str(a) for a, _ in DAY_RUNS) + "]"
_STEP = f"least(2000000, {RUN_US // 2} // nf)"
DAY_WRITES = f"""{_sorted_files(RUNS)},
wc2 AS ({_replicas(DAY_HOSTS, f'{_STARTS}[r + 1] + ph * {RUN_US // 2} + f * {_STEP}')})"""
DAY = f"""{DAY_WRITES},
{_PATCH}, {notifs(30)},
bg AS (SELECT *, sum(o) OVER (PARTITION BY vm, path ORDER BY ts_us, seq)::BIGINT AS job FROM (
  SELECT *, coalesce((ts_us - lag(ts_us) OVER (PARTITION BY vm, path ORDER BY ts_us, seq) > {GAP_US})::INT, 1) AS o FROM ops)),
bj AS (SELECT vm, path, min(ts_us) - 1704067200000000 AS arr_us, max(seq) AS last_seq, arg_max(bytes, seq) AS bytes FROM bg GROUP BY vm, path, job),
wd AS (SELECT vm, r AS pkg, r * 10000000000 + path AS path, c, octet_length(c)::BIGINT AS n, notifs, arr_us, {_seq()} AS seq FROM wc2
  UNION ALL SELECT vm, {RUNS} + pkg, CASE WHEN path % 5 = 0 THEN path // 20 * 20 + vm % 4 ELSE {PATCH_PATH} + path END, c, n, notifs, arr_us + {DAY_PATCH_US}, (({DAY_PATCH_US} + arr_us) * 4 + 1) * 8 + vm FROM w2
  UNION ALL SELECT vm, {RUNS + PATCHES}, {BACKGROUND_PATH} + path, encode(c), octet_length(encode(c))::BIGINT, 1, arr_us, {_seq(2)} FROM (SELECT *, concat_ws('|', vm, path, last_seq, bytes) AS c FROM bj)),
wf AS (SELECT * FROM wd WHERE arr_us < {DAY_US})"""


def work_blocks(files: str) -> str:
    """Content-defined blocks wb of a workload's files wf (each content is cut once), and one request wr for each block."""
    return f"""{files},
wsrc AS (SELECT sha256(c) AS k, any_value(c) AS c, any_value(n) AS n FROM wf GROUP BY 1), {pieces('wsrc')},
wb AS MATERIALIZED (SELECT vm, pkg, path, seq, arr_us, blk_no, off, len, digest, {_ORD} FROM (SELECT vm, pkg, path, seq, arr_us, sha256(c) AS k FROM wf) JOIN bl USING (k)),
wr AS (SELECT digest, min(ord) AS ord, arg_min(vm, ord) AS vm, arg_min(seq, ord) AS seq, arg_min(len, ord) AS len FROM wb GROUP BY digest)"""


def coalesced(burst: int) -> str:
    """A workload's writes wn, and its jobs wq by the look-ahead gap; a job sends if the version's first write is in it."""
    return f"""wn AS (SELECT vm, path, seq, n, j, arr_us + j * {STEP_US} + j // {burst} * {BURST_US} AS ts_us FROM (SELECT vm, path, seq, n, arr_us, unnest(range(notifs)) AS j FROM wf)),
wg AS (SELECT *, sum(o) OVER (PARTITION BY vm, path ORDER BY ts_us, seq, j)::BIGINT AS jb FROM (
  SELECT *, coalesce((ts_us - lag(ts_us) OVER (PARTITION BY vm, path ORDER BY ts_us, seq, j) > {GAP_US})::INT, 1) AS o FROM wn)),
wq AS (SELECT vm, path, jb, min(ts_us) AS arr_us, max(seq) AS seq, arg_max(j, seq::HUGEINT * 16 + j) AS j, max(CASE WHEN j = 0 THEN seq END) AS opened, arg_max(n, seq) AS n FROM wg GROUP BY vm, path, jb)"""


def timed(files: str, burst: int = 12) -> str:
    """Jobs wj of a workload's files with stage costs."""
    return f"""{work_blocks(files)}, {coalesced(burst)},
ws AS (SELECT seq, sum(len) AS sent FROM wr GROUP BY seq),
wj AS (SELECT vm, seq * 16 + j AS job, arr_us, greatest(1, n * 1000000 // {CHUNK_RATE}) AS c1_us,
  greatest(1, (CASE WHEN opened = seq THEN coalesce(sent, 0) ELSE 0 END)::BIGINT * 1000000 // {LAN_RATE}) AS c2_us,
  (CASE WHEN opened = seq THEN coalesce(sent, 0) ELSE 0 END)::BIGINT AS sent, coalesce(opened = seq, false) AS opened FROM wq LEFT JOIN ws USING (seq))"""


def ran(jobs: str = "wj", name: str = "rn", serial: bool = False) -> str:
    """Two stages in closed form."""
    if serial:
        return f"""{name} AS (SELECT vm, job, arr_us, c1_us, c2_us, (s + max(arr_us - (s - c1_us - c2_us)) OVER w)::BIGINT AS done2_us FROM (
  SELECT *, sum(c1_us + c2_us) OVER (PARTITION BY vm ORDER BY arr_us, job) AS s FROM {jobs}) WINDOW w AS (PARTITION BY vm ORDER BY arr_us, job))"""
    return f"""{name}1 AS (SELECT * EXCLUDE (s), (s + max(arr_us - (s - c1_us)) OVER w)::BIGINT AS done1_us FROM (
  SELECT *, sum(c1_us) OVER (PARTITION BY vm ORDER BY arr_us, job) AS s FROM {jobs}) WINDOW w AS (PARTITION BY vm ORDER BY arr_us, job)),
{name} AS MATERIALIZED (SELECT * EXCLUDE (s), (s + max(done1_us - (s - c2_us)) OVER w)::BIGINT AS done2_us FROM (
  SELECT *, sum(c2_us) OVER (PARTITION BY vm ORDER BY done1_us, job) AS s FROM {name}1) WINDOW w AS (PARTITION BY vm ORDER BY done1_us, job))"""


# --- plans -------------------------------------------------------------------------------

COLUMNS = ["seq", "vm", "pkg", "path", "content", "notifs", "arr_us"]


def _hosts(n: int):
    return F.explode(F.sequence(F.lit(1).cast("long"), F.lit(n).cast("long")))


def _place():
    """A file's place in its package, from 0; long, as microseconds follow from it."""
    return F.row_number().over(Window.partitionBy("vm", "pkg").orderBy("path")).cast("long") - 1


def _versions(files: DataFrame, kind: int = 0) -> DataFrame:
    """Number the versions: by time, then kind and host, so a host may write one file of a kind in a microsecond."""
    return files.withColumn("seq", (F.col("arr_us") * 4 + kind) * 8 + F.col("vm")).select(*(F.col(c).cast("long") if c in ("pkg", "notifs") else F.col(c) for c in COLUMNS if c != "content" or c in files.columns))


def _installed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The documents of both packages: small files (2,500 characters or less, every third document) and large ones (over 5,000)."""
    pkg = F.when((F.col("n_chars") <= 2500) & (F.col("doc_id") % 3 == 0), 0).when(F.col("n_chars") > 5000, 1)
    return table(spark, sf_dir, "documents").withColumn("pkg", pkg).where("pkg IS NOT NULL")


def install_versions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The versions of ``install`` without their content."""
    rows = _installed(spark, sf_dir).select("pkg", F.col("doc_id").alias("path"), (F.col("doc_id") % 12 + 1).alias("notifs"))
    keys = rows.withColumn("vm", _hosts(6)).where((F.col("path") + F.col("vm")) % 7 != 0).withColumn("k", _place())
    first = (F.col("vm") - 1) * SLOT_US + F.col("k") * 200_000
    ended = keys.agg(F.coalesce(F.max(F.when(F.col("pkg") == 0, first)), F.lit(0)).alias("ended"))
    second = F.col("ended") + PAUSE_US + F.when(F.col("vm") == 6, 0).otherwise(F.col("vm") * SLOT_US) + F.col("k") * 1_000_000
    return _versions(keys.crossJoin(F.broadcast(ended)).withColumn("arr_us", F.when(F.col("pkg") == 0, first).otherwise(second).cast("long")))


def install_contents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What ``install`` writes at each path, the same on every host."""
    return _installed(spark, sf_dir).select(F.col("doc_id").alias("path"), F.encode("text", "UTF-8").alias("content"))


def install(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two packages on six hosts, some files there already: small files and large ones.

    Documents in neither package are not part of the workload.
    """
    return install_versions(spark, sf_dir).join(install_contents(spark, sf_dir), "path").select(COLUMNS)


def _patch(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = table(spark, sf_dir, "documents")
    rows = d.select((F.col("doc_id") % PATCHES).alias("pkg"), F.col("doc_id").alias("path"), F.encode("text", "UTF-8").alias("content"), (F.col("doc_id") % 12 + 1).alias("notifs"))
    rows = rows.withColumn("vm", _hosts(6)).where(
        F.when(F.col("vm") == 6, F.col("pkg") < 19).otherwise(~((F.col("pkg") >= 45) & ((F.col("pkg") + F.col("vm")) % 2 == 0)))
    )
    step = F.element_at(F.array(*map(F.lit, PATCH_STEP)), F.col("vm").cast("int"))
    times = rows.select("vm", "pkg", "path").withColumn("arr_us", ((F.col("pkg") * step % PATCHES) * PATCH_SLOT_US + _place() * 100_000 + F.col("pkg")).cast("long"))
    return rows.join(times, ["vm", "pkg", "path"])


def patch(spark: SparkSession, sf_dir: str) -> DataFrame:
    """55 patches in another order on each host; 19 concern the last host, 50 each other."""
    return _versions(_patch(spark, sf_dir))


def _cluster(spark: SparkSession, sf_dir: str, runs: int, hosts: int, arrival) -> DataFrame:
    """Generate, then sort, with three replicas whose headers differ in length, so that replicas are shifted.

    A file holds a range of order keys, or of prices, some SORT_ROWS_PER_FILE rows of its
    run: ranges come from three figures of the table, so no global row numbers are needed.
    """
    li = table(spark, sf_dir, "lineitem")
    cents = F.round(F.col("l_extendedprice") * 100).cast("long")
    sizes = li.agg(F.expr(f"greatest(1, (count(1) div {runs} + {SORT_ROWS_PER_FILE - 1}) div {SORT_ROWS_PER_FILE})").alias("nf"), F.max("l_orderkey").alias("mk"), F.max(cents).alias("mc"))
    line = F.concat_ws("|", *[c.cast("string") for c in (F.col("l_orderkey"), F.col("l_partkey"), F.col("l_suppkey"), F.col("l_linenumber"), cents, F.col("l_returnflag"), F.col("l_linestatus"))])
    rows = li.select((F.col("l_orderkey") % runs).alias("r"), F.col("l_orderkey").alias("key"), cents.alias("cents"), line.alias("line")).crossJoin(F.broadcast(sizes))
    phases = F.array(F.struct(F.lit(0).alias("ph"), F.expr("key * nf div (mk + 1)").alias("f")), F.struct(F.lit(1).alias("ph"), F.expr("cents * nf div (mc + 1)").alias("f")))
    lines = rows.select("line", "r", "nf", F.explode(phases).alias("x")).select("line", "r", "nf", "x.ph", "x.f")
    files = lines.groupBy("r", "ph", "f", "nf").agg(F.concat_ws("\n", F.array_sort(F.collect_list("line"))).alias("body"))
    rep = files.withColumn("d", F.explode(F.array(F.lit(0), F.lit(1), F.lit(3)))).withColumn("vm", (F.col("f") + F.col("d")) % hosts + 1)
    head = F.concat(F.lit("#host "), F.expr("repeat('x', cast(7 * vm as int))"), F.lit("\n"))
    path = F.col("f") * 2 + F.col("ph")
    return rep.select(
        "vm", "r", "ph", path.alias("path"), F.encode(F.concat(head, "body"), "UTF-8").alias("content"), (path % 3 + 1).alias("notifs"),
        (arrival + F.col("d") * 1000).cast("long").alias("arr_us"),
    )


def sort_cluster(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One cluster run: what is generated, a pause, then the same rows sorted."""
    start = F.when(F.col("ph") == 0, 0).otherwise(F.col("nf") * SORT_FILE_US + SORT_PAUSE_US + 500)
    return _versions(_cluster(spark, sf_dir, 1, SORT_HOSTS, start + F.col("f") * SORT_FILE_US).withColumnRenamed("ph", "pkg"))


def background(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Small writes all day: the month of ``events`` in a day, coalesced, so that only the last content of a job is ever read."""
    ops = notify.content_ops(t.notifications(spark, sf_dir, 30))
    jobs = notify.coalesce_gap(ops, GAP_US)  # one write each from here on
    text = F.concat_ws("|", *(F.col(c).cast("string") for c in ("vm", "path", "last_seq", "bytes")))
    return jobs.select("vm", F.lit(RUNS + PATCHES).alias("pkg"), (F.col("path") + BACKGROUND_PATH).alias("path"), F.encode(text, "UTF-8").alias("content"), F.lit(1).alias("notifs"), (F.col("enq_us") - 1704067200000000).alias("arr_us"))


def day_runs_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What the day's cluster runs write on each host, and when."""
    start = F.element_at(F.array(*(F.lit(a) for a, _ in DAY_RUNS)), (F.col("r") + 1).cast("int"))
    return _cluster(spark, sf_dir, RUNS, DAY_HOSTS, start + F.col("ph") * (RUN_US // 2) + F.col("f") * F.least(F.lit(2_000_000), F.expr(f"{RUN_US // 2} div nf")))


def day_case(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A day: ten cluster runs with think times between them, each on a tenth of the rows, a patch window and a reboot after the ninth,
    small writes all along; a failure ends it in the midst of the last run."""
    runs = day_runs_files(spark, sf_dir)
    runs = runs.withColumn("path", F.col("r") * 10_000_000_000 + F.col("path")).withColumn("pkg", F.col("r"))
    own = F.when(F.col("path") % 5 == 0, F.expr("path div 20 * 20 + vm % 4")).otherwise(F.col("path") + PATCH_PATH)
    patches = _patch(spark, sf_dir).withColumn("path", own).withColumn("pkg", F.col("pkg") + RUNS).withColumn("arr_us", F.col("arr_us") + DAY_PATCH_US)
    return _versions(runs).unionByName(_versions(patches, 1)).unionByName(_versions(background(spark, sf_dir), 2)).where(F.col("arr_us") < DAY_US)


WORKLOADS = {"install": (install, INSTALL), "patch": (patch, PATCH), "sort": (sort_cluster, SORT), "day": (day_case, DAY)}
#: Workloads whose hosts write the same content at a path: their versions without content, and the content of each path.
SHARED = {"install": (install_versions, install_contents)}


def blocks(files: DataFrame, cutter=rabin_blocks) -> DataFrame:
    """Fingerprints of a workload's files, for one aggregator."""
    return cutter(files.select("vm", "pkg", "path", "seq", "arr_us", "content")).withColumn("agg_id", F.lit(0))


def shared_blocks(versions: DataFrame, contents: DataFrame, cutter=rabin_blocks) -> DataFrame:
    """The same where a path has one content: it is cut once and moved nowhere, only its blocks meet the hosts that have them."""
    cut = cutter(contents).join(versions.select("vm", "pkg", "path", "seq", "arr_us"), "path")
    return cut.select("vm", "pkg", "path", "seq", "arr_us", "blk_no", "off", "len", "digest").withColumn("agg_id", F.lit(0))


class Work:
    """A workload's tables. Content is read once, to be cut; the fingerprints are kept and all else comes from them."""

    def __init__(self, spark: SparkSession, sf_dir: str, name: str, cutter=rabin_blocks):
        if name in SHARED:
            files, contents = (f(spark, sf_dir) for f in SHARED[name])
            cut = shared_blocks(files, contents, cutter)
        else:
            files = WORKLOADS[name][0](spark, sf_dir)
            cut = blocks(files, cutter)
        self.name, self.found = name, once(cut, f"fingerprints-{name}")
        self.requests = dedup.two_round(self.bytes())
        sizes = self.found.groupBy("seq").agg(F.sum("len").alias("n"))
        self.files = files.drop("content").join(sizes, "seq", "left").withColumn("n", F.coalesce("n", F.lit(0)))

    def bytes(self) -> DataFrame:
        """The fingerprints with digests as bytes, as requests have them: half of the hex digits to shuffle."""
        return self.found.withColumn("digest", F.unhex("digest"))

    def writes(self) -> DataFrame:
        """Every write of every version: ``seq`` is the version's number and the write's."""
        j = F.col("j")
        return self.files.withColumn("j", F.explode(F.sequence(F.lit(0).cast("long"), F.col("notifs") - 1))).select(
            "vm", "path", (F.col("seq") * 16 + j).alias("seq"), (F.col("arr_us") + j * STEP_US + F.expr(f"j div {BURST[self.name]}") * BURST_US).alias("ts_us"), F.col("n").alias("bytes"))

    def coalesced(self) -> DataFrame:
        opened = F.max(F.when(F.col("seq") % 16 == 0, F.expr("seq div 16"))).alias("opened")
        return notify.coalesce_gap(self.writes(), GAP_US, opened)

    def jobs(self) -> DataFrame:
        """Jobs with stage costs: all bytes are cut, those asked for are sent, by the job that holds the version's first write (``opened``)."""
        sent = self.requests.groupBy("seq").agg(F.sum("len").alias("asked"))
        jobs = self.coalesced().withColumn("seq", F.expr("last_seq div 16")).join(sent, "seq", "left")
        opened = F.coalesce(F.col("opened") == F.col("seq"), F.lit(False))
        return jobs.withColumn("opened", opened).withColumn("sent", F.when(F.col("opened"), F.coalesce("asked", F.lit(0))).otherwise(0)).select(
            "vm", F.col("last_seq").alias("job"), F.col("enq_us").alias("arr_us"), F.expr(f"greatest(1L, bytes * 1000000L div {CHUNK_RATE})").alias("c1_us"),
            F.expr(f"greatest(1L, sent * 1000000L div {LAN_RATE})").alias("c2_us"), "sent", "opened")

    def ran(self, theta) -> DataFrame:
        return pipeline.throttled(self.jobs(), theta)


def edited(spark: SparkSession, sf_dir: str, where: str) -> DataFrame:
    """Documents after an 11-byte edit at the start, middle or end."""
    v = versions(spark, sf_dir)
    mark, n = F.encode(F.lit("##edited## "), "UTF-8"), F.octet_length("content")
    half = (n / 2).cast("int")
    content = {
        "prefix": F.concat(mark, "content"), "append": F.concat("content", mark),
        "middle": F.concat(F.substring(F.col("content"), F.lit(1), half), mark, F.substring(F.col("content"), half + 1, n)),
    }[where]
    return v.withColumn("content", content)
