"""Hand fixtures with exact answers, invariants, and plans."""

from fractions import Fraction

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from driftledger.operators import chunking, dedup, ledger, metrics, notify, pipeline, recover, routing, segments, snapshot


def fps(spark):
    rows = [(1, "v1", "ABC"), (2, "v2", "ABD"), (3, "v1", "AAE"), (4, "v3", "DE")]
    flat = [(0, vm, f"p{seq}", seq, i, 10 * i, 10, b) for seq, vm, blocks in rows for i, b in enumerate(blocks)]
    return spark.createDataFrame(flat, "agg_id long, vm string, path string, seq long, blk_no long, off long, len long, digest string")


def test_two_round_asks_the_first_holder(spark):
    f = fps(spark)
    req = dedup.two_round(f)
    assert {(r.digest, r.vm, r.seq) for r in req.collect()} == {("A", "v1", 1), ("B", "v1", 1), ("C", "v1", 1), ("D", "v2", 2), ("E", "v1", 3)}
    got = {r.vm: (r.written, r.sent, r.dedup_milli) for r in metrics.dedup_by_host(f, req).collect()}
    assert got == {"v1": (60, 40, 1500), "v2": (30, 10, 3000), "v3": (20, 0, None)}
    total = metrics.dedup_aggregate(f, req).first()
    assert (total.written, total.sent, total.dedup_milli, total.saving_milli) == (110, 50, 2200, 545)
    parts = {r.vm: (r.unique_bytes, r.dup_bytes) for r in metrics.unique_duplicate(f).collect()}
    assert parts == {"v1": (10, 50), "v2": (0, 30), "v3": (0, 20)}
    own = f.groupBy("vm", "digest").agg(F.first("len").alias("len")).groupBy("vm").agg(F.sum("len").alias("s"))
    assert {r.vm: r.s for r in own.collect()} == {"v1": 40, "v2": 30, "v3": 20}


def test_seeded_index_is_not_asked_again(spark):
    f = fps(spark)
    seeded = dedup.two_round(f, dedup.seed_from_images(f.where("vm = 'v2'")))
    assert {r.digest for r in seeded.collect()} == {"C", "E"}


def test_by_batch_sums_to_two_round(spark):
    rows = {r.batch: (r.bytes, r.new_bytes) for r in dedup.by_batch(fps(spark), F.col("seq")).collect()}
    assert rows == {1: (30, 30), 2: (30, 10), 3: (30, 10), 4: (20, 0)}


def test_messages_hold_at_most_500(spark):
    req = spark.range(1201).select(F.lit(0).alias("agg_id"), F.lit(1).alias("vm"), F.expr("id div 7").alias("seq"), F.col("id").alias("blk_no"), F.lit(7).cast("long").alias("len"))
    for apart in (1, 10, 1024):  # however a host's requests are split into windows
        packed = dedup.pack_messages(req, versions_apart=apart)
        assert sorted((r.msg_no, r.blocks) for r in dedup.messages(packed).collect()) == [(0, 500), (1, 500), (2, 201)]
        assert all(r.msg_no == r.blk_no // 500 for r in packed.collect())


def test_orders_of_large_files_do_not_collide(spark):
    """Block numbers beyond 2^20, and versions beyond 2^43."""
    rows = [(0, 1, 1, s, b, 0, 1, d) for s, b, d in ((5, 1 << 21, "x"), (6, 0, "x"), (1 << 60, 3, "y"), ((1 << 60) + 1, 0, "y"), (7, 1 << 40, "z"), (7, (1 << 40) - 1, "z"))]
    f = spark.createDataFrame(rows, "agg_id long, vm long, path long, seq long, blk_no long, off long, len long, digest string")
    assert {(r.digest, r.seq, r.blk_no) for r in dedup.two_round(f).collect()} == {("x", 5, 1 << 21), ("y", 1 << 60, 3), ("z", 7, (1 << 40) - 1)}
    plan = dedup.two_round(f)._jdf.queryExecution().executedPlan().toString()
    assert "SortAggregate" not in plan and "HashAggregate" in plan


def test_a_block_elsewhere_is_not_here(spark):
    """A block that another aggregator holds does not complete a file."""
    recipes = spark.createDataFrame([(0, 1, 1, 1, "a"), (0, 1, 1, 1, "b"), (1, 1, 2, 2, "b")], "agg_id long, vm long, path long, seq long, digest string")
    arrivals = spark.createDataFrame([(0, "a", 5), (1, "b", 6)], "agg_id long, digest string, ts_us long")
    assert [r.seq for r in snapshot.consistent(recipes, arrivals, 10).collect()] == [2]


def writes(spark, times):
    return spark.createDataFrame([(i, 1, 1, "modify", int(t * 1e6), 10) for i, t in enumerate(times)], "seq long, vm long, path long, op string, ts_us long, bytes long")


def test_gap_merges_at_exactly_the_gap(spark):
    got = sorted((r.enq_us // 10**6, r.n_absorbed) for r in notify.coalesce_gap(writes(spark, [0, 4, 14, 25, 26]), 10_000_000).collect())
    assert got == [(0, 2), (25, 1)]


def test_queue_absorbs_only_what_waits(spark):
    got = sorted((r.enq_us // 10**6, r.deq_us // 10**6, r.n_absorbed) for r in notify.coalesce_queue(writes(spark, [0, 1, 2, 3, 9]), 5_000_000).collect())
    assert got == [(0, 0, 0), (1, 5, 2), (9, 10, 0)]


def test_modify_is_delete_then_create_and_meta_makes_no_job(spark):
    n = spark.createDataFrame([(1, 1, 1, "modify", 0, 1), (2, 1, 2, "meta", 0, 1), (3, 1, 3, "delete", 0, 1)], "seq long, vm long, path long, op string, ts_us long, bytes long")
    got = [(r.seq, r.step, r.action, r.kind) for r in notify.classify(n).orderBy("seq", "step").collect()]
    assert got == [(1, 0, "delete", "content"), (1, 1, "create", "content"), (2, 0, "meta", "metadata"), (3, 0, "delete", "delete")]
    owners = spark.createDataFrame([(1, 1, 3)], "vm long, path long, agg_id long")
    reports = notify.build_reports(notify.classify(n), owners, 4).collect()
    assert sum(r.n_deletes for r in reports) == 8  # two deletes, to every aggregator
    assert {r.agg_id for r in reports for x in r.changes if x.action == "create"} == {3}
    assert notify.content_ops(n).count() == 1


def test_cap_in_closed_form(spark):
    cuts = spark.createDataFrame([(1, c) for c in (300, 1500, 1800)], "seq long, cut long")
    got = chunking.enforce_max(cuts, ["seq"], 512).orderBy("cut").collect()
    assert [r.cut for r in got] == [300, 812, 1324, 1500, 1800] and [r.len for r in got] == [300, 512, 512, 176, 300]
    assert chunking.bounded(np.array([300, 1500]), 1800, 512).tolist() == [300, 812, 1324, 1500, 1800]


def brute_fingerprint(window: bytes, profile) -> int:
    x = 0
    for b in window:
        x = (x << 8) | b
        while x.bit_length() > profile.degree:
            x ^= profile.poly << (x.bit_length() - 1 - profile.degree)
    return x


@settings(max_examples=25, deadline=None)
@given(st.binary(min_size=0, max_size=700))
def test_natural_cuts_equal_long_division(data):
    for profile in (chunking.Profile(chunking.TEST.poly, 16, 3, 64), chunking.Profile(chunking.PROD.poly, 7, 3, 64)):
        want = [e for e in range(profile.window, len(data) + 1) if brute_fingerprint(data[e - profile.window : e], profile) & profile.mask == profile.mask]
        assert chunking.natural_cuts(np.frombuffer(data, np.uint8), profile).tolist() == want


@settings(max_examples=25, deadline=None)
@given(st.binary(max_size=900), st.integers(1, 40), st.integers(41, 90))
def test_bounded_lengths(data, least, most):
    cuts = chunking.natural_cuts(np.frombuffer(data, np.uint8), chunking.Profile(chunking.TEST.poly, 16, 4, most))
    for low in (0, least):
        ends = chunking.bounded(cuts, len(data), most, low)
        sizes = np.diff(np.concatenate([[0], ends])) if len(ends) else np.empty(0, int)
        assert sizes.sum() == len(data) and (sizes <= most).all() and (sizes > 0).all()
        assert not low or (sizes[:-1] >= min(low, most)).all()


def versions(spark, contents):
    return spark.createDataFrame([(1, i, i, bytearray(c)) for i, c in enumerate(contents)], "vm long, path long, seq long, content binary")


def test_blocks_rebuild_files_and_survive_shifts(spark):
    rng = np.random.default_rng(3)
    files = [rng.integers(0, 256, n, dtype=np.uint8).tobytes() for n in (0, 1, 15, 16, 5000, 140_000)]
    for cut in (chunking.rabin_blocks, chunking.poly_blocks, lambda d: chunking.fixed_blocks(d, 128)):
        rows = cut(versions(spark, files)).orderBy("path", "blk_no").collect()
        for i, content in enumerate(files):
            own = [r for r in rows if r.path == i]
            assert b"".join(content[r.off : r.off + r.len] for r in own) == content and all(r.len <= 512 for r in own)
    before, after = versions(spark, files[4:]), versions(spark, [b"##edited## " + f for f in files[4:]])
    cost = lambda cut: dedup.edit_cost(cut(before), cut(after)).first().resent_bytes
    assert cost(chunking.rabin_blocks) < 4000 < 140_000 < cost(lambda d: chunking.fixed_blocks(d, 128))


def test_segments_equal_whole_files(spark):
    rng = np.random.default_rng(4)
    v = versions(spark, [rng.integers(0, 256, n, dtype=np.uint8).tobytes() for n in (5, 1000, 20_000)])
    whole = {(r.seq, r.off, r.len) for r in chunking.rabin_blocks(v).collect()}
    for size in (64, 1000, 7777):
        assert {(r.seq, r.off, r.len) for r in segments.read_segments(v.select("seq", "content"), size).collect()} == whole


def test_min_max_fold_equals_loop(spark):
    cuts = np.array([10, 70, 75, 900, 1000])
    got = [r.cut for r in chunking.enforce_min_max(spark.createDataFrame([(1, int(c)) for c in cuts], "seq long, cut long"), ["seq"], 64, 256).orderBy("cut").collect()]
    assert got == chunking.bounded(cuts[:-1], 1000, 256, 64).tolist()


def test_routing_follows_the_head(spark):
    head = b"h" * 4096
    v = routing.stable_prefix(versions(spark, [head, head + b"tail", b"x" + head]), 1 << 16)
    a = [r.agg_id for r in v.orderBy("path").collect()]
    assert a[0] == a[1] != a[2]


def test_ledger_keeps_the_minimum(spark):
    base = spark.createDataFrame([("g", "p", "X"), ("g", "q", "Q")], "image_id string, path string, sig string")
    c = [(1, 1, "g", "p", "put", "Y"), (2, 2, "g", "p", "put", "Y"), (3, 3, "g", "p", "put", "Y"), (4, 3, "g", "p", "put", "X"), (5, 2, "g", "q", "delete", None), (6, 2, "g", "new", "put", "N"), (7, 2, "g", "new", "delete", None)]
    changes = spark.createDataFrame(c, "seq long, vm long, image_id string, path string, op string, sig string")
    compacted = ledger.compact(changes, base)
    flat = {(r.path, r.op, tuple(r.vms)) for r in ledger.flatten(compacted).collect()}
    assert flat == {("p", "put", (1, 2)), ("q", "delete", (2,))}
    hosts = spark.createDataFrame([(v, "g") for v in (1, 2, 3)], "vm long, image_id string")
    files = {(r.vm, r.path, r.sig) for r in recover.rebuild(hosts, base, compacted).collect()}
    assert files == {(1, "p", "Y"), (1, "q", "Q"), (2, "p", "Y"), (3, "p", "X"), (3, "q", "Q")}


def test_snapshots_and_shipping(spark):
    s = 1_000_000
    commits = spark.createDataFrame([(0, t * s, b * s) for t, b in ((10, 1), (299, 2), (300, 4), (650, 8))], "agg_id long, ts_us long, len long")
    inc = snapshot.incremental(commits)
    assert sorted((r.snap_id, r.bytes // s) for r in inc.collect()) == [(0, 3), (1, 4), (2, 8)]
    assert sorted(r.bytes // s for r in snapshot.full(commits).collect()) == [3, 7, 15]
    assert [r.lag_us // s for r in snapshot.shipping(inc, s).orderBy("snap_id").collect()] == [3, 4, 8]


def jobs(spark, rows):
    return spark.createDataFrame([(1, i, *r) for i, r in enumerate(rows)], "vm long, job long, arr_us long, c1_us long, c2_us long")


def test_pipeline_and_serial(spark):
    j = jobs(spark, [(0, 3, 2), (1, 3, 2), (2, 3, 2)])
    got = pipeline.tandem(j).orderBy("job").collect()
    assert [r.done1_us for r in got] == [3, 6, 9] and [r.done2_us for r in got] == [5, 8, 11]
    assert [r.done2_us for r in pipeline.serial(j).orderBy("job").collect()] == [5, 10, 15]


def test_throttle_is_a_clock(spark):
    s = 1_000_000
    j = jobs(spark, [(0, 7 * s, 1), (6 * s, 1 * s, 1)])
    got = pipeline.throttled(j, Fraction(1, 2)).orderBy("job").collect()
    assert [r.done1_us for r in got] == [12 * s, 13 * s]
    assert [pipeline.sleep_us(t) for t in (Fraction(1, 2), Fraction(2, 3), Fraction(3, 4))] == [5 * s, 10 * s, 15 * s]


def brute_throttled(rows, wake, sleep):
    """One microsecond at a time."""
    done, t, left, i = [], 0, rows[0][1] if rows else 0, 0
    while i < len(rows):
        if t >= rows[i][0] and t % (wake + sleep) < wake:
            left -= 1
            if left == 0:
                done.append(t + 1)
                i += 1
                left = rows[i][1] if i < len(rows) else 0
        t += 1
    return done


def test_throttle_equals_brute_force(spark):
    rng = np.random.default_rng(5)
    arr = np.sort(rng.integers(0, 60, 12))
    rows = [(int(a), int(c), 1) for a, c in zip(arr, rng.integers(1, 9, 12))]
    for theta in (Fraction(1, 2), Fraction(2, 3), Fraction(3, 4)):
        got = [r.done1_us for r in pipeline.throttled(jobs(spark, rows), theta, wake_us=6).orderBy("job").collect()]
        assert got == brute_throttled([r[:2] for r in rows], 6, pipeline.sleep_us(theta, 6))


def test_gated_starts_wait_and_work_goes_on(spark):
    j = jobs(spark, [(0, 7, 4), (1, 1, 1), (30, 2, 2)])
    got = pipeline.gated(j, Fraction(1, 2), wake_us=5).orderBy("job").collect()
    assert [(r.done1_us, r.done2_us) for r in got] == [(7, 14), (11, 15), (32, 34)]
    free = pipeline.gated(j, Fraction(0), wake_us=5).orderBy("job").collect()
    assert [r.done2_us for r in free] == [r.done2_us for r in pipeline.tandem(j).orderBy("job").collect()]


def cache_rows(spark, rows):
    return spark.createDataFrame([(1, i, a, c1, c2, w, d) for i, (a, c1, c2, w, d) in enumerate(rows)], "vm long, job long, arr_us long, c1_us long, c2_us long, wanted boolean, digest string")


def test_cache_never_replacing_reads_once(spark):
    b = cache_rows(spark, [(0, 1, 5, True, str(i)) for i in range(50)])
    got = {r.policy: r for r in pipeline.cache(b, [(5, p) for p in ("block", "fifo", "random", "none")]).collect()}
    assert got["block"].second_reads == 0 and got["block"].waits > 0
    assert got["fifo"].second_reads > 0 and got["random"].second_reads > 0 and got["none"].second_reads == 50
    assert got["block"].done_us <= min(got[p].done_us for p in ("fifo", "random", "none"))


def test_lru_minds_what_is_cut_again(spark):
    """The first block is cut again before the cache is full, so least recently used keeps it and first in, first out drops it."""
    b = cache_rows(spark, [(0, 1, 100, True, d) for d in "xabacd"])
    got = {r.policy: (r.hits, r.second_reads) for r in pipeline.cache(b, [(3, "fifo"), (3, "lru")]).collect()}
    assert got["lru"][0] > got["fifo"][0] and sum(got["lru"]) == sum(got["fifo"]) == 6


def test_cache_variants_share_one_stream(spark):
    """Each variant gives what it gives alone, and none adds rows to the shuffle."""
    b = cache_rows(spark, [(i // 7, 2, 9, i % 3 > 0, str(i * i % 23)) for i in range(200)])
    b = b.unionByName(b.withColumn("vm", F.lit(2).cast("long")))
    variants = [(cap, p) for cap in (3, 10) for p in ("block", "lru", "fifo", "random", "none")]
    got = pipeline.cache(b, variants)
    assert sorted(map(tuple, got.collect())) == sorted(tuple(r) for v in variants for r in pipeline.cache(b, [v]).collect())
    assert "Generate" not in got._jdf.queryExecution().executedPlan().toString()


def test_failover_never_loses_a_block(spark):
    f = fps(spark).withColumn("agg_id", F.when(F.col("digest").isin("A", "B"), 1).otherwise(0).cast("long")).withColumn("ts_us", F.col("seq"))
    beats = spark.createDataFrame([(a, ts) for a in (0, 1) for ts in range(6) if not (a == 1 and ts in (2, 3))], "agg_id long, ts_us long")
    outage = routing.outages(beats, 1)
    assert [tuple(r) for r in outage.collect()] == [(1, 1, 2, 4, 0)]
    acting = routing.failover(f, outage)
    a, b = dedup.two_round(f), dedup.two_round(acting.withColumn("agg_id", F.col("acting")))
    assert {r.digest for r in a.collect()} == {r.digest for r in b.collect()} and b.count() >= a.count()
    # the snapshot holds A; B, written before the outage and again during it, is handed back by the leader
    r = routing.failover_balance(acting, spark.createDataFrame([(1, "A")], "agg_id long, digest string")).first()
    assert (r.restored_blocks, r.lost_blocks, r.handed_back_blocks, r.asked_again_blocks, r.new_after_blocks, r.blocks) == (1, 1, 2, 0, 0, 2)
    assert (r.leader_bytes, r.duplicate_bytes) == (20, 20)


def test_silence_of_two_leaves_the_third(spark):
    beats = spark.createDataFrame([(a, ts) for a in (0, 1, 2) for ts in range(10) if not (a == 0 and 2 <= ts <= 5) and not (a == 1 and 4 <= ts <= 7)], "agg_id long, ts_us long")
    assert {(r.agg_id, r.leader) for r in routing.outages(beats, 2).collect()} == {(0, 2), (1, 2)}


def test_queue_equals_a_plain_queue(spark):
    """One write at a time: absorbed if its file's entry has not been taken yet."""
    rng = np.random.default_rng(8)
    rows = [(i, 1 + i % 2, int(p), "modify", int(t), 10) for i, (p, t) in enumerate(zip(rng.integers(0, 4, 120), np.sort(rng.integers(0, 400, 120))))]
    want = []
    for vm in (1, 2):
        queue, free = [], 0  # entries (taken at, path, first, last, absorbed)
        for seq, v, path, _, ts, _ in rows:
            if v != vm:
                continue
            entry = next((e for e in queue if e[1] == path and e[0] > ts), None)
            if entry:
                entry[3], entry[4] = seq, entry[4] + 1
            else:
                start = max(ts, free)
                free = start + 7
                queue.append([start, path, seq, seq, 0])
        want += [(vm, e[1], e[2], e[0], e[3], e[4]) for e in queue]
    got = notify.coalesce_queue(spark.createDataFrame(rows, "seq long, vm long, path long, op string, ts_us long, bytes long"), 7).collect()
    assert sorted((r.vm, r.path, r.job, r.deq_us, r.last_seq, r.n_absorbed) for r in got) == sorted(want)


def test_day_follows_the_schedule(spark, sf):
    from driftledger.plans import workloads as w

    assert abs(sum(w.THINK_US) / len(w.THINK_US) / 1e6 - 120) < 30 and len({*w.THINK_US}) == 9
    assert w.DAY_RUNS[-1][1] == w.DAY_US and w.DAY_RUNS[9][0] - w.DAY_RUNS[8][1] > w.PATCH_WINDOW_US
    day = w.day_case(spark, sf).drop("content")
    assert day.groupBy("vm").agg(F.countDistinct("arr_us").alias("n")).count() == 6 and day.count() == day.select("seq").distinct().count()
    by = {r.pkg: r.t for r in day.groupBy("pkg").agg(F.min("arr_us").alias("t")).collect()}
    assert all(w.DAY_RUNS[k][0] <= by[k] < w.DAY_RUNS[k][1] for k in range(w.RUNS) if k in by)
    assert min(t for k, t in by.items() if w.RUNS <= k < w.RUNS + w.PATCHES) >= w.DAY_PATCH_US


def test_busy_curve_sums_to_the_costs(spark):
    s = 1_000_000
    j = jobs(spark, [(0, 7 * s, 3 * s), (6 * s, 4 * s, 2 * s), (40 * s, 1, 1)])
    for theta in (Fraction(0), Fraction(2, 3)):
        rows = metrics.busy_curve(pipeline.clocked(j, theta), pipeline.WAKE_US, pipeline.sleep_us(theta)).collect()
        assert sum(r.busy_us for r in rows) == 16 * s + 2 and all(r.busy_us <= 2 * pipeline.WAKE_US for r in rows)


def test_blocks_of_a_batch_depend_on_their_file_only(spark):
    """Files next to one another in a buffer, short and empty ones too, are cut as each would be alone."""
    rng = np.random.default_rng(6)
    files = [rng.integers(0, 3, n, dtype=np.uint8).tobytes() for n in (700, 0, 5, 15, 16, 17, 900, 0, 3000)]
    profile = chunking.Profile(chunking.TEST.poly, 16, 3, 64)
    for p in (profile, chunking.Profile(profile.poly, 16, 3, 64, 9)):
        rows = chunking.rabin_blocks(versions(spark, files).coalesce(1), p).collect()
        for i, content in enumerate(files):
            alone = chunking.bounded(chunking.natural_cuts(np.frombuffer(content, np.uint8), p), len(content), 64, p.min_len).tolist()
            assert [r.off + r.len for r in sorted(rows, key=lambda r: r.off) if r.path == i] == alone


def test_round_one_reads_no_content(spark, sf):
    from driftledger.plans import core
    from driftledger.sources import tables

    plan = core.fps(spark, sf).where("len > 5").groupBy("agg_id").count()._jdf.queryExecution().executedPlan().toString()
    assert "HashAggregate" in plan
    scan = tables.notifications(spark, sf).select("seq", "vm").where("vm = 2")._jdf.queryExecution().executedPlan().toString()
    assert "value" not in scan.split("ReadSchema")[1]
    join = core.t.notifications(spark, sf).join(F.broadcast(core.t.hosts6(spark)), "vm")._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in join and "Cartesian" not in join
    partial = dedup.two_round(core.fps(spark, sf))._jdf.queryExecution().executedPlan().toString()
    assert "partial_min" in partial


def test_long_packages_keep_their_times(spark, tmp_path):
    """Files far down a package arrive where whole numbers of 32 bits no longer reach; small, large and patch packages alike."""
    import duckdb
    from driftledger.plans import exhibits, workloads as w
    from driftledger.plans.registry import ORACLES

    docs = spark.range(40_000).selectExpr("id * 55 AS doc_id", "concat('text ', id) AS text", "'en' AS lang", "concat('src', id % 20) AS source", "if(id % 3 = 0, 100L, 6000L) AS n_chars")
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM read_parquet('{tmp_path}/documents.parquet/*.parquet')")
    got = exhibits.w_install_files(spark, str(tmp_path)).orderBy("vm", "pkg").collect()
    assert [tuple(r) for r in got] == con.execute(f"SELECT * FROM ({ORACLES['w_install_files']}) ORDER BY vm, pkg").fetchall()
    last = {r.vm: r.t for r in w.patch(spark, str(tmp_path)).groupBy("vm").agg(F.max("arr_us").alias("t")).collect()}
    assert last == dict(con.execute(f"WITH {w.PATCH} SELECT vm, max(arr_us) FROM wf GROUP BY vm").fetchall())


@pytest.mark.parametrize("name, table", [("tab_hosts", "customer"), ("fig_gantt", "lineitem"), ("m_busy_gantt", "lineitem")])
def test_spark_reads_the_table(spark, sf, name, table):
    from driftledger.plans import catalog

    files = catalog.QUERIES[name](spark, sf).inputFiles()
    assert [f.rsplit("/", 1)[-1] for f in files] == [f"{table}.parquet"]
