"""Stores, byte ranges, vectorised functions and streams fed in pieces."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from driftledger.functions import pandas_fns
from driftledger.operators import chunking, store
from driftledger.sources.ranges import ByteRanges
from driftledger.streaming import flows


def test_bucketed_index_is_not_shuffled(spark):
    index = spark.range(100).select(F.sha2(F.col("id").cast("string"), 256).alias("digest"), F.lit(0).alias("agg_id"))
    store.save_index(index, "test_index", 4)
    fps = spark.range(50, 150).select(F.sha2(F.col("id").cast("string"), 256).alias("digest"), F.lit(0).alias("agg_id"))
    old = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        left = store.unseen(fps, "test_index", 4)
        plan = left._jdf.queryExecution().executedPlan().toString()
        assert left.count() == 50 and plan.count("Exchange") == 1
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", old)
        spark.sql("DROP TABLE test_index")


def test_snapshots_replace_and_prune(spark, tmp_path):
    path = str(tmp_path / "snaps")
    for k in (0, 1, 1, 2):
        store.save_snapshot(spark.range(k, k + 2), path, k)
    got = store.snapshots_upto(spark, path, 1)
    assert sorted(r.id for r in got.collect()) == [0, 1, 1, 2] and "PartitionFilters: [isnotnull(snap_id" in got._jdf.queryExecution().executedPlan().toString()


def test_byte_ranges_equal_whole_file(spark, tmp_path):
    data = np.random.default_rng(1).integers(0, 256, 10_000, dtype=np.uint8).tobytes()
    (tmp_path / "big.bin").write_bytes(data)
    spark.dataSource.register(ByteRanges)
    rows = spark.read.format("byte_ranges").option("path", str(tmp_path / "*.bin")).option("size", 3000).option("overlap", 15).load().orderBy("base").collect()
    assert b"".join(bytes(r.part)[r.lead :] for r in rows) == data and [r.lead for r in rows] == [0, 15, 15, 15]
    cuts = [c + r.base - r.lead for r in rows for c in chunking.natural_cuts(np.frombuffer(bytes(r.part), np.uint8), chunking.TEST).tolist()]
    assert sorted(set(cuts)) == chunking.natural_cuts(np.frombuffer(data, np.uint8), chunking.TEST).tolist()


def whole(data: bytes, profile) -> int:
    x = 0
    for b in data:
        x = (x << 8) | b
        while x.bit_length() > profile.degree:
            x ^= profile.poly << (x.bit_length() - 1 - profile.degree)
    return x


def test_functions(spark):
    words = ["", "a", "abcd", "some longer content é", "long " * 500]
    df = spark.createDataFrame([(w,) for w in words], "w string").select("w", pandas_fns.rabin_fingerprint(F.encode("w", "UTF-8")).alias("fp"))
    assert all(r.fp == whole(r.w.encode(), chunking.TEST) for r in df.collect())
    area = spark.createDataFrame([(0, 10), (10, 20), (30, 0)], "t long, v long").agg(pandas_fns.lag_area("t", "v").alias("m")).first().m
    assert abs(area - (100 + 400) / 30) < 1e-9


def pieces(spark, batches, closed=False):
    """A log of (seq, vm, path, op, ts_us, bytes) that arrives in pieces."""
    schema = "seq long, vm long, path long, op string, ts_us long, bytes long"
    return flows.Arrivals([spark.createDataFrame(rows, schema).withColumn("ts", F.timestamp_micros("ts_us")) for rows in batches], closed)


M = 60_000_000


def test_index_over_batches_keeps_each_block_once(spark):
    log = pieces(spark, [[(1, 1, 1, "create", 0, 1), (2, 1, 2, "create", 1, 1)], [(3, 1, 1, "create", 2, 1), (4, 2, 1, "create", 3, 1)]])
    assert sorted(map(tuple, flows.index_by_batch(log).collect())) == [(1, 1), (1, 2), (2, 1)]


def test_the_last_job_of_each_file_leaves(spark):
    """In one run once the watermark passes it, at the end of a log always; a file written once has its row."""
    rows = [[(1, 1, 1, "create", 0, 1), (2, 1, 1, "modify", 5, 1), (3, 1, 2, "create", 7, 1)], [(4, 1, 1, "modify", 100, 1)], [(5, 2, 2, "create", 300 * M, 1)]]
    log = pieces(spark, rows)
    assert {(1, 1, 1, 2, 1), (1, 1, 4, 4, 0), (1, 2, 3, 3, 0)} <= {tuple(r) for r in log.rows(flows.pending_jobs(log.stream, 10)).collect()}
    log = pieces(spark, rows, closed=True)
    assert sorted(tuple(r) for r in log.rows(flows.pending_jobs(log.stream, 10)).collect()) == [(1, 1, 1, 2, 1), (1, 1, 4, 4, 0), (1, 2, 3, 3, 0), (2, 2, 5, 5, 0)]


def test_windows_leave_once_and_in_append_mode(spark):
    rows = [[(k, 1, 1, "modify", t * M, 7) for k, t in part] for part in (((0, 1), (1, 2)), ((2, 61),), ((3, 500),))]
    log = pieces(spark, rows, closed=True)
    assert sorted((r.tick_us // M, r.n) for r in log.rows(flows.ticks(log.stream)).collect()) == [(0, 2), (60, 1), (480, 1)]
    log = pieces(spark, rows)
    assert sorted((r.tick_us // M, r.n) for r in log.rows(flows.ticks(log.stream)).collect()) == [(0, 2), (60, 1)]  # the last is still open


def test_stream_pending_equals_the_whole_table(spark, sf):
    from driftledger.plans import core, streams
    from driftledger.sources import tables

    want, service = [], core.SERVICE_US * 60
    for (vm, path), rows in tables.notifications(spark, sf).where("op IN ('create', 'modify')").toPandas().groupby(["vm", "path"], dropna=False):
        job = None
        for seq, ts in rows.sort_values(["ts_us", "seq"])[["seq", "ts_us"]].itertuples(index=False):
            if job and ts <= job[0] + service:
                job[2:] = [seq, job[3] + 1]
            else:
                job = [ts, seq, seq, 0]
                want.append((vm, path, job))
    assert sorted(tuple(r) for r in streams.stream_pending(spark, sf).collect()) == sorted((v, p, *j[1:]) for v, p, j in want)


def test_late_rows_go_aside(spark):
    log = pieces(spark, [[(1, 1, 1, "create", 100 * M, 1)], [(2, 1, 1, "modify", 10 * M, 1), (3, 1, 1, "modify", 101 * M, 1)], [(4, 1, 1, "modify", 95 * M, 1)]])
    in_time, late = flows.split_late(log, 5 * M)
    assert sorted(r.seq for r in in_time.collect()) == [1, 3] and sorted(r.seq for r in late.collect()) == [2, 4]


def test_silent_aggregators_are_reported(spark):
    log = pieces(spark, [[(1, 1, 0, "create", 60 * M, 1), (2, 2, 0, "create", 60 * M, 1)], [(3, 2, 0, "create", 90 * M, 1)], [(4, 2, 0, "create", 91 * M, 1)]])
    assert {r.agg_id for r in log.rows(flows.heartbeats(log.stream, 600_000)).collect()} == {1}


def test_session_windows_merge_at_exactly_the_gap(spark):
    log = pieces(spark, [[(k, 1, 1, "modify", t * M, 1) for k, t in enumerate((0, 60, 121, 300))]], closed=True)
    assert sorted(r.n for r in log.rows(flows.sessions(log.stream)).collect()) in ([1, 1, 2], [1, 3])  # a gap of exactly the limit merges


def test_no_folder_is_guessed_on_a_cluster(monkeypatch):
    class Session:
        class conf:
            get = staticmethod(lambda *a: None)

        class sparkContext:
            applicationId, master = "app-cluster", "spark://host:7077"
            getConf = staticmethod(lambda: Session.conf)

    with pytest.raises(ValueError, match="share"):
        store.shared_folder(Session)


def test_kept_tables_leave_no_shuffle_behind(spark):
    """The shuffles that made a kept table are deleted once it is written."""
    import time

    from pyspark.sql import functions as F

    from driftledger.operators.store import once

    def shuffles():
        files = spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().getAllFiles()
        return {name for name in (files.apply(i).getName() for i in range(files.size())) if name.startswith("shuffle_")}

    before = shuffles()
    kept = once(spark.range(50_000).groupBy((F.col("id") % 9_000).alias("k")).count().repartition(5, "k"), "grouped")
    for _ in range(40):
        if not shuffles() - before:
            break
        time.sleep(0.25)
    assert not shuffles() - before and kept.count() == 9_000
