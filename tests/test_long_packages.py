"""The queries on the install workload where a host's packages are so long that their microseconds pass 32 bits."""

import duckdb
import pytest

from driftledger.operators import metrics
from driftledger.operators.chunking import rabin_blocks
from driftledger.plans import catalog, workloads as w
from test_queries import canon

QUERIES = """cache_occupancy fig_busy_install fig_held_install fig_lag_install fig_stages_install m_busy_fraction m_lag_curve m_lag_file
m_lag_summary m_queue_len m_stage_curves pipe_serial pipe_tandem tab_dedup_install tab_dedup_install_fixed tab_overhead_install
throttle_50 throttle_67 throttle_75""".split()


@pytest.fixture(scope="module")
def long_packages(spark, tmp_path_factory):
    """2,700 large files by their count of characters, of which each host has over 2,300; texts are short, some alike, one empty and one null."""
    folder = tmp_path_factory.mktemp("long")
    text = "CASE WHEN id = 5 THEN '' WHEN id = 7 THEN NULL ELSE repeat(concat('text ', id % 1500, ' '), cast(id % 40 AS int)) END"
    docs = spark.range(2_800).selectExpr("id AS doc_id", f"{text} AS text", "'en' AS lang", "concat('src', id % 20) AS source", "if(id < 100, 100L, 6000L) AS n_chars")
    docs.coalesce(3).write.parquet(f"{folder}/documents.parquet")
    return str(folder)


@pytest.mark.parametrize("name", QUERIES)
def test_long_packages(spark, long_packages, name):
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM read_parquet('{long_packages}/documents.parquet/*.parquet')")
    got, want = catalog.QUERIES[name](spark, long_packages).toPandas(), con.execute(catalog.ORACLES[name]).df()
    assert len(got) and sorted(got.columns) == sorted(want.columns)
    numbers = [c for c in got.columns if got[c].dtype != object and want[c].dtype != object]
    got[numbers], want[numbers] = got[numbers].astype(float), want[numbers].astype(float)
    assert canon(got) == canon(want)


def test_contents_are_cut_once_and_not_shuffled(spark, sf):
    """The cutter gets each path's content once, straight from the table, however many hosts have it."""
    given = []

    def cutter(df):
        given.append(df)
        return rabin_blocks(df)

    work = w.Work(spark, sf, "install", cutter)
    paths = given[0].select("path").collect()
    assert len(given) == 1 and len(paths) == len(set(paths)) < work.files.count()
    assert "Exchange" not in given[0]._jdf.queryExecution().executedPlan().toString()


def test_unique_bytes_combine_by_digest(spark):
    """One exchange of digests, after a partial aggregate; hosts without a name are one host."""
    rows = [(1, "a", 3), (1, "a", 3), (2, "a", 3), (1, "b", 5), (2, "c", 7), (2, "c", 7), (None, "d", 11), (None, "e", 13), (1, "e", 13), (3, "a", 3)]
    df = metrics.unique_duplicate(spark.createDataFrame(rows, "vm long, digest string, len long"))
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert "Window" not in plan and plan.count("hashpartitioning(digest") == 1
    assert {tuple(r) for r in df.collect()} == {(1, 5, 19), (2, 14, 3), (3, 0, 3), (None, 11, 13)}
