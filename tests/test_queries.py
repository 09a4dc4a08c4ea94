"""Queries against their SQL twins on the smallest tables (a cross-section; the driver runs all)."""
import glob
import os
import subprocess
import sys

import duckdb
import pytest

import __spark_entry__ as entry

NAMES = ["prefix_scan_w1", "prefix_probe_bulk_w2", "ta_w3", "fa_w4d", "prefix_scan_w7", "score_weighted_w2", "ta_report_w1", "prefix_scan_audit_w1", "lambda_curve_w1", "prefix_ends_w1",
         "ends_bitmap", "example1_ta", "example2_prefix_probe_turns", "example_trace", "lemma3_ratio", "stream_session", "stream_owners", "stream_topk", "op_join_asof", "op_lateral", "op_pivot", "access_source", "dominance_w1"]


@pytest.fixture(scope="module")
def con(sf):
    c = duckdb.connect()
    for f in glob.glob(f"{sf}/*.parquet"):
        c.execute(f"CREATE VIEW {os.path.basename(f)[:-8]} AS SELECT * FROM '{f}'")
    return c


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_sql(spark, sf, con, name):
    got = entry.queries()[name](spark, sf)
    cols = sorted(got.columns)
    rows = sorted(tuple(str(x) for x in r) for r in got.select(*cols).collect())
    want = con.execute(entry.oracle_sql()[name])
    at = [x[0] for x in want.description]
    assert sorted(at) == cols
    assert rows == sorted(tuple(str(r[at.index(c)]) for c in cols) for r in want.fetchall())


FROM_TABLES = ["access_source", "ends_choice"] + [f"example{i}_{m}" for i in (1, 2) for m in ("fa", "ta", "prefix_scan", "prefix_probe_turns", "prefix_probe_snapshot")]


@pytest.mark.parametrize("name", FROM_TABLES)
def test_query_reads_given_tables(spark, sf, con, name):
    assert "lineitem" in entry.oracle_sql()[name]
    test_query_equals_sql(spark, sf, con, name)


def test_entry_returns_the_flagship(spark):
    assert entry.entry(spark).count() == 20


def test_experiment_rows(spark):
    from ranklists.plans import experiments

    rows = experiments.run(spark, "E7", seeds=(1,), xs=(3,), n=2000).collect()
    cost = {(r.method, r.variant): r.exec_cost for r in rows}
    assert len(rows) == 5 and cost["prefix_scan", "owners"] <= cost["ta", "always"]


def test_queries_can_be_read_without_a_session():
    """A fresh interpreter, as the drivers use: nothing at import may ask for a session."""
    repo = os.path.dirname(os.path.abspath(entry.__file__))
    code = "import __spark_entry__ as e; q = e.queries(); s = e.oracle_sql(); assert q and set(s) <= set(q); from pyspark import SparkContext; assert SparkContext._active_spark_context is None"
    got = subprocess.run([sys.executable, "-c", code], cwd=repo, capture_output=True, text=True, timeout=120)
    assert got.returncode == 0, got.stderr
