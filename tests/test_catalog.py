"""The registry, and a sample of queries against their SQL."""

import os
import subprocess
import sys

import duckdb
import pytest

from outerskew import catalog
from outerskew.sources import tables

SF = "/root/testdata/sf0.01"
SAMPLE = ("w3_split_counted", "kind_full_counted_query", "edge_residual_both", "edge_null_safe", "probe_counters_split_counted_100", "movement_split_duplicate_rowid_100", "join_asof", "stream_window_session", "stream_late", "stream_stream_outer", "edge_dup_r_keys_ordered", "movement_delivery_broadcast", "triples_split_counted", "nat_part_events_dup_split_duplicate_rowid")


@pytest.fixture(scope="module")
def db():
    c = duckdb.connect()
    for t in os.listdir(SF):
        c.execute(f"create view {t[:-8]} as select * from '{SF}/{t}'")
    return c


def test_registry_is_whole():
    q, sql = catalog.queries(), catalog.oracle_sql()
    assert set(sql) <= set(q) and len(q) > 290
    assert set(q) - set(sql) <= {"agg_approx_distinct", "agg_hll_sketch", "fn_hash"}


def test_names_are_listed_without_a_session():
    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    done = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; print(len(e.queries()), len(e.oracle_sql()))"], cwd=root, capture_output=True, text=True, timeout=120)
    assert done.returncode == 0, done.stderr


@pytest.mark.parametrize("name", SAMPLE)
def test_equals_sql(spark, db, name):
    equals(spark, db, SF, name)


def equals(spark, db, sf_dir, name):
    key = lambda t: tuple((x is None, str(x)) for x in t)
    df = catalog.queries()[name](spark, sf_dir)
    r = db.execute(catalog.oracle_sql()[name])
    at = [df.columns.index(c[0]) for c in r.description]
    assert sorted([tuple(row[i] for i in at) for row in df.collect()], key=key) == sorted(r.fetchall(), key=key)


def test_join_broadcast_is_bounded(spark, db, monkeypatch):
    """Orders are broadcast within the bounds only; beyond them the same rows come by a shuffle."""
    plan = lambda df: df._jdf.queryExecution().executedPlan().toString()
    query, auto = catalog.queries()["join_broadcast"], spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        assert "BroadcastHashJoin" in plan(query(spark, SF))
        monkeypatch.setattr(tables, "BROADCAST_ROWS", 14_999)
        shuffled = query(spark, SF)
        assert "Broadcast" not in plan(shuffled)
        assert sorted(map(tuple, shuffled.collect())) == sorted(db.execute(catalog.oracle_sql()["join_broadcast"]).fetchall())
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", auto)


DERIVED = ("agg_outer_preserving", "balance_100", *(f"count_{m}_{skew}" for m, skew in (("duplicate", "0"), ("counted_query", "100"), ("duplicate_rowid", "125"), ("key_semijoin", "0"))), "heavy_exact_125", "topk_keys", "probe_counters_counted_query_100")


@pytest.mark.parametrize("name", DERIVED)
def test_derived_keys_of_other_sizes(spark, name):
    """The SQL's derived keys don't depend on the number of orders, nor do the queries'."""
    small = os.path.join(os.path.dirname(SF), "sf0.001")
    c = duckdb.connect()
    for t in ("orders", "lineitem"):
        c.execute(f"create view {t} as select * from '{small}/{t}.parquet'")
    equals(spark, c, small, name)
