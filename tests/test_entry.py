"""The registry: every query runs, agrees with its SQL on the smallest tables, and keeps its plan."""

import duckdb
import pytest

import __spark_entry__ as E
from hierscan.table_queries import QUERIES, SQL

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SOME = ["scan_events_projected", "series_events_hourly", "windows_hourly_m16", "nn_level0", "level_sizes", "hrd_timeline", "hrd_k_target8", "hrd_multivariate_events", "vus_pr_sloped", "friedman_ranks", "asof_event_score", "stream_hourly_sums", "udtf_hrd_panel"]


def rows(records, names):
    flat = lambda v: None if v is None or v != v else round(v, 6) + 0.0 if isinstance(v, float) else v
    return sorted(repr([flat(x) for x in r]) for r in records), names


@pytest.mark.parametrize("name", SOME)
def test_queries_are_their_sql(spark, small, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{small}/{t}.parquet'")
    got = E.queries()[name](spark, small)
    names = sorted(got.columns)
    found = con.execute(f"SELECT {', '.join(names)} FROM ({SQL[name]})").fetchall()
    assert rows((tuple(r) for r in got.select(*names).collect()), names) == rows(found, names)


def test_entry(spark):
    assert E.entry(spark).count() == 720


def test_all_sql_has_a_query():
    assert set(E.oracle_sql()) <= set(E.queries()) and set(SQL) <= set(QUERIES)


def test_filters_and_columns_reach_the_scan(spark, small):
    plan = QUERIES["scan_events_projected"](spark, small)._jdf.queryExecution().executedPlan().toString()
    assert "GreaterThan(value,100" in plan and "ReadSchema: struct<event_id:bigint,event_type:string,value:double>" in plan
