"""The entry points and a sample of registered queries against their SQL."""

import duckdb
import pytest

import __spark_entry__ as entry_points

SF = "/root/testdata/sf0.001"
TABLES = ["region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations"]


def test_entry(spark):
    got = entry_points.entry(spark)
    assert got.columns == ["filter", "criterion", "size"] and [r.filter for r in got.collect()] == ["p_type = 'MEDIUM'"]


def test_every_oracle_has_a_query():
    assert set(entry_points.oracle_sql()) <= set(entry_points.queries())


@pytest.mark.parametrize("name", ["base_profile", "atomic_filters", "filters_levelwise", "top_entries", "filter_risk", "validation_verdicts", "kendall_lists", "stream_session"])
def test_query_gives_what_its_sql_gives(spark, name):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    got = entry_points.queries()[name](spark, SF)
    names = sorted(got.columns)
    want = con.sql(entry_points.oracle_sql()[name])
    assert sorted(want.columns) == names
    assert sorted(map(repr, (tuple(r) for r in got.select(*names).collect()))) == sorted(map(repr, want.select(*[f'"{c}"' for c in names]).fetchall()))


def test_queries_need_no_session():
    import os
    import subprocess
    import sys

    here = os.path.dirname(os.path.abspath(entry_points.__file__))
    got = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; print(len(e.queries()) >= len(e.oracle_sql()) > 100)"], cwd=here, capture_output=True, text=True, timeout=120)
    assert got.stdout.strip() == "True", got.stderr[-500:]
