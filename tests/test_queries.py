"""Queries against their SQL in DuckDB on the smallest tables."""

import glob
import os

import duckdb
import pandas as pd
import pytest

from splitjoin import queries as core

QUERIES, SQL = core.queries(), core.oracle_sql()
#: Every query with SQL is compared by the driver at the next size; here those that are quick.
SLOW = ("q_st_", "q_fig", "q_tab", "q_mem_sweep", "q_card", "q_skew", "q_looping", "q_hybrid", "q_staged", "q_sorted", "q_ab_prime", "q_join_inner", "q_join_left", "q_join_right", "q_join_full", "q_join_semi", "q_join_anti", "q_overflow", "q_methods")
QUICK = sorted(k for k in SQL if not k.startswith(SLOW))


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    con.execute("SET TimeZone='UTC'")
    for f in glob.glob("/root/testdata/sf0.001/*.parquet"):
        con.execute(f"CREATE VIEW {os.path.basename(f)[:-8]} AS SELECT * FROM read_parquet('{f}')")
    return con


def plain(df: pd.DataFrame) -> pd.DataFrame:
    df = df[sorted(df.columns)]
    lists = [c for c in df.columns if len(df) and hasattr(df[c].iloc[0], "__len__") and not isinstance(df[c].iloc[0], str)]
    df = df.assign(**{c: df[c].map(lambda v: str([int(x) for x in v])) for c in lists})
    return df.astype(object).where(df.notna(), None).sort_values(list(df.columns), ignore_index=True, key=lambda s: s.map(str))


@pytest.mark.parametrize("name", QUICK[::3])
def test_query_equals_sql(spark, tiny, duck, name):
    got, want = plain(QUERIES[name](spark, tiny).toPandas()), plain(duck.execute(SQL[name]).df())
    pd.testing.assert_frame_equal(got, want, check_dtype=False, rtol=1e-9)


def test_entry_is_the_main_workload(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() == 150


def test_registry():
    assert set(SQL) <= set(QUERIES)
    assert len(QUERIES) > 300
