"""Every query that has a SQL twin gives the same rows as DuckDB."""

import datetime
import decimal
import glob
import math
import os

import duckdb
import pytest

from idlink.plans import methods, relational

SF = "/root/testdata/sf0.001"
QUERIES, SQL = {**methods.QUERIES, **relational.QUERIES}, {**methods.SQL, **relational.SQL}
#: Those that take long are run whole in test_explore_end.py.
SLOW = {"explore_history", "policy_budget_sweep"}


@pytest.fixture(scope="module")
def con():
    con = duckdb.connect()
    for p in glob.glob(f"{SF}/*.parquet"):
        con.sql(f"CREATE VIEW {os.path.basename(p)[:-8]} AS SELECT * FROM '{p}'")
    return con


def plain(v):
    if v is None:
        return "NULL"
    if isinstance(v, float):
        return "nan" if math.isnan(v) else f"{v:.9g}"
    if isinstance(v, decimal.Decimal):
        return str(v.normalize())
    if isinstance(v, list | tuple):
        return "[" + ",".join(map(plain, v)) + "]"
    if isinstance(v, datetime.date):
        return v.isoformat()
    return str(v)


@pytest.mark.parametrize("name", sorted(SQL))
def test_equals_sql(spark, con, name):
    df = QUERIES[name](spark, SF)
    cols = sorted(df.columns)
    expected = con.sql(SQL[name])
    assert cols == sorted(expected.columns)
    at = [expected.columns.index(c) for c in cols]
    assert sorted(tuple(plain(r[c]) for c in cols) for r in df.collect()) == sorted(tuple(plain(r[i]) for i in at) for r in expected.fetchall())


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(SQL) - SLOW))
def test_gives_rows(spark, name):
    assert QUERIES[name](spark, SF).count() > 0


def test_entry_runs(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())
