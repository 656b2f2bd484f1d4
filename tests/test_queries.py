"""Every query of the package against its SQL on the smallest tables, and the driver's contract."""

import decimal
import math

import pytest

import __spark_entry__ as entry
from viewkeeper import experiments, oracles, workloads
from viewkeeper.operators import relational
from viewkeeper.streaming import refresh as streaming

QUERIES = workloads.queries() | experiments.queries() | relational.queries() | streaming.queries()
SQL = oracles.oracle_sql() | relational.oracle_sql() | streaming.oracle_sql()


def plain(v):
    if v is None or isinstance(v, float) and math.isnan(v):
        return None
    if isinstance(v, float):
        return repr(round(v, 9) + 0.0)
    if isinstance(v, decimal.Decimal):
        return str(v.normalize()) if v else "0"
    return str(v)


@pytest.mark.parametrize("name", sorted(SQL))
def test_query_equals_sql(spark, sf, duck, name):
    df = QUERIES[name](spark, sf)
    columns = sorted(df.columns)
    got = sorted((tuple(plain(r[c]) for c in columns) for r in df.collect()), key=str)
    found = duck.execute(SQL[name])
    names = [d[0] for d in found.description]
    assert sorted(names) == columns
    want = sorted((tuple(plain(r[names.index(c)]) for c in columns) for r in found.fetchall()), key=str)
    assert got == want


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(SQL)))
def test_query_without_sql_runs(spark, sf, name):
    assert QUERIES[name](spark, sf).count() > 0


def test_contract(spark):
    assert set(entry.oracle_sql()) <= set(entry.queries()) and set(QUERIES) <= set(entry.queries())
    df = entry.entry(spark)
    assert df.columns == ["l_orderkey", "revenue", "n_lines"] and df.count() == 1610


def test_whole_tables_are_read(spark, sf, duck):
    size = lambda t: duck.execute(f"SELECT count(*) FROM {t}").fetchone()[0]
    assert QUERIES["fn_math_whole"](spark, sf).count() == size("lineitem")
    assert QUERIES["join_range_events_whole"](spark, sf).select("event_id").distinct().count() == size("events")
    assert sum(r["n"] for r in QUERIES["join_left_right_whole"](spark, sf).collect()) == size("orders SEMI JOIN customer ON o_custkey = c_custkey")
