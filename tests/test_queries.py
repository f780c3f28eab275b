"""Registered queries against their DuckDB equivalents; the quick ones (all of them run in the driver's own comparison)."""

import glob
import os

import duckdb
import pytest

import __spark_entry__ as entry

QUICK = ["net_", "zone_roles", "zone_attr", "zone_visited", "zone_edge", "rel_", "io_parquet", "io_text", "stream_visits", "stream_without", "lop_contracted_arcs"]
NAMES = [n for n in entry.oracle_sql() if any(n.startswith(q) for q in QUICK)]


def rows(values, columns):
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    return sorted((tuple(round(float(r[i]), 6) if isinstance(r[i], float) else str(r[i]) for i in order) for r in values), key=str)


@pytest.fixture(scope="module")
def duck(tiny):
    con = duckdb.connect()
    for path in glob.glob(f"{tiny}/*.parquet"):
        con.sql(f"CREATE VIEW {os.path.basename(path)[:-8]} AS SELECT * FROM '{path}'")
    return con


@pytest.mark.parametrize("name", NAMES)
def test_query(spark, tiny, duck, name):
    df = entry.queries()[name](spark, tiny)
    want = duck.sql(entry.oracle_sql()[name])
    assert sorted(df.columns) == sorted(want.columns)
    assert rows([tuple(r) for r in df.collect()], df.columns) == rows(want.fetchall(), want.columns)


@pytest.mark.parametrize("name", ["io_data_source", "sssp_recursive_sql"])
def test_data_come_from_tables(spark, tiny, small, duck, name):
    """Equal to the SQL, and another table gives another result."""
    df = entry.queries()[name](spark, tiny)
    got = rows([tuple(r) for r in df.collect()], df.columns)
    want = duck.sql(entry.oracle_sql()[name])
    assert got == rows(want.fetchall(), want.columns)
    other = entry.queries()[name](spark, small)
    assert got != rows([tuple(r) for r in other.collect()], other.columns)


def test_recursive_sql_reaches_all(spark, tmp_path):
    """Nations that trade with the next one only: the last is more hops away than any bound would be set for."""
    con, n = duckdb.connect(), 12
    tables = {
        "nation": f"SELECT CAST(i AS INTEGER) AS n_nationkey, CAST(i // 5 AS INTEGER) AS n_regionkey FROM range({n}) r(i)",
        "customer": f"SELECT i AS c_custkey, CAST(i AS INTEGER) AS c_nationkey FROM range({n}) r(i)",
        "supplier": f"SELECT i AS s_suppkey, CAST(i AS INTEGER) AS s_nationkey FROM range({n}) r(i)",
        "orders": f"SELECT i AS o_orderkey, i AS o_custkey FROM range({n}) r(i)",
        "lineitem": f"SELECT i AS l_orderkey, i + 1 AS l_suppkey, CAST(9 AS DOUBLE) AS l_quantity FROM range({n - 1}) r(i)",
    }
    for name, rows_of in tables.items():
        con.sql(f"COPY ({rows_of}) TO '{tmp_path}/{name}.parquet'")
        con.sql(f"CREATE VIEW {name} AS SELECT * FROM '{tmp_path}/{name}.parquet'")
    want = [(i, i * (1 + 100000 // 10)) for i in range(n)]
    assert sorted(tuple(r) for r in entry.queries()["sssp_recursive_sql"](spark, str(tmp_path)).select("node", "cost").collect()) == want
    assert sorted(con.sql(entry.oracle_sql()["sssp_recursive_sql"]).select("node, cost").fetchall()) == want
