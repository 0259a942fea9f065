"""Every registered query with SQL against DuckDB on the smallest tables."""

import math
import os

import duckdb
import pytest

import __spark_entry__ as entry
from termlattice.plans import workloads

SF = "/root/testdata/sf0.001"
QUERIES, SQL = entry.queries(), entry.oracle_sql()


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    con.execute("set timezone='UTC'")
    for f in os.listdir(SF):
        con.execute(f"create view {f.removesuffix('.parquet')} as select * from '{SF}/{f}'")
    return con


def plain(v):
    if v is None or isinstance(v, float) and math.isnan(v):
        return ""
    if isinstance(v, (int, float)) and not isinstance(v, bool) or type(v).__name__ == "Decimal":
        return f"{float(v):.6f}"
    return str(v)


def rows(columns, data):
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    return sorted(tuple(plain(r[i]) for i in order) for r in data)


@pytest.mark.parametrize("name", sorted(SQL))
def test_query_equals_sql(spark, duck, name):
    df = QUERIES[name](spark, SF)
    cursor = duck.execute(SQL[name])
    columns = [c[0] for c in cursor.description]
    assert sorted(df.columns) == sorted(columns)
    assert rows(df.columns, [tuple(r) for r in df.collect()]) == rows(columns, cursor.fetchall())


@pytest.mark.parametrize("name", sorted(n for n in set(QUERIES) - set(SQL) if not n.startswith(("op", "pipeline", "wl_", "cost"))))
def test_query_without_sql_runs(spark, name):
    assert QUERIES[name](spark, SF).count() > 0


TIMED = {6: {"cube"}, 7: {"apriori"}, 8: {"cube"}, 9: {"apriori"}, 10: {"cube"}, 11: {"apriori"}}


@pytest.mark.parametrize("i", sorted(TIMED))
def test_timed_workloads(spark, i):
    """Times vary; the runs that they are of, their passes and their numbers of sets don't."""
    rows = QUERIES[f"wl_w{i}"](spark, SF).collect()
    keys = [(r["engine"], r["collection"], r["d"], r["level"]) for r in rows]
    assert len(set(keys)) == len(keys) and {k[0] for k in keys} == TIMED[i] and {k[3] for k in keys} == {2, 3}
    assert all(r["seconds"] > 0 and r["passes"] == (r["level"] if r["engine"] == "apriori" else 1) for r in rows)
    assert all(0 < r["rows"] <= (10 if i < 10 else 10**4) for r in rows if r["collection"] != "long_docs")
    wanted = {8: {"documents"}, 9: {"documents"}, 10: set(workloads.SAMPLED), 11: set(workloads.SAMPLED)}.get(i, set(workloads.TIMED))
    assert {k[1] for k in keys} == wanted


def test_stability_and_cost_report(spark):
    steady = QUERIES["wl_w16"](spark, SF)
    assert steady.columns == ["engine", "cv"] and {r["engine"] for r in steady.collect()} == {"cube", "apriori"}
    rows = QUERIES["cost_report"](spark, SF).collect()
    assert {(r["engine"], r["measure"]) for r in rows} == {("cube", "slope"), ("apriori", "slope"), ("cube", "cv"), ("apriori", "cv"), ("cube : apriori", "ratio")}
    assert all(r["value"] is not None for r in rows if r["measure"] == "ratio")


def test_entry(spark):
    assert entry.entry(spark).columns == ["rank", "combination", "score"]
