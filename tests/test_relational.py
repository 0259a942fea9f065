"""Relational queries on small tables made for them."""

import duckdb
import pytest
from tests.test_registry import rows

from termlattice.queries import core, relational


def test_lateral_join_keeps_its_order(spark, tmp_path):
    """The dearest order of each customer, with rows in any order, prices that tie and keys that are null."""
    customers = [(c, f"c{c}", 1, 0.0, "x") for c in (1, 2, 3, 4, 4, None)]
    orders = [(k, 1 + k % 3, "O", float(k * 37 % 50), None, "p") for k in range(300)]
    orders += [(None, 4, "O", 5.0, None, "p"), (900, 4, "O", 5.0, None, "p"), (901, 4, "O", 5.0, None, "p"), (902, 4, "O", None, None, "p")]
    spark.createDataFrame(customers, "c_custkey long, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string").write.parquet(f"{tmp_path}/customer.parquet")
    spark.createDataFrame(orders, "o_orderkey long, o_custkey long, o_orderstatus string, o_totalprice double, o_orderdate timestamp, o_orderpriority string").repartition(3).write.parquet(f"{tmp_path}/orders.parquet")
    df = relational.QUERIES["rel_r17_lateral"](spark, str(tmp_path))
    con = duckdb.connect()
    for name in ("customer", "orders"):
        con.execute(f"create view {name} as select * from '{tmp_path}/{name}.parquet/*.parquet'")
    cursor = con.execute(relational.ORACLES["rel_r17_lateral"])
    columns = [c[0] for c in cursor.description]
    assert rows(df.columns, [tuple(r) for r in df.collect()]) == rows(columns, cursor.fetchall())
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    window = next(line for line in plan.splitlines() if "row_number()" in line)
    assert "o_totalprice" in window and "DESC" in window


@pytest.mark.parametrize("name", ["sample_correlation", "sample_correlation_apriori"])
def test_samples_keep_keywords_beyond_the_sixty_of_the_sql(spark, tmp_path, name):
    """Pairs of a sample's keywords stay, however low these rank among the terms of all best documents; the SQL ends at 60."""
    texts = [" ".join(["thintion"] + [f"own{chr(97 + i // 26)}{chr(97 + i % 26)}{c}" for c in "xy"] * 10) for i in range(50)] + ["plain words"] * 50
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    con = duckdb.connect()
    con.execute(f"create view documents as select * from '{tmp_path}/documents.parquet/*.parquet'")
    found = core.QUERIES[name](spark, str(tmp_path))
    got = rows(found.columns, [tuple(r) for r in found.collect()])
    whole, cut = con.execute(core.ORACLES[name].replace("limit 60", "limit 1000")), con.cursor().execute(core.ORACLES[name])
    columns = [c[0] for c in whole.description]
    assert got == rows(columns, whole.fetchall())
    assert set(rows(columns, cut.fetchall())) < set(got)
