import duckdb
import pytest

from gridloom.plans import workloads

SF = "/root/testdata/sf0.01"


@pytest.mark.parametrize("name", ["q_cost_compare", "q_cost_inside_fraction", "q_cost_io", "q_cost_level_fractions", "q_cost_sort"])
def test_costs_read_a_table_and_match_sql(spark, name):
    df = workloads.queries()[name](spark, SF)
    assert any(f.endswith("orders.parquet") for f in df.inputFiles())
    assert "FileScan parquet" in df._jdf.queryExecution().executedPlan().toString()
    con = duckdb.connect()
    con.execute(f"CREATE VIEW orders AS SELECT * FROM read_parquet('{SF}/orders.parquet')")
    cur = con.execute(workloads.oracle_sql()[name])
    at = [[c[0] for c in cur.description].index(k) for k in df.columns]
    want, got = sorted(tuple(r[i] for i in at) for r in cur.fetchall()), sorted(tuple(r) for r in df.collect())
    assert got == want and got
