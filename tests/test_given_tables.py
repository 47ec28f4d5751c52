"""Queries that once made their rows up read a given table and equal their SQL."""

import duckdb
import pytest
from blockfold.plans import registry

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name, table", [("null_policy", "events"), ("plan_pushdown", "lineitem")])
def test_reads_its_table(spark, name, table):
    got = registry.queries()[name](spark, SF)
    con = duckdb.connect()
    con.execute(f"create view {table} as select * from '{SF}/{table}.parquet'")
    assert any(f.endswith(f"{table}.parquet") for f in got.inputFiles())
    assert [tuple(r) for r in got.collect()] == con.execute(registry.oracle_sql()[name]).fetchall()
