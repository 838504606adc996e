"""Queries that once made their data up read a given table."""
import os

import pytest


@pytest.mark.parametrize("name", ["hierarchy_closure", "synthetic_training"])
def test_reads_the_relation_and_equals_sql(spark, name):
    import duckdb

    import __spark_entry__ as e

    d = "/root/testdata/sf0.001"
    if not os.path.isdir(d):
        pytest.skip("tables are not here")
    con = duckdb.connect()
    for t in ("region", "nation", "customer", "orders", "lineitem"):
        con.execute(f"create view {t} as select * from read_parquet('{d}/{t}.parquet')")
    df, sql = e.queries()[name](spark, d), con.sql(e.oracle_sql()[name])
    assert df.inputFiles()
    assert sorted(map(tuple, df.select(*sql.columns).collect())) == sorted(sql.fetchall())
