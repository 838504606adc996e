"""The frequency query keeps frequencies current without the rest of the state."""
import os

import pytest


def test_frequencies_need_no_patterns(spark, monkeypatch):
    import duckdb

    import __spark_entry__ as e
    from annocorr.plans import methods

    d = "/root/testdata/sf0.001"
    if not os.path.isdir(d):
        pytest.skip("tables are not here")
    con = duckdb.connect()
    for t in ("region", "nation", "customer", "orders", "lineitem"):
        con.execute(f"create view {t} as select * from read_parquet('{d}/{t}.parquet')")
    monkeypatch.setattr(methods.mt, "build_state", lambda *_, **__: pytest.fail("patterns are mined for frequencies"))
    assert sorted(map(tuple, e.queries()["ann_freq"](spark, d).select("ann", "n").collect())) == sorted(con.sql(e.oracle_sql()["ann_freq"]).fetchall())
