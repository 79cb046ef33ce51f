"""Queries that made up their data read a given table, with the results of their SQL."""

import math
import os

import duckdb
import pytest

from keyset.plans import registry

D = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name", ["op_datasource_zipf", "op_range", "op_values", "t12_break_even", "t13_choose_df_max", "t2_boundary_ranks", "t3_p_very", "t4_p_frequent"])
def test_reads_a_table(spark, name):
    run, sql = registry.ALL[name]
    sql = sql() if callable(sql) else sql
    made = run(spark, D)
    assert made.inputFiles()
    db = duckdb.connect()
    for f in os.listdir(D):
        db.execute(f"create view {f.removesuffix('.parquet')} as select * from '{D}/{f}'")
    order = lambda rows: sorted(map(tuple, rows), key=repr)
    got, want = order(made.collect()), order(db.execute(sql).fetchall())
    assert got and len(got) == len(want)
    for x, y in zip(got, want, strict=True):
        assert all(a == b or (isinstance(a, float) and math.isclose(a, b, rel_tol=1e-9)) for a, b in zip(x, y, strict=True))
