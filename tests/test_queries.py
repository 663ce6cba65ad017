"""A few registered queries against DuckDB, whole tables of the smallest size."""

import os

import duckdb
import pytest

import __spark_entry__ as entry

SF = "/root/testdata/sf0.001"
NAMES = ["crj_sum_le_pushdown", "crj_min_eq_pushdown", "crj_ties", "crj_outer_full", "skyband_two", "stop_depth_any", "remainder_negative", "op_window_running", "op_join_as_of"]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for f in os.listdir(SF):
        con.execute(f"create view {f.split('.')[0]} as select * from '{SF}/{f}'")
    return con


@pytest.mark.skipif(not os.path.isdir(SF), reason="no test data here")
@pytest.mark.parametrize("name", NAMES)
def test_matches_sql(spark, duck, name):
    got, want = entry.queries()[name](spark, SF).toPandas(), duck.execute(entry.oracle_sql()[name]).df()
    cols = sorted(got.columns)
    assert cols == sorted(want.columns)
    rows = lambda d: sorted(map(repr, d[cols].astype(object).where(d[cols].notna(), None).map(lambda x: float(x) if isinstance(x, (int, float)) else x).itertuples(index=False, name=None)))
    assert rows(got) == rows(want)


def test_every_oracle_has_its_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())
