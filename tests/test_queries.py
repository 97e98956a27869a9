"""A choice of queries against their SQL at the smallest scale, the plans of the index, and the entry point."""

import os

import duckdb
import pytest

import __spark_entry__ as entry_points
from joinreservoir import queries as library

SF = "/root/testdata/sf0.001"
CHOICE = ["wx_size", "wz_size", "wb_d300_size", "wi_size", "wbu_at_positions", "wx_delta_new_results", "op_join_band_count", "op_win_locate", "op_agg_rollup", "st_session", "fk_check_labels_documents", "op_join_asof", "op_fn_array"]
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="no test tables")


@pytest.fixture(scope="module")
def db():
    c = duckdb.connect()
    c.sql("SET timezone = 'UTC'")
    for f in os.listdir(SF):
        c.sql(f"CREATE VIEW {f.removesuffix('.parquet')} AS SELECT * FROM '{SF}/{f}'")
    return c


@pytest.mark.parametrize("name", CHOICE)
def test_query_equals_sql(spark, db, name):
    got, want = library.queries()[name](spark, SF), db.sql(library.oracle_sql()[name])
    columns = sorted(got.columns)
    assert columns == sorted(want.columns)
    rows = sorted(map(str, (tuple(r) for r in got.select(*columns).collect())))
    assert rows == sorted(map(str, want.select(*columns).fetchall()))


def test_every_oracle_has_a_query():
    assert set(entry_points.oracle_sql()) <= set(entry_points.queries())


def test_no_nested_loop_on_the_index_path(spark):
    from joinreservoir.operators.index import JoinIndex
    from joinreservoir.plans import workloads as wl

    for w in (wl.WX, wl.wb(300), wl.WI):
        plan = JoinIndex(w.spec(spark, SF), rids=False).weighted(w.root, None)._jdf.queryExecution().toString()
        assert "NestedLoop" not in plan and "Cartesian" not in plan


def test_entry(spark):
    assert entry_points.entry(spark).count() == 1000
