"""Saved versions, and specifications read from SQL."""

import pytest

from joinreservoir.operators.maintain import JoinSynopsis
from joinreservoir.operators.state import load, restore, save
from joinreservoir.plans import workloads as wl
from joinreservoir.plans.parse import from_sql
from joinreservoir.plans.spec import SpecError, SynopsisSpec


def test_a_saved_synopsis_goes_on(spark, tmp_path):
    folder = str(tmp_path / "state")
    s = JoinSynopsis(wl.example(spark), SynopsisSpec("wor", m=4))
    save(s, folder)
    back = restore(spark, folder, wl.EXAMPLE_JOINS)
    assert back.size == 76 and back.sample.count() == 4
    assert back.apply({"r1": spark.createDataFrame([(2, 4)], "a int, rid long")}) == {"new_r1": 18}
    save(back, folder)
    assert load(spark, folder)[0] == 1 and load(spark, folder, 0)[2]["size"] == 76


def test_sql_front_end(spark):
    spark.createDataFrame([(1, 5), (2, 6)], "k int, v int").createOrReplaceTempView("parse_a")
    spark.createDataFrame([(1, 5), (3, 6)], "k int, v int").createOrReplaceTempView("parse_b")
    spec = from_sql(spark, "SELECT * FROM parse_a x, parse_b y WHERE x.k = y.k AND abs(x.v - y.v) < 3 AND y.v > 4")
    assert sorted(p.op for p in spec.joins) == ["=", "band"] and set(spec.filters) == {"y"}
    with pytest.raises(SpecError):
        from_sql(spark, "SELECT * FROM parse_a x LEFT JOIN parse_b y ON x.k = y.k")
    with pytest.raises(SpecError):
        from_sql(spark, "SELECT * FROM parse_a x, parse_b y WHERE x.k + y.k = 3")
