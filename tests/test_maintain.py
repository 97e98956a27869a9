"""Maintained samples against the whole join."""

import random

import pytest
from pyspark.sql import functions as F

from joinreservoir.operators import baseline
from joinreservoir.operators.index import JoinIndex
from joinreservoir.operators.maintain import JoinSynopsis, normalise
from joinreservoir.plans import workloads as wl
from joinreservoir.plans.spec import JoinPred, QuerySpec, SynopsisSpec

KINDS = [SynopsisSpec("wor", m=8), SynopsisSpec("wr", m=8), SynopsisSpec("bernoulli", p=0.2)]


def frames(spark, rows):
    return {a: spark.createDataFrame(r, "k int, g int, rid long") for a, r in rows.items()}


@pytest.mark.parametrize("kind", KINDS, ids=lambda k: k.kind)
@pytest.mark.parametrize("op", ["=", "band", "<="])
def test_inserts_and_deletes(spark, kind, op):
    if op != "=" and kind.kind != "wor":
        pytest.skip("one kind is enough for bands and comparisons")
    r = random.Random(5)
    rows = {a: [(r.randrange(4), r.randrange(3), i) for i in range(9)] for a in "abc"}
    joins = [JoinPred("a", "k", op, "b", "k", 2), JoinPred("b", "g", "=", "c", "g")]
    now = {a: x[:4] for a, x in rows.items()}
    s = JoinSynopsis(QuerySpec(frames(spark, now), joins), kind)
    steps = [({"a": rows["a"][4:], "c": rows["c"][4:6]}, {}), ({"b": rows["b"][4:]}, {"a": rows["a"][1:3]}), ({}, {"b": rows["b"][:7], "c": rows["c"][:2]})]
    for new, gone in steps:
        s.apply(frames(spark, new), frames(spark, gone))
        now = {a: [x for x in now[a] if x not in gone.get(a, [])] + new.get(a, []) for a in now}
        spec = QuerySpec({a: spark.createDataFrame(x, "k int, g int, rid long") for a, x in now.items()}, joins)
        join = {tuple(x) for x in baseline.full_join(spec).select("a__rid", "b__rid", "c__rid").collect()}
        held = [tuple(x)[1:] for x in s.sample.select("slot", "rid_a", "rid_b", "rid_c").collect()]
        assert s.size == len(join) and set(held) <= join
        if kind.kind == "wor":
            assert len(held) == len(set(held)) == min(8, len(join))
        elif kind.kind == "wr":
            assert len(held) == (8 if join else 0)
        if kind.kind != "wor" or new != steps[1][0]:
            continue
        fresh = JoinIndex(spec)
        for (c, p), b in s.index._blocks.items():
            columns = [*fresh.columns(c), "n", "w"]
            assert b.total == (len(join) if p is None else sum(r["w"] for r in fresh.blocks(c, p).rows().collect()))
            assert {tuple(x) for x in b.rows().where("w > 0").select(*columns).collect()} == {tuple(x) for x in fresh.blocks(c, p).rows().where("w > 0").select(*columns).collect()}
    assert s.read().count() == len(held)


def test_all_results_when_the_sample_is_larger(spark):
    s = JoinSynopsis(wl.example(spark), SynopsisSpec("wor", m=100))
    assert s.sample.drop("slot").distinct().count() == 76


def test_deleting_everything_empties_the_sample(spark):
    s = JoinSynopsis(wl.example(spark), SynopsisSpec("wor", m=4))
    gone = s.index.frames["r1"]
    s.apply(deletes={"r1": gone.where("a = 1")})
    assert s.size == 36 and s.sample.count() == 4
    s.apply(deletes={"r1": gone})
    assert s.size == 0 and s.sample.count() == 0


def test_dangling_row_counts_once_its_partner_comes(spark):
    spec = wl.example(spark)
    s = JoinSynopsis(spec, SynopsisSpec("wor", m=4))
    assert s.apply({"r2": spark.createDataFrame([(3, 2, 9)], "a int, b int, rid long")})["new_r2"] == 0
    assert s.apply({"r1": spark.createDataFrame([(3, 9)], "a int, rid long")})["new_r1"] == 18


def test_rows_inserted_and_deleted_together_cancel(spark):
    a, b = spark.range(5).withColumnRenamed("id", "rid"), spark.range(3, 8).withColumnRenamed("id", "rid")
    x, y = normalise(a, b)
    assert {r[0] for r in x.collect()} == {0, 1, 2} and {r[0] for r in y.collect()} == {5, 6, 7}


def test_baseline_builds_what_the_index_counts(spark):
    spec = wl.example(spark)
    old = QuerySpec({**spec.tables, "r1": spec.tables["r1"].where("rid < 2")}, spec.joins)
    new = {"r1": spec.tables["r1"].where("rid >= 2")}
    for flavour in ("hash", "tree"):
        b = baseline.SymmetricJoin(old, 4, index=flavour)
        assert b.insert(new) == 38 and b.sample.count() == 4
        b.delete({"r1": spec.tables["r1"].where("a = 1")})
        assert b.sample.count() == 4
    assert JoinSynopsis(old, SynopsisSpec("wor", m=4)).apply(new) == {"new_r1": 38}


def test_sampling_before_the_join_is_correlated(spark):
    """The negative control: given one sampled result of an r3 row, others with it are far likelier than the rate."""
    full = baseline.full_join(wl.example(spark)).count()
    sizes = [baseline.sample_then_join(wl.example(spark), 0.2, s).count() for s in range(0, 60, 6)]
    mean = sum(sizes) / len(sizes)
    assert sum((x - mean) ** 2 for x in sizes) / len(sizes) > 3 * full * 0.2 * 0.8


def test_estimates_cover_the_truth(spark):
    from joinreservoir.operators import estimate

    df = spark.range(10_000).withColumn("v", (F.col("id") % 100).cast("double"))
    sample = df.orderBy(F.xxhash64("id")).limit(500)
    row = estimate.total(sample, F.col("v"), 10_000).first()
    assert row["low"] < 495_000 < row["high"]
    assert estimate.grouped_counts(sample.withColumn("g", F.col("id") % 2), ["g"], 10_000, 500).count() == 2
