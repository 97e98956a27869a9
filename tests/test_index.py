"""The running example and small joins against brute force."""

import itertools
import random

import pytest
from pyspark.sql import functions as F

from joinreservoir.operators import draw
from joinreservoir.operators.index import JoinIndex, vertices
from joinreservoir.plans import workloads as wl
from joinreservoir.plans.fk import ForeignKey, contract, verify
from joinreservoir.plans.spec import JoinPred, QuerySpec, SpecError, SynopsisSpec
from joinreservoir.plans.tree import root_at, spanning

ROWS = {
    "r1": {"r1": [20, 18, 18, 20], "r2": [2, 18, 18], "r3": [2, 6, 6, 6], "r4": [1] * 4, "r5": [1] * 4},
    "r3": {"r1": [1] * 4, "r2": [2] * 3, "r3": [4, 24, 24, 24], "r4": [1] * 4, "r5": [1] * 4},
    "r5": {"r1": [1] * 4, "r2": [2] * 3, "r3": [4, 8, 8, 8], "r4": [1] * 4, "r5": [4, 24, 24, 24]},
}
AT_TEN = {"r1": (0, 1, 3, 0, 2), "r4": (0, 1, 1, 0, 3), "r5": (1, 2, 1, 2, 1)}


@pytest.fixture(scope="module")
def index(spark):
    return JoinIndex(wl.example(spark))


@pytest.mark.parametrize("root", ROWS)
def test_row_weights(index, root):
    tree = root_at(index.spec, root)
    for a, expected in ROWS[root].items():
        got = {r["rid"]: r["w"] for r in index.weighted(a, tree.parent[a]).collect()}
        assert [got[i] for i in range(len(expected))] == expected


def test_size_is_the_same_from_every_root(index):
    assert {index.size(a) for a in wl.EXAMPLE} == {76}
    assert len(index.all_messages()) == 2 * 5 - 2


def test_vertex_weights(index):
    got = {r["a"]: r["w"] for r in index.weighted("r1", None).groupBy("a").agg(F.sum("w").alias("w")).collect()}
    assert got == {1: 40, 2: 36}
    assert {tuple(r) for r in vertices(index.frames["r4"], ["c"]).collect()} == {(1, 2), (2, 2)}


@pytest.mark.parametrize("root", AT_TEN)
def test_numbers_and_results_are_one_to_one(spark, index, root):
    numbers = spark.range(76).select(F.col("id").alias("pos"), F.col("id").alias("l")) if root == "r4" else draw.positions_frame(index, list(range(76)))
    got = index.decode(numbers, root).collect()
    rows = {r["pos"]: tuple(r[f"rid_{a}"] for a in wl.EXAMPLE) for r in got}
    assert len(set(rows.values())) == 76 and rows[10] == AT_TEN[root]


def test_several_numbers_a_draw_gives_join_results(spark, index):
    rows = draw.walk_multi(index, 50, 3, "r1").collect()
    data = {a: r for a, (_, r) in wl.EXAMPLE.items()}
    for r in rows:
        t = {a: data[a][r[f"rid_{a}"]] for a in data}
        assert t["r1"][0] == t["r2"][0] and t["r2"][1] == t["r3"][0] and t["r3"][1] == t["r4"][0] and t["r3"][2] == t["r5"][0]
    assert len(rows) == 50


def test_wide_weights(spark):
    spec = QuerySpec({f"t{i}": spark.createDataFrame([(1, j) for j in range(300)], "k int, rid long") for i in range(8)}, [JoinPred(f"t{i}", "k", "=", f"t{i + 1}", "k") for i in range(7)])
    index = JoinIndex(spec, "decimal(38,0)")
    assert index.size() == 300**8
    numbers = [0, 300**8 - 1, 123456789 * 10**9]
    got = {r["pos"]: [r[f"rid_t{i}"] for i in range(8)] for r in index.decode(draw.positions_frame(index, numbers)).collect()}
    for pos, x in enumerate(numbers):
        assert got[pos] == [x // 300 ** (7 - i) % 300 for i in range(8)]


@pytest.mark.parametrize("op", ["=", "<", "<=", ">", ">=", "band"])
def test_chain_against_brute_force(spark, op):
    r = random.Random(op)
    tables = {a: [(r.choice([None, *range(-3, 6)]), r.randrange(3), i) for i in range(12)] for a in "xyz"}
    frames = {a: spark.createDataFrame(rows, "v int, g int, rid long") for a, rows in tables.items()}
    joins = [JoinPred("x", "v", op, "y", "v", 2), JoinPred("x", "g", "=", "y", "g"), JoinPred("y", "v", op, "z", "v", 2)]
    index = JoinIndex(QuerySpec(frames, joins))

    def ok(a, b):
        if a is None or b is None:
            return False
        return {"=": a == b, "<": a < b, "<=": a <= b, ">": a > b, ">=": a >= b, "band": abs(a - b) < 2}[op]

    expected = {(x[2], y[2], z[2]) for x, y, z in itertools.product(*tables.values()) if ok(x[0], y[0]) and x[1] == y[1] and ok(y[0], z[0])}
    for root in "xy":
        assert index.size(root) == len(expected)
        got = [tuple(row[f"rid_{a}"] for a in "xyz") for row in index.decode(draw.positions_frame(index, list(range(len(expected)))), root).collect()]
        assert len(got) == len(expected) and set(got) == expected


def test_empty_table_has_no_results(spark):
    spec = wl.example(spark)
    spec = QuerySpec({**spec.tables, "r4": spec.tables["r4"].limit(0)}, spec.joins)
    index = JoinIndex(spec)
    assert index.size() == 0
    assert draw.walk_single(index, 5, 1).count() == 0


def test_bad_specs(spark):
    t = {a: spark.createDataFrame([(1,)], "k int") for a in "abc"}
    for joins in ([JoinPred("a", "k", "<>", "b", "k"), JoinPred("b", "k", "=", "c", "k")], [JoinPred("a", "k", "=", "b", "k")], [JoinPred("a", "x", "=", "b", "k"), JoinPred("b", "k", "=", "c", "k")], [JoinPred("a", "k", "band", "b", "k"), JoinPred("b", "k", "=", "c", "k")]):
        with pytest.raises(SpecError):
            QuerySpec(t, joins)
    for bad in (dict(kind="x"), dict(kind="wor"), dict(kind="bernoulli", p=0)):
        with pytest.raises(SpecError):
            SynopsisSpec(**bad)


def test_spanning_tree_keeps_the_rest_as_residual(spark):
    t = {a: spark.createDataFrame([(1, 2)], "k int, v int") for a in "abc"}
    spec, rest = spanning(t, [JoinPred("a", "k", "=", "b", "k"), JoinPred("b", "k", "=", "c", "k"), JoinPred("a", "v", "<", "c", "v")])
    assert len(spec.edges) == 2 and len(rest) == 1


def test_contraction_keeps_the_size_and_refuses_repeated_keys(spark):
    a = spark.createDataFrame([(1, 5), (2, 5), (1, 6)], "k int, v int")
    b = spark.createDataFrame([(1, 10), (2, 20)], "k int, w int")
    d = spark.createDataFrame([(5,), (5,), (6,)], "v int")
    spec = QuerySpec({"a": a, "b": b, "d": d}, [JoinPred("a", "k", "=", "b", "k"), JoinPred("a", "v", "=", "d", "v")])
    small, members = contract(spec, [ForeignKey("a", "k", "b", "k")], check=True)
    assert members == {"a": ["a", "b"], "d": ["d"]} and JoinIndex(small).size() == JoinIndex(spec).size() == 5
    assert verify(spec, ForeignKey("a", "k", "b", "k")) == {"repeated": 0, "orphans": 0}
    with pytest.raises(SpecError):
        contract(spec, [ForeignKey("a", "v", "d", "v")], check=True)


def test_rank_is_the_inverse_of_decode(spark):
    index = JoinIndex(wl.example(spark))
    at = spark.range(76).select(F.col("id").alias("pos"), F.col("id").alias("l"))
    got = index.rank(index.decode(at, "r3"), "r3").select("pos", "l").collect()
    assert len(got) == 76 and all(r["pos"] == r["l"] for r in got)
