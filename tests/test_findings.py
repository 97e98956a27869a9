"""Queries and operators that a review found wanting: each failed, or did more than its job, before it was changed."""

import os

import duckdb
import pytest

from joinreservoir import queries as library

SF = "/root/testdata/sf0.001"
tables = pytest.mark.skipif(not os.path.isdir(SF), reason="no test tables")


def same_as_sql(spark, name):
    db = duckdb.connect()
    db.sql("SET timezone = 'UTC'")
    for f in os.listdir(SF):
        db.sql(f"CREATE VIEW {f.removesuffix('.parquet')} AS SELECT * FROM '{SF}/{f}'")
    got, want = library.queries()[name](spark, SF), db.sql(library.oracle_sql()[name])
    columns = sorted(got.columns)
    assert columns == sorted(want.columns)
    assert sorted(map(str, (tuple(r) for r in got.select(*columns).collect()))) == sorted(map(str, want.select(*columns).fetchall()))


@tables
def test_cyclic_workload_in_full(spark):
    same_as_sql(spark, "wc_residual")


def test_the_join_that_grows_is_the_last(spark):
    """Its results go straight to what reads them: before, they were shuffled for each join behind it."""
    from joinreservoir.operators import baseline
    from joinreservoir.plans import workloads as wl

    assert set(baseline.order_of(wl.WX.spec(spark, SF)).edges[-1]) == {"l1", "l2"}
    assert "s" in baseline.order_of(wl.WY.spec(spark, SF)).edges[-1]


def test_least_keys_are_found_whatever_the_guess(spark):
    from joinreservoir.operators import baseline
    from joinreservoir.plans import workloads as wl

    spec = wl.example(spark)
    for guess in (1.0, 76.0, 1e9):
        rows, n = baseline.least(baseline.full_join(spec), 5, 3, guess)
        assert n == 76 and rows.drop("key").distinct().count() == 5
    rows, n = baseline.counted_sample(spec, 100, 3)
    assert n == 76 and rows.distinct().count() == 76


@tables
@pytest.mark.parametrize("name", ["wzf_full_by_nation", "wx_full_join_sample"])
def test_baselines_equal_sql(spark, name):
    same_as_sql(spark, name)


@tables
def test_counts_are_of_merged_rows(spark):
    """A plan of the counted join has no row for each result: its parts are grouped before each join."""
    from joinreservoir.operators import baseline
    from joinreservoir.plans import workloads as wl

    spec = wl.WZF.spec(spark, SF)
    counts = baseline.full_join_counts(spec, ["s__s_nationkey"])
    assert counts.agg({"n": "sum"}).first()[0] == baseline.full_join(spec).count()


@tables
@pytest.mark.parametrize("root", ["r1", "r2", "r3", "r4", "r5"])
def test_weights_are_of_given_tables(spark, root):
    same_as_sql(spark, f"we_weights_{root}")
    files = library.queries()[f"we_weights_{root}"](spark, SF).inputFiles()
    assert files  # before, its rows were made up: no file was read


def test_a_number_for_each_item_is_drawn_in_runs():
    """Ten million results within seconds (a loop over them took longer), each slot equally likely to be replaced late."""
    import time

    from joinreservoir.operators.reservoir import PerItem

    r, t = PerItem(100, 7), time.process_time()
    held = r.offer(40)
    assert held == {i: i for i in range(40)}
    held |= r.offer(10_000_000)
    assert time.process_time() - t < 3 and r.draws == 10_000_040 and r.seen == 10_000_040
    assert len(held) == 100 and all(v < r.seen for v in held.values())
    assert 0.35 < sum(v for v in held.values()) / 100 / r.seen < 0.65


@tables
@pytest.mark.parametrize("name", ["symmetric_wx_new_results", "symmetric_wy_after_deletes"])
def test_symmetric_join_equals_sql(spark, name):
    same_as_sql(spark, name)


@tables
def test_few_keys_of_the_last_join_are_shared(spark):
    from joinreservoir.operators import baseline
    from joinreservoir.plans import workloads as wl

    assert baseline.order_of(wl.WY.spec(spark, SF)).share > 1
    assert baseline.full_join(wl.WY.spec(spark, SF)).count() == 37_497


def test_an_index_is_made_when_it_is_asked(spark):
    """Before, a maintained sample began with the indexes of all directed edges and of all rows."""
    from joinreservoir.operators.maintain import JoinSynopsis
    from joinreservoir.plans import workloads as wl
    from joinreservoir.plans.spec import SynopsisSpec

    s = JoinSynopsis(wl.example(spark), SynopsisSpec("wor", m=4))
    assert len(s.index._blocks) == 5 and len(s.index.kept) == 9 and not s.index._tuples


@tables
def test_row_ids_need_no_sort(spark):
    """A row's id is its place in its file: before, each table was sorted by all columns and written."""
    from joinreservoir.operators import baseline
    from joinreservoir.plans import workloads as wl

    lines = baseline.with_rids(wl.WX.spec(spark, SF)).tables["l1"]
    assert "lineitem" in lines.inputFiles()[0]
    assert lines.select("rid").distinct().count() == lines.count()
    whole = {r["rid"]: (r["l_orderkey"], r["l_partkey"]) for r in lines.select("rid", "l_orderkey", "l_partkey").collect()}
    some = lines.where("l_partkey % 7 = 3").select("rid", "l_orderkey", "l_partkey").collect()
    assert some and all(whole[r["rid"]] == (r["l_orderkey"], r["l_partkey"]) for r in some)


@tables
def test_parts_of_a_join_hold_each_result_once(spark):
    """Before, all tables of the symmetric join were shuffled at once."""
    from joinreservoir.operators import baseline
    from joinreservoir.plans import workloads as wl

    for w, size in ((wl.WX, 185_812), (wl.WY, 37_497)):
        spec = baseline.with_rids(w.spec(spark, SF))
        order = baseline.plan(spec, spec.tables)
        parts = baseline.in_parts(spec, baseline.slim(spec, spec.tables), order, least_rows=1000)
        assert len(parts) == baseline.PARTS
        counts = [baseline.least(baseline.full_join(spec, p, "shuffle_hash", order, counts=True), 40, 5, order.guess) for p in parts]
        assert sum(n for _, n in counts) == size and all(n < size / 2 and rows.count() == 40 for rows, n in counts)


@tables
def test_results_of_few_keys_are_counted_by_rows_that_stand_for_them(spark):
    """Before, each result was a row of an aggregation."""
    from joinreservoir.operators import baseline
    from joinreservoir.plans import workloads as wl

    spec = baseline.with_rids(wl.WY.spec(spark, SF))
    order = baseline.plan(spec, spec.tables)
    join = baseline.full_join(spec, baseline.slim(spec, spec.tables), None, order, counts=True)
    assert join.where("stands IS NULL").count() == join.agg({"stands": "sum"}).first()[0] == 37_497
    rows, n = baseline.least(join, 37_497, 3, 1e9)  # all of them, whatever the guess
    ids = [c for c in rows.columns if c.endswith("__rid")]
    assert n == 37_497 and rows.select(*ids).distinct().count() == n and rows.dropna().count() == n


def test_shuffle_files_end_with_their_action(spark):
    from joinreservoir.operators import baseline

    name = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(name, None)
    with baseline.shuffles_dropped(spark):
        assert spark.conf.get(name) == "true"
    assert spark.conf.get(name, None) == before


@tables
def test_lines_of_the_symmetric_join_are_read_from_their_file(spark, monkeypatch):
    """Before, the old lines were written once and the new ones twice."""
    from joinreservoir.operators import baseline

    written, keep = [], baseline.cut
    monkeypatch.setattr(baseline, "cut", lambda df: written.append(set(df.columns)) or keep(df))
    assert library.symmetric_count(spark, SF).count() == 1
    assert written and not any("l_partkey" in columns for columns in written)


@tables
def test_lines_left_are_not_sent_to_the_driver(spark, monkeypatch):
    """Before, the ids of all lines left were broadcast to look up those of a sample."""
    from joinreservoir.operators import baseline
    from joinreservoir.plans import workloads as wl

    lines = baseline.with_rids(wl.WX.spec(spark, SF)).tables["l1"]
    gone = "(l_orderkey + l_partkey) % 9 = 4"
    ids = [[r["rid"] for r in lines.where(w).limit(n).collect()] for w, n in ((f"NOT ({gone})", 5), (gone, 3))]
    rows = spark.createDataFrame([(i,) for i in [*ids[0], ids[0][0], *ids[1]]], "rid_l1 long")  # one line is in two results
    sent, send = [], library.F.broadcast
    monkeypatch.setattr(library.F, "broadcast", lambda df: sent.append(df.count()) or send(df))
    assert library.alive(rows, lines.where(f"NOT ({gone})")) == 6
    assert sent and max(sent) <= rows.count()


def test_the_driver_holds_what_its_memory_allows(spark):
    """Before, a frame of up to 100,000 rows was held however wide it was."""
    from joinreservoir.operators.blocks import HEAP_PER_VALUE, LOCAL_ROWS, Blocks, Scratch, few, holds

    heap = spark._jvm.java.lang.Runtime.getRuntime().maxMemory()
    wide, scratch = [f"id + {i} AS c{i}" for i in range(20)], Scratch(spark)
    rows = min(LOCAL_ROWS, heap // HEAP_PER_VALUE // 20 + 1)
    assert few(scratch.cut(spark.range(rows).selectExpr(*wide), rows)) is None
    assert few(scratch.cut(spark.range(rows), rows)) == rows and not holds(spark.range(1), LOCAL_ROWS + 1)
    index = Blocks.build(spark.range(rows).selectExpr(*wide, "1 AS n", "2 AS w"), [f"c{i}" for i in range(20)], scratch, most=rows)
    assert index.held is None and index.total == 2 * rows and index.rows().count() == rows


def test_updates_are_right_if_the_driver_holds_nothing(spark, monkeypatch):
    """Inserts, deletes and refills with all frames written."""
    from joinreservoir.operators import blocks
    from joinreservoir.operators.maintain import JoinSynopsis
    from joinreservoir.plans import workloads as wl
    from joinreservoir.plans.spec import QuerySpec, SynopsisSpec

    monkeypatch.setattr(blocks, "HEAP_PER_VALUE", 1 << 60)
    spec = wl.example(spark)
    s = JoinSynopsis(QuerySpec({**spec.tables, "r3": spec.tables["r3"].where("rid < 2")}, spec.joins), SynopsisSpec("wor", m=20))
    s.apply(inserts={"r3": spec.tables["r3"].where("rid >= 2")})
    assert s.size == 76 and s.sample.count() == 20
    s.apply(deletes={"r1": spec.tables["r1"].where("a = 1")})
    assert s.size == 36 and s.sample.drop("slot").distinct().count() == 20
    assert s.read().where("r1__a = 1").count() == 0


def test_scores_look_words_up_once_and_stand_large_weights(monkeypatch):
    """Before, the inputs of a slice's words were made twice, for its long and its short texts."""
    import numpy as np

    from joinreservoir.llm import toxicity

    r, calls, inputs = np.random.default_rng(3), [], toxicity.Network.inputs
    words = np.array([f"w{i}" for i in range(60)])
    texts = [" ".join(words[r.integers(0, 60, n)]) for n in (0, 3, 15, 16, 17, 40, 5000)]
    for size in (1, 300):  # with 300, gates are far beyond what exp() holds
        net = toxicity.Network(4)
        for k, v in net.p.items():
            net.p[k] = (size * (v + 0.3 * r.standard_normal(v.shape))).astype(np.float32) if k[:2] in ("in", "bi") else (v + 0.3 * r.standard_normal(v.shape)).astype(np.float32)
        with monkeypatch.context() as m:
            m.setattr(toxicity.Network, "inputs", lambda self, *a: calls.append(1) or inputs(self, *a))
            got = net.scores(texts)
        assert len(calls) == 1 and np.isfinite(got).all()
        calls.clear()
        for text, s in zip(texts, got, strict=True):
            w = text.split()
            alone = toxicity.Features([" ".join(w[a : a + toxicity.SPAN]) for a in range(max(1, len(w) - toxicity.SPAN + 1))])
            assert abs(s - toxicity.sigmoid(net.logits(alone).max())) < 1e-5
