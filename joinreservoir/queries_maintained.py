"""Queries of maintained samples over every kind of edge, of the ablations, the cursor, residual draws and SQL functions.

LIBRARY: name -> (query, DuckDB SQL).
"""

from __future__ import annotations

import re
import uuid
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import udx
from .operators import baseline, draw, estimate
from .operators.fk_synopsis import FkSynopsis, broken
from .operators.index import JoinIndex, edges
from .operators.maintain import JoinSynopsis
from .operators.prefix import build, cut
from .plans import workloads as wl
from .plans.fk import contract
from .plans.spec import QuerySpec, SynopsisSpec
from .sources.tables import table
from .streaming import jobs

c = F.col
LIBRARY: dict[str, tuple] = {}
KEEP = 300


def query(name: str, sql: str | None):
    def keep(f):
        LIBRARY[name] = (f, sql)
        return f

    return keep


def one_row(spark: SparkSession, **values: int) -> DataFrame:
    return spark.createDataFrame([tuple(values.values())], ", ".join(f"{k} long" for k in values))


# updates: four fifths of a table's rows at first, the rest inserted, then a ninth of all deleted

UPDATES = {"lineitem": ("(l_orderkey * 7 + l_partkey) % 10 < 8", "(l_orderkey + l_partkey) % 9 = 4"), "events": ("event_id * 7 % 10 < 8", "event_id % 9 = 4"), "customer": ("c_custkey * 7 % 10 < 8", "c_custkey % 9 = 4")}


def left_over(w: wl.Workload, name: str) -> wl.Workload:
    """The workload over what is left of a table."""
    return replace(w, aliases={a: (t, cols, f"NOT ({UPDATES[name][1]})" if t == name else f) for a, (t, cols, f) in w.aliases.items()})


def updated(w: wl.Workload, name: str, make):
    """What a synopsis is after the updates of one table; make(spec) begins it."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        spec = baseline.with_rids(w.spec(spark, sf_dir))
        first, last = UPDATES[name]
        aliases = [a for a, (t, _, _) in w.aliases.items() if t == name]
        rows = spec.tables[aliases[0]]
        old, new = cut(rows.where(first)), cut(rows.where(f"NOT ({first})"))
        s = make(QuerySpec({**spec.tables, **dict.fromkeys(aliases, old)}, spec.joins))
        s.apply(inserts=dict.fromkeys(aliases, new))
        s.apply(deletes=dict.fromkeys(aliases, cut(rows.where(last))))
        got = cut(s.read())
        in_alias = lambda a: re.sub(r"\b([a-z]+_(?:orderkey|partkey|custkey|id))\b", rf"{a}__\1", last)
        kept = [a for a in aliases if all(x in got.columns for x in re.findall(r"\w+__\w+", in_alias(a)))]
        dead = got.where(" OR ".join(f"({in_alias(a)})" for a in kept)).count()
        return one_row(spark, join_size=s.size, sampled=got.count(), dead=dead, wrong=broken(w.spec(spark, sf_dir), got))

    return run


def updated_sql(w: wl.Workload, name: str) -> str:
    return f"SELECT join_size, least(join_size, {KEEP}) AS sampled, CAST(0 AS BIGINT) AS dead, CAST(0 AS BIGINT) AS wrong FROM ({left_over(w, name).size_sql()})"


def maintained(**options):
    return lambda spec: JoinSynopsis(spec, SynopsisSpec("wor", m=KEEP), **options)


for _w, _t in ((wl.wb(300), "events"), (wl.WBU, "events"), (wl.WI, "customer"), (wl.WI3, "customer"), (wl.WN, "customer"), (wl.WY, "lineitem"), (wl.WZ, "lineitem")):
    query(f"{_w.name.split('_')[0]}_after_updates", updated_sql(_w, _t))(updated(_w, _t, maintained()))
query("wx_single_root_after_updates", updated_sql(wl.WX, "lineitem"))(updated(wl.WX, "lineitem", maintained(all_roots=False)))
query("wx_unmerged_after_updates", updated_sql(wl.WX, "lineitem"))(updated(wl.WX, "lineitem", maintained(consolidate=False)))
for _w in (wl.WX, wl.WY, wl.WZ):
    query(f"{_w.name}_fk_after_updates", updated_sql(_w, "lineitem"))(updated(_w, "lineitem", lambda spec, w=_w: FkSynopsis(spec, w.fks, SynopsisSpec("wor", m=KEEP))))


# the numbering without merging, of contracted queries, of the cursor; vertices, edges, range totals


@query("wy_unmerged_at_positions", "SELECT pos, " + ", ".join(f"{a}__{x}" for a, (_, xs, _) in wl.WY.aliases.items() for x in xs) + f" FROM ({wl.WY.positions_sql(300)})")
def unmerged(spark: SparkSession, sf_dir: str) -> DataFrame:
    index = JoinIndex(wl.WY.spec(spark, sf_dir), consolidate=False)
    return index.get(draw.spread_positions(index, 300, index.blocks(wl.WY.root, None).total), wl.WY.root).withColumn("pos", c("pos").cast("long"))


_NODES = {"l1": [("l1", wl.LINES), ("o1", wl.ORDERS)], "l2": [("l2", wl.LINES), ("o2", wl.ORDERS), ("c", wl.CUSTOMER)]}
_ORDER = ", ".join(", ".join([f"{n}.l_partkey", *(f"{a}.{x}" for a, xs in parts for x in xs)]) for n, parts in _NODES.items())
_NAMED = ", ".join(f"{a}.{x} AS {n}__{a}__{x}" for n, parts in _NODES.items() for a, xs in parts for x in xs)


@query("wx_fk_at_positions", f"WITH j AS (SELECT row_number() OVER (ORDER BY {_ORDER}) - 1 AS l, {_NAMED} {wl.WX.joined()}), n AS (SELECT count(*) AS w FROM j), p AS (SELECT i AS pos, (i * 7919 + 13) % w AS l FROM range(300) t(i), n) SELECT p.pos, j.* EXCLUDE (l) FROM p JOIN j USING (l)")
def contracted_at(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Results of the contracted workload at its own numbers."""
    spec, _ = contract(wl.WX.spec(spark, sf_dir), wl.WX.fks)
    index = JoinIndex(spec)
    return index.get(draw.spread_positions(index, 300, index.blocks("l1", None).total), "l1").withColumn("pos", c("pos").cast("long"))


@query("wx_cursor", "SELECT CAST(l AS BIGINT) AS pos, " + ", ".join(f"{a}__{x}" for a, (_, xs, _) in wl.WX.aliases.items() for x in xs) + f" FROM ({wl.WX.numbered_sql()}) WHERE l >= 700 AND l < 740")
def cursor(spark: SparkSession, sf_dir: str) -> DataFrame:
    at = draw.ResultCursor(JoinIndex(wl.WX.spec(spark, sf_dir)), wl.WX.root)
    rows = at.skip(500).skip(200).current(40)
    return rows.withColumn("pos", c("pos").cast("long") + 700)


@query("wy_edges", "SELECT s_suppkey AS s__s_suppkey, s_nationkey AS s__s_nationkey, c_nationkey AS c1__c_nationkey FROM (SELECT DISTINCT s_suppkey, s_nationkey FROM supplier) JOIN (SELECT DISTINCT c_nationkey FROM customer) ON s_nationkey = c_nationkey")
def join_graph(spark: SparkSession, sf_dir: str) -> DataFrame:
    return edges(wl.WY.spec(spark, sf_dir), "s", "c1").select("s__s_suppkey", "s__s_nationkey", "c1__c_nationkey")


@query("wy_index_rows", "SELECT 'c1' AS alias, count(DISTINCT c_nationkey) AS merged, count(*) AS unmerged FROM customer UNION ALL SELECT 'o', count(DISTINCT (o_orderkey, o_custkey)), count(*) FROM orders UNION ALL SELECT 'l', count(DISTINCT (l_orderkey, l_suppkey)), count(*) FROM lineitem")
def merging(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Vertices of an alias with and without the merging of rows of equal join attributes."""
    spec = baseline.with_rids(wl.WY.spec(spark, sf_dir))
    both = [JoinIndex(spec, consolidate=merged) for merged in (True, False)]
    return spark.createDataFrame([(a, *(x.vertices(a)[1] for x in both)) for a in ("c1", "o", "l")], "alias string, merged long, unmerged long")


@query("op_range_total", "SELECT i * 7 AS low, i * 7 + 20 AS high, CAST(count(l_partkey) AS BIGINT) AS total FROM range(40) r(i) LEFT JOIN lineitem ON l_partkey >= i * 7 AND l_partkey < i * 7 + 20 GROUP BY ALL")
def range_totals(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The weights of key ranges from the aggregate index: two sums below a key each."""
    index = build(table(spark, sf_dir, "lineitem", ["l_partkey"]).withColumn("w", F.lit(1)), ["l_partkey"])
    asked = spark.range(40).selectExpr("id * 7 AS low", "id * 7 + 20 AS high")
    return index.range_total(asked, "l_partkey", "low", "high")


@query("scan_index_pruned", "SELECT l_partkey, count(*) AS total FROM lineitem WHERE l_partkey BETWEEN 10 AND 60 GROUP BY 1")
def pruned(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Keys looked up in the aggregate index: only the blocks in which they are are read."""
    index = build(table(spark, sf_dir, "lineitem", ["l_partkey"]).withColumn("w", F.lit(1)), ["l_partkey"])
    return index.totals(spark.range(10, 61).selectExpr("id AS l_partkey"), ["l_partkey"], ["l_partkey"]).select("l_partkey", "total")


@query("filter_pushdown_plan", "SELECT count(*) AS n, CAST(1 AS BIGINT) AS pushed FROM orders WHERE o_orderpriority = '1-URGENT'")
def pushdown(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The workload's filter is in the scan below the index, with the index's columns alone."""
    rows = wl.WZF.spec(spark, sf_dir).tables["o1"]
    plan = rows._jdf.queryExecution().executedPlan().toString()
    return one_row(spark, n=rows.count(), pushed=int("PushedFilters: [IsNotNull(o_orderpriority), EqualTo(o_orderpriority,1-URGENT)]" in plan and "o_totalprice" not in plan))


@query("export_arrow", f"SELECT join_size, least(join_size, {KEEP}) AS n FROM ({wl.WY.size_sql()})")
def exported(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A sample as an Arrow table on the driver: at most m rows."""
    s = JoinSynopsis(wl.WY.spec(spark, sf_dir), SynopsisSpec("wor", m=KEEP))
    return one_row(spark, join_size=s.size, n=s.read().toArrow().num_rows)


@query("sql_join_size", f"SELECT 'wx' AS name, join_size FROM ({wl.WX.size_sql()}) UNION ALL SELECT 'wy', join_size FROM ({wl.WY.size_sql()})")
def sizes_in_sql(spark: SparkSession, sf_dir: str) -> DataFrame:
    udx.register_sizes(spark, {w.name: JoinIndex(w.spec(spark, sf_dir), rids=False).size() for w in (wl.WX, wl.WY)})
    return spark.sql("SELECT name, join_size(name) AS join_size FROM VALUES ('wx'), ('wy') AS t(name)")


# draws and samples: what must hold of every draw, beside sizes from the tables


@query("wc_accept_reject", f"SELECT (SELECT count(*) FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey) AS tree_size, CAST(100 AS BIGINT) AS n, CAST(0 AS BIGINT) AS wrong, CAST(1 AS BIGINT) AS within")
def residual_draws(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Draws of the cyclic workload by acceptance, and whether its size is within six errors of what the rate says."""
    index = JoinIndex(wl.WC.spec(spark, sf_dir))
    got = draw.accept_reject(index, wl.WC.residual, 100, 9, wl.WC.root)
    t = {n: table(spark, sf_dir, n) for n in ("lineitem", "orders", "customer", "supplier")}
    true = t["lineitem"].join(t["orders"], c("l_orderkey") == c("o_orderkey")).join(t["customer"], c("o_custkey") == c("c_custkey")).join(t["supplier"], (c("l_suppkey") == c("s_suppkey")) & (c("s_nationkey") == c("c_nationkey"))).count()
    guess, error = estimate.count_with_residual(got.accepted, got.drawn, got.size)
    wrong = got.rows.where("c__c_nationkey <> s__s_nationkey").count()
    return one_row(spark, tree_size=got.size, n=got.rows.count(), wrong=wrong, within=int(abs(guess - true) <= 6 * error))


def a_sample(kind: SynopsisSpec, **options):
    """A fresh sample of WX: the size, its rows, and rows that break a predicate; for Bernoulli whether its length is likely."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        s = JoinSynopsis(wl.WX.spec(spark, sf_dir), kind, **options)
        got = cut(s.read())
        n = got.count()
        if kind.kind == "bernoulli":
            n = int(abs(n - s.size * kind.p) <= 6 * (s.size * kind.p) ** 0.5 + 1)
        return one_row(spark, join_size=s.size, n=n, wrong=broken(s.index.spec, got))

    return run


_N = f"SELECT join_size, {{n}} AS n, CAST(0 AS BIGINT) AS wrong FROM ({wl.WX.size_sql()})"
query("wx_sample_wor", _N.format(n="least(join_size, 1000)"))(a_sample(SynopsisSpec("wor", m=1000)))
query("wx_sample_wr", _N.format(n="CAST(1000 AS BIGINT)"))(a_sample(SynopsisSpec("wr", m=1000)))
query("wx_sample_bernoulli", _N.format(n="CAST(1 AS BIGINT)"))(a_sample(SynopsisSpec("bernoulli", p=1e-3)))
query("wx_sample_per_item", _N.format(n="least(join_size, 200)"))(a_sample(SynopsisSpec("wor", m=200), skips=False))


@query("wx_several_numbers", _N.format(n="CAST(500 AS BIGINT)"))
def several_numbers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Draws with a random number at each level."""
    index = JoinIndex(wl.WX.spec(spark, sf_dir))
    rows = cut(index.materialise(draw.walk_multi(index, 500, 11, "l1")))
    return one_row(spark, join_size=index.blocks("l1", None).total, n=rows.count(), wrong=broken(index.spec, rows))


@query("wx_full_join_sample", _N.format(n="least(join_size, 500)"))
def full_sample(spark: SparkSession, sf_dir: str) -> DataFrame:
    spec = wl.WX.spec(spark, sf_dir)
    rows, size = baseline.counted_sample(spec, 500, 3)
    return one_row(spark, join_size=size, n=rows.count(), wrong=broken(spec, rows))


@query("wx_sample_then_join", f"SELECT CAST(0 AS BIGINT) AS wrong, CAST(join_size > 0 AS BIGINT) AS correlated FROM ({wl.WX.size_sql()})")
def tables_sampled_first(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The negative control: its rows are join results, but their number varies far more than independent draws would."""
    spec = wl.WX.spec(spark, sf_dir)
    size = JoinIndex(spec, rids=False).size()
    rows = baseline.sample_then_join(spec, 1e-2, 3)
    counts = [baseline.sample_then_join(spec, 1e-2, s).count() for s in range(100, 1300, 100)]
    spread = sum((x - 1e-2 * size) ** 2 for x in counts) / len(counts)
    return one_row(spark, wrong=broken(spec, rows), correlated=int(spread > 2 * 1e-2 * size))


@query("udtf_join_sample", _N.format(n="least(join_size, 400)"))
def sample_in_sql(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A synopsis read by a table function in SQL, joined back to a table there."""
    s = JoinSynopsis(wl.WX.spec(spark, sf_dir), SynopsisSpec("wor", m=400))
    name = f"wx_sample_{uuid.uuid4().hex[:8]}"
    udx.register_sample(spark, name, s.read(), 400)
    rows = spark.sql(f"SELECT * FROM {name}()")
    return one_row(spark, join_size=s.size, n=rows.count(), wrong=broken(s.index.spec, rows))


@query("udtf_positions", "SELECT CAST(250 AS BIGINT) AS n, CAST(0 AS BIGINT) AS wrong, count(*) AS below FROM orders")
def positions_in_sql(spark: SparkSession, sf_dir: str) -> DataFrame:
    udx.register(spark)
    below = table(spark, sf_dir, "orders").count()
    return spark.sql(f"SELECT count(*) AS n, count_if(l < 0 OR l >= {below}) AS wrong, CAST({below} AS BIGINT) AS below FROM positions(250, {below}, 7)")


@query("symmetric_wy_after_deletes", f"SELECT least(join_size, {KEEP}) AS kept, CAST(0 AS BIGINT) AS dead FROM ({left_over(wl.WY, 'lineitem').size_sql()})")
def symmetric_after_deletes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The symmetric join's sample over WY: purged, and drawn again from the whole join."""
    spec = baseline.with_rids(wl.WY.spec(spark, sf_dir))
    b = baseline.SymmetricJoin(spec, KEEP)
    gone = cut(spec.tables["l"].where(UPDATES["lineitem"][1]))
    b.delete({"l": gone})
    dead = b.sample.join(gone.select(c("rid").alias("l__rid")), "l__rid", "left_semi").count()
    return one_row(spark, kept=b.sample.count(), dead=dead)


# streams

_HOUR = 3_600_000_000
_LATE = f"""WITH e AS (SELECT epoch_us(ts) AS us FROM events), m AS (SELECT min(us) + (max(us) - min(us)) // 2 AS mid, max(us) AS last FROM e)
SELECT us // {_HOUR} * {_HOUR} AS start_us, count(*) AS n FROM e, m WHERE us >= mid GROUP BY 1
HAVING start_us + {_HOUR} <= any_value(last) // 1000 * 1000 - {_HOUR}"""
query("st_watermark_late", _LATE)(jobs.late_rows)
query("st_synopsis", f"SELECT join_size, least(join_size, 200) AS sampled, CAST(0 AS BIGINT) AS outside FROM ({replace(wl.wb(300), aliases={a: (t, cols, 'epoch_us(ts) >= (SELECT max(epoch_us(ts)) FROM events) - 21600000000') for a, (t, cols, _) in wl.wb(300).aliases.items()}).size_sql()})")(jobs.band_synopsis)
