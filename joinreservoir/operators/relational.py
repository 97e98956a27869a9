"""The relational operators around the methods: name -> (builder of a DataFrame from table(name), DuckDB SQL)."""

from __future__ import annotations

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..plans.spec import Edge, JoinPred
from .prefix import build, running

c = F.col
MONEY = "decimal(18,2)"
LIBRARY: dict[str, tuple] = {}


def op(name: str, sql: str | None):
    def keep(f):
        LIBRARY[f"op_{name}"] = (f, sql)
        return f

    return keep


#: Rows up to which a side is broadcast.
BROADCAST_ROWS = 500_000


def small_side(df):
    """df to be broadcast, if it is counted to be small enough; else as it is."""
    return F.broadcast(df) if df.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS else df


# scans, projections, filters

op("scan_parquet", "SELECT * FROM nation")(lambda t: t("nation"))
op("project_all", "SELECT n.n_nationkey AS n__n_nationkey, n.n_name AS n__n_name, r.r_name AS r__r_name FROM nation n, region r WHERE n.n_regionkey = r.r_regionkey")(
    lambda t: t("nation").join(F.broadcast(t("region")), c("n_regionkey") == c("r_regionkey")).select(c("n_nationkey").alias("n__n_nationkey"), c("n_name").alias("n__n_name"), c("r_name").alias("r__r_name")))
op("filter_cmp", "SELECT l_orderkey, l_linenumber, l_quantity FROM lineitem WHERE l_quantity >= 45 AND l_discount < 0.03 AND l_linenumber <> 2")(
    lambda t: t("lineitem").where((c("l_quantity") >= 45) & (c("l_discount") < 0.03) & (c("l_linenumber") != 2)).select("l_orderkey", "l_linenumber", "l_quantity"))
op("filter_between_in_like_null", "SELECT p_partkey, p_name FROM part WHERE p_size BETWEEN 5 AND 20 AND (p_brand LIKE '%1' OR p_type IS NULL OR p_size IN (7, 9))")(
    lambda t: t("part").where(c("p_size").between(5, 20) & (c("p_brand").like("%1") | c("p_type").isNull() | c("p_size").isin(7, 9))).select("p_partkey", "p_name"))
op("filter_band_const", "SELECT event_id FROM events WHERE abs(value - 50) < 3")(lambda t: t("events").where(F.abs(c("value") - 50) < 3).select("event_id"))
op("case_coalesce_nullif", "SELECT o_orderkey, CASE WHEN o_totalprice > 200000 THEN 'high' WHEN o_totalprice > 100000 THEN 'mid' ELSE 'low' END AS tier, coalesce(nullif(o_orderstatus, 'O'), 'open') AS status FROM orders")(
    lambda t: t("orders").select("o_orderkey", F.when(c("o_totalprice") > 200000, "high").when(c("o_totalprice") > 100000, "mid").otherwise("low").alias("tier"), F.coalesce(F.nullif(c("o_orderstatus"), F.lit("O")), F.lit("open")).alias("status")))

# joins

_OL = "SELECT o_orderpriority, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderpriority"


def _orders_lines(hint: str):
    return lambda t: t("orders").join(t("lineitem").hint(hint), c("o_orderkey") == c("l_orderkey")).groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"))


op("join_hash", _OL)(_orders_lines("shuffle_hash"))
op("join_sort_merge", _OL)(_orders_lines("merge"))
op("join_broadcast", "SELECT s_nationkey, count(*) AS n, CAST(sum(CAST(l_quantity AS DECIMAL(18,2))) AS DECIMAL(38,2)) AS quantity FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY s_nationkey")(
    lambda t: t("lineitem").join(small_side(t("supplier").select("s_suppkey", "s_nationkey")), c("l_suppkey") == c("s_suppkey")).groupBy("s_nationkey").agg(F.count(F.lit(1)).alias("n"), F.sum(c("l_quantity").cast(MONEY)).cast("decimal(38,2)").alias("quantity")))
op("join_theta_nested_loop", "SELECT count(*) AS n FROM supplier, customer WHERE s_acctbal < c_acctbal")(lambda t: t("supplier").join(t("customer"), c("s_acctbal") < c("c_acctbal")).agg(F.count(F.lit(1)).alias("n")))


@op("join_range_count", "SELECT s_suppkey, count(c_custkey) AS n FROM supplier LEFT JOIN customer ON s_acctbal < c_acctbal GROUP BY s_suppkey")
def join_range_count(t):
    """Partners per row of an inequality join from cumulative counts, without pairs."""
    points = build(t("customer").select("c_acctbal", F.lit(1).alias("w")), ["c_acctbal"])
    found = points.span(t("supplier").where("s_acctbal is not null"), Edge("s", "c", (JoinPred("s", "s_acctbal", "<", "c", "c_acctbal"),)), "c", everywhere=True)
    return t("supplier").select("s_suppkey", "s_acctbal").join(found, "s_acctbal", "left").select("s_suppkey", F.coalesce("total", F.lit(0)).cast("long").alias("n"))


def _micros(col):
    return F.expr(f"timestampdiff(MICROSECOND, timestamp_ntz'1970-01-01 00:00:00', {col})")


def band_pairs(events, seconds: int):
    """Pairs closer than the width by buckets of that width: each row meets its own and both neighbouring buckets."""
    d = seconds * 1_000_000
    e = events.select("event_id", _micros("ts").alias("us")).withColumn("bucket", F.floor(c("us") / d))
    wide = e.select(c("event_id").alias("id2"), c("us").alias("us2"), F.explode(F.array(c("bucket") - 1, "bucket", c("bucket") + 1)).alias("bucket"))
    return e.join(wide, "bucket").where(F.abs(c("us") - c("us2")) < d)


op("join_band_bucketed", "SELECT a.event_id AS event_id, b.event_id AS id2 FROM events a, events b WHERE epoch_us(a.ts) > epoch_us(b.ts) - 300000000 AND epoch_us(a.ts) < epoch_us(b.ts) + 300000000")(lambda t: band_pairs(t("events"), 300).select("event_id", "id2"))
op("join_band_count", "SELECT a.event_id AS event_id, count(*) AS n FROM events a, events b WHERE epoch_us(a.ts) > epoch_us(b.ts) - 300000000 AND epoch_us(a.ts) < epoch_us(b.ts) + 300000000 GROUP BY a.event_id")(
    lambda t: _band_counts(t("events"), 300_000_000))


def _band_counts(events, d: int):
    e = events.select("event_id", _micros("ts").alias("us"))
    points = build(e.select("us", F.lit(1).alias("w")), ["us"])
    found = points.span(e.where("us is not null"), Edge("a", "b", (JoinPred("a", "us", "band", "b", "us", d),)), "b", everywhere=True)
    return e.join(found, "us").select("event_id", c("total").alias("n"))


op("join_composite", "SELECT a.event_id AS event_id, b.event_id AS id2 FROM events a JOIN events b ON a.user_id = b.user_id AND epoch_us(a.ts) > epoch_us(b.ts) - 300000000 AND epoch_us(a.ts) < epoch_us(b.ts) + 300000000")(
    lambda t: t("events").select("event_id", "user_id", _micros("ts").alias("us")).join(t("events").select(c("event_id").alias("id2"), "user_id", _micros("ts").alias("us2")), "user_id").where(F.abs(c("us") - c("us2")) < 300_000_000).select("event_id", "id2"))
op("join_asof", "SELECT event_id, lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS previous FROM events")(
    lambda t: t("events").withColumn("previous", F.last("event_id", ignorenulls=True).over(W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, -1))).select("event_id", "previous"))
op("join_semi", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")(lambda t: t("customer").join(t("orders"), c("c_custkey") == c("o_custkey"), "left_semi").select("c_custkey"))
op("join_anti", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")(lambda t: t("customer").join(t("orders"), c("c_custkey") == c("o_custkey"), "left_anti").select("c_custkey"))
for _how, _sql in (("left", "LEFT"), ("right", "RIGHT"), ("full", "FULL")):
    op(f"join_{_how}", f"SELECT n_name, s_suppkey FROM (SELECT * FROM nation WHERE n_nationkey < 20) n {_sql} JOIN (SELECT * FROM supplier WHERE s_nationkey >= 5) s ON n_nationkey = s_nationkey")(
        lambda t, how=_how: t("nation").where("n_nationkey < 20").join(t("supplier").where("s_nationkey >= 5"), c("n_nationkey") == c("s_nationkey"), how).select("n_name", "s_suppkey"))
op("join_cross", "SELECT a.r_name AS a, b.r_name AS b FROM region a, region b")(lambda t: t("region").select(c("r_name").alias("a")).crossJoin(t("region").select(c("r_name").alias("b"))))
op("join_lateral", "SELECT c_custkey, max(o_totalprice) AS best FROM customer JOIN orders ON c_custkey = o_custkey GROUP BY c_custkey")(
    lambda t: t("customer").lateralJoin(t("orders").where(c("o_custkey") == c("c_custkey").outer()).select(c("o_totalprice").alias("best")).orderBy(F.desc("best")).limit(1)).select("c_custkey", "best"))

# aggregations

op("agg_basic", "SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(sum(CAST(l_quantity AS DECIMAL(18,2))) AS DECIMAL(38,2)) AS s, min(l_extendedprice) AS lo, max(l_extendedprice) AS hi FROM lineitem GROUP BY ALL")(
    lambda t: t("lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.sum(c("l_quantity").cast(MONEY)).cast("decimal(38,2)").alias("s"), F.min("l_extendedprice").alias("lo"), F.max("l_extendedprice").alias("hi")))
op("agg_sort", "SELECT o_custkey, max(o_orderpriority) AS top FROM orders GROUP BY o_custkey")(lambda t: t("orders").groupBy("o_custkey").agg(F.max("o_orderpriority").alias("top")))
op("agg_count_by_key", "SELECT l_partkey, count(*) AS n_tuples FROM lineitem GROUP BY l_partkey")(lambda t: t("lineitem").groupBy("l_partkey").agg(F.count(F.lit(1)).alias("n_tuples")))
op("agg_weight_product", "SELECT p_partkey, CAST(a.n * a.n AS BIGINT) AS w FROM part JOIN (SELECT l_partkey, count(*) AS n FROM lineitem GROUP BY 1) a ON p_partkey = l_partkey")(
    lambda t: t("part").join(t("lineitem").groupBy("l_partkey").agg(F.count(F.lit(1)).alias("n")), c("p_partkey") == c("l_partkey")).select("p_partkey", (c("n") * c("n")).alias("w")))
op("agg_distinct", "SELECT l_suppkey, count(DISTINCT l_partkey) AS parts FROM lineitem GROUP BY l_suppkey")(lambda t: t("lineitem").groupBy("l_suppkey").agg(F.countDistinct("l_partkey").alias("parts")))
op("agg_approx_distinct", None)(lambda t: t("lineitem").agg(F.approx_count_distinct("l_partkey", 0.02).alias("parts")))
op("agg_rollup", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY ROLLUP (o_orderstatus, o_orderpriority)")(lambda t: t("orders").rollup("o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n")))
op("agg_cube", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")(lambda t: t("orders").cube("o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n")))
op("agg_grouping_sets", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority))")(
    lambda t: t("orders").groupingSets([[c("o_orderstatus")], [c("o_orderpriority")]], c("o_orderstatus"), c("o_orderpriority")).agg(F.count(F.lit(1)).alias("n")))
op("agg_pivot", "SELECT l_linenumber, count(*) FILTER (l_returnflag = 'A') AS \"A\", count(*) FILTER (l_returnflag = 'N') AS \"N\", count(*) FILTER (l_returnflag = 'R') AS \"R\" FROM lineitem GROUP BY l_linenumber")(
    lambda t: t("lineitem").groupBy("l_linenumber").pivot("l_returnflag", ["A", "N", "R"]).agg(F.count(F.lit(1))).fillna(0))
op("agg_max_by", "SELECT user_id, arg_max(event_id, ts) AS latest, min(ts) AS first_ts FROM events GROUP BY user_id")(lambda t: t("events").groupBy("user_id").agg(F.max_by("event_id", "ts").alias("latest"), F.min("ts").alias("first_ts")))
op("agg_collect", "SELECT user_id, string_agg(event_type, ',' ORDER BY event_type) AS types FROM (SELECT DISTINCT user_id, event_type FROM events) GROUP BY user_id")(lambda t: t("events").groupBy("user_id").agg(F.array_join(F.array_sort(F.collect_set("event_type")), ",").alias("types")))
op("agg_percentile", "SELECT event_type, round(quantile_cont(value, 0.5), 6) AS median FROM events GROUP BY event_type")(lambda t: t("events").groupBy("event_type").agg(F.round(F.percentile("value", 0.5), 6).alias("median")))
op("agg_having", "SELECT l_partkey, count(*) AS n FROM lineitem GROUP BY l_partkey HAVING count(*) > 35")(lambda t: t("lineitem").groupBy("l_partkey").agg(F.count(F.lit(1)).alias("n")).where("n > 35"))

# windows, order

def _by_nation():
    return W.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")


op("win_rank", "SELECT c_custkey, row_number() OVER w AS rn, rank() OVER w AS rk, ntile(4) OVER w AS q FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey)")(
    lambda t: t("customer").select("c_custkey", F.row_number().over(_by_nation()).cast("long").alias("rn"), F.rank().over(_by_nation()).cast("long").alias("rk"), F.ntile(4).over(_by_nation()).cast("long").alias("q")))
op("win_prefix", "SELECT l_suppkey, l_partkey, CAST(sum(n) OVER (PARTITION BY l_suppkey ORDER BY l_partkey) AS BIGINT) AS upto FROM (SELECT l_suppkey, l_partkey, count(*) AS n FROM lineitem GROUP BY ALL)")(
    lambda t: t("lineitem").groupBy("l_suppkey", "l_partkey").agg(F.count(F.lit(1)).alias("n")).select("l_suppkey", "l_partkey", F.sum("n").over(W.partitionBy("l_suppkey").orderBy("l_partkey")).alias("upto")))
_V = "(SELECT l_partkey, count(*) AS w FROM lineitem GROUP BY ALL)"


def _parts(t):
    return t("lineitem").groupBy("l_partkey").agg(F.count(F.lit(1)).alias("w"))


op("win_prefix_twolevel", f"SELECT l_partkey, w, CAST(sum(w) OVER (ORDER BY l_partkey) - w AS BIGINT) AS lo FROM {_V}")(lambda t: running(_parts(t), ["l_partkey"], "w")[0].select("l_partkey", "w", "lo"))


@op("win_locate", f"WITH v AS (SELECT l_partkey, w, sum(w) OVER (ORDER BY l_partkey) AS hi FROM {_V}), n AS (SELECT max(hi) AS total FROM v), p AS (SELECT i AS pos, CAST((i * 7919 + 13) % total AS BIGINT) AS l FROM range(500) r(i), n) SELECT pos, l, l_partkey FROM p JOIN v ON l < hi AND l >= hi - w")
def win_locate(t):
    p = build(_parts(t), ["l_partkey"])
    targets = t("region").sparkSession.range(500).select(c("id").alias("pos"), ((c("id") * 7919 + 13) % max(1, p.total)).alias("l")).withColumn("x", c("l"))
    return p.locate(targets, "x", ["l_partkey"]).select("pos", "l", c("hit.l_partkey").alias("l_partkey"))


op("win_range_frame", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 299999999 PRECEDING AND 299999999 FOLLOWING) AS near FROM events")(
    lambda t: t("events").select("event_id", "user_id", _micros("ts").alias("us")).select("event_id", F.count(F.lit(1)).over(W.partitionBy("user_id").orderBy("us").rangeBetween(-299_999_999, 299_999_999)).alias("near")))
def _by_user():
    return W.partitionBy("user_id").orderBy("ts", "event_id")


op("win_offsets", "SELECT event_id, lag(value) OVER w AS before, lead(value) OVER w AS after, first_value(value) OVER w AS first_value FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")(
    lambda t: t("events").select("event_id", F.lag("value").over(_by_user()).alias("before"), F.lead("value").over(_by_user()).alias("after"), F.first("value").over(_by_user()).alias("first_value")))
op("sort_limit_offset", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 50 OFFSET 10")(lambda t: t("orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(10).limit(50))
op("topk_random_key", "SELECT o_orderkey FROM orders ORDER BY md5(CAST(o_orderkey AS VARCHAR)), o_orderkey LIMIT 100")(lambda t: t("orders").select("o_orderkey").orderBy(F.md5(c("o_orderkey").cast("string")), "o_orderkey").limit(100))
op("topk_group", "SELECT o_custkey, o_orderkey FROM orders QUALIFY row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) <= 2")(
    lambda t: t("orders").withColumn("rn", F.row_number().over(W.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey"))).where("rn <= 2").select("o_custkey", "o_orderkey"))

# set operations

_A, _B = "SELECT o_custkey AS k FROM orders WHERE o_orderstatus = 'F'", "SELECT o_custkey AS k FROM orders WHERE o_orderstatus = 'O'"
for _name, _sql, _f in (("union", "UNION ALL", "unionByName"), ("union_distinct", "UNION", None), ("intersect", "INTERSECT", "intersect"), ("intersect_all", "INTERSECT ALL", "intersectAll"), ("except", "EXCEPT", "subtract"), ("except_all", "EXCEPT ALL", "exceptAll")):

    def _set(t, f=_f):
        a, b = (t("orders").where(c("o_orderstatus") == s).select(c("o_custkey").alias("k")) for s in "FO")
        return getattr(a, f)(b) if f else a.union(b).distinct()

    op(f"set_{_name}", f"{_A} {_sql} {_B}")(_set)

# functions

op("fn_string", "SELECT p_partkey, upper(p_name) AS u, substring(p_name, 1, 4) AS s, concat_ws('-', p_brand, p_type) AS j, length(p_name) AS n, lpad(CAST(p_size AS VARCHAR), 3, '0') AS z, levenshtein(p_brand, p_type) AS d, regexp_extract(p_brand, '([0-9]+)', 1) AS digits FROM part")(
    lambda t: t("part").select("p_partkey", F.upper("p_name").alias("u"), F.substring("p_name", 1, 4).alias("s"), F.concat_ws("-", "p_brand", "p_type").alias("j"), F.length("p_name").cast("long").alias("n"), F.lpad(c("p_size").cast("string"), 3, "0").alias("z"), F.levenshtein("p_brand", "p_type").cast("long").alias("d"), F.regexp_extract("p_brand", "([0-9]+)", 1).alias("digits")))
op("fn_date", "SELECT o_orderkey, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(month(o_orderdate) AS INTEGER) AS m, datediff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS days, epoch_us(o_orderdate) AS us FROM orders")(
    lambda t: t("orders").select("o_orderkey", F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.datediff(c("o_orderdate").cast("date"), F.lit("1995-01-01").cast("date")).cast("long").alias("days"), _micros("o_orderdate").alias("us")))
op("fn_math", "SELECT o_orderkey, o_orderkey % 97 AS r, CAST(floor(o_orderkey / 97) AS BIGINT) AS q, abs(o_custkey - 50) AS a, greatest(o_custkey, 10) AS g FROM orders")(
    lambda t: t("orders").select("o_orderkey", (c("o_orderkey") % 97).alias("r"), F.floor(c("o_orderkey") / 97).alias("q"), F.abs(c("o_custkey") - 50).alias("a"), F.greatest("o_custkey", F.lit(10)).alias("g")))
op("fn_array", "SELECT vec_id, len(embedding) AS n, len(list_filter(embedding, lambda x: x > 0)) AS positive FROM embeddings")(lambda t: t("embeddings").select("vec_id", F.size("embedding").cast("long").alias("n"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("positive")))
op("fn_map", "SELECT conv_id, count(*) FILTER (role = 'user') AS users FROM conversations GROUP BY conv_id")(
    lambda t: t("conversations").groupBy("conv_id").agg(F.map_from_entries(F.collect_list(F.struct("turn", "role"))).alias("m")).select("conv_id", F.size(F.map_filter("m", lambda k, v: v == "user")).cast("long").alias("users")))
op("fn_json", "SELECT event_id, json_extract_string(props, '$.k') AS k FROM events")(lambda t: t("events").select("event_id", F.get_json_object("props", "$.k").alias("k")))
op("fn_hash", "SELECT o_orderkey, md5(CAST(o_orderkey AS VARCHAR)) AS h FROM orders")(lambda t: t("orders").select("o_orderkey", F.md5(c("o_orderkey").cast("string")).alias("h")))
op("fn_cast", "SELECT p_partkey, CAST(p_size AS VARCHAR) AS s, TRY_CAST(p_name AS INTEGER) AS i, CAST(p_retailprice AS DECIMAL(18,2)) AS d FROM part")(
    lambda t: t("part").select("p_partkey", c("p_size").cast("string").alias("s"), c("p_name").try_cast("int").alias("i"), c("p_retailprice").cast(MONEY).alias("d")))
