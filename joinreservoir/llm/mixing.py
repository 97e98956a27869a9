"""Mixing sources to target weights by a budget that flows down a tree of domain, language and source.

Each node shares its budget among its children by weight, but gives none more than it can supply (its tokens times
the epochs allowed); what a child can't take goes to its siblings by their weights, and only what all of them
together can't take goes back up, to be shared among the ancestor's other children. Since a node's supply is known
beforehand, giving each node at most its supply and refilling among siblings does that in one downward pass. Each
level is a window over siblings: in the order of supply by weight the full ones come first, and the rest is shared by
cumulative weight, in whole tokens that sum to the budget. A node of weight 0 gets nothing and supplies nothing. The
tree stays in Spark: a task orders the children of one node, three numbers each.

A leaf's budget is met by whole epochs and then by a token prefix of one more epoch. Each epoch has its own order,
by a seeded hash of the document; the prefix ends with the document that would pass the budget (it is left out).
Prefix sums are cut into hash ranges of some thousand rows, so that no task has a whole leaf.

A leaf is (domain, lang, source); a null lang or source is a value of its own. A null or empty text has no tokens
and is taken with its place in the order. An empty table gives no rows; rows that repeat are rows each. Other
columns are ignored.
"""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import SPACE, cut

LEVELS = ("domain", "lang", "source")
#: Leaves up to this number are broadcast to the rows; more are joined by a shuffle.
BROADCAST_LEAVES = 50_000
ROWS_A_RANGE = 500
#: Weights are taken in whole millionths.
WEIGHT_UNIT = 1_000_000
#: The production mixture: weights of domains, and of languages within each; sources weigh the same.
TARGET_WEIGHTS = {("d0",): 4.0, ("d1",): 3.0, ("d2",): 2.0, ("d3",): 1.0, ("other",): 0.5}
TARGET_WEIGHTS |= {(d, lang): w for (d,) in tuple(TARGET_WEIGHTS) for lang, w in (("en", 3.0), ("de", 1.5), ("fr", 1.0), ("es", 1.0))}


def default_domain() -> Column:
    """Sources fall into four domains by their number; the rest are the domain `other`."""
    n = F.regexp_extract(F.coalesce("source", F.lit("")), r"^src(\d{1,9})$", 1)
    return F.when(n == "", F.lit("other")).otherwise(F.concat(F.lit("d"), (F.expr("try_cast(regexp_extract(source, '^src([0-9]{1,9})$', 1) as int)") % 4).cast("string")))


def coded(column: str) -> Column:
    """A level's value as a key that is never null."""
    return F.coalesce(F.concat(F.lit("="), column), F.lit("null"))


def code(value: str | None) -> str:
    return "null" if value is None else f"={value}"


def weight_frame(spark: SparkSession, weights: dict[tuple, float] | None, depth: int, levels: list[str]) -> DataFrame:
    """The weights of the nodes of one level: key columns and `weight`."""
    rows = [(*map(code, path), round(w * WEIGHT_UNIT)) for path, w in (weights or {}).items() if len(path) == depth]
    schema = ", ".join([*(f"{c} string" for c in levels[:depth]), "weight long"])
    return spark.createDataFrame(rows, schema).withColumn("weight", F.col("weight").cast("decimal(20,0)"))


def budgets(leaves: DataFrame, budget: int, weights: dict[tuple, float] | None = None) -> DataFrame:
    """leaves (key columns and `supply`, never null) with `budget`, each leaf's whole tokens.

    weights: {path of any node: weight}, 1 where a node has none; paths hold the values of the levels, None for null.
    """
    spark = leaves.sparkSession
    levels = [c for c in leaves.columns if c != "supply"]
    nodes = leaves.select(*levels, F.col("supply").cast("decimal(20,0)").alias("supply"))
    by_depth = {}
    for depth in range(len(levels), 0, -1):
        keys = levels[:depth]
        weight = weight_frame(spark, weights, depth, levels)
        nodes = nodes.join(weight, keys, "left").withColumn("weight", F.coalesce("weight", F.lit(WEIGHT_UNIT).cast("decimal(20,0)")))
        nodes = by_depth[depth] = cut(nodes.withColumn("supply", F.when(F.col("weight") > 0, F.col("supply")).otherwise(0).cast("decimal(20,0)")))
        nodes = nodes.groupBy(*keys[:-1]).agg(F.sum("supply").cast("decimal(20,0)").alias("supply")) if depth > 1 else None
    given = None
    for depth in range(1, len(levels) + 1):
        up, name = levels[: depth - 1], levels[depth - 1]
        rows = by_depth[depth]
        total = F.lit(budget).cast("decimal(20,0)")
        rows = rows.withColumn("amount", total) if given is None else rows.join(given.withColumnRenamed("budget", "amount"), up)
        wide = "decimal(38,0)"
        part = Window.partitionBy(*up) if up else Window.partitionBy(F.lit(0))
        # those that are full first: the share of the next is what is left by the weights that are left
        full = part.orderBy((F.col("supply") / F.greatest("weight", F.lit(1))).asc(), name)
        before, from_here = full.rowsBetween(Window.unboundedPreceding, -1), full.rowsBetween(0, Window.unboundedFollowing)
        rows = rows.withColumns({"taken": F.coalesce(F.sum("supply").over(before), F.lit(0)).cast(wide), "open": F.sum("weight").over(from_here).cast(wide)})
        is_full = ((F.col("amount") - F.col("taken")).cast(wide) * F.col("weight")).cast(wide) >= (F.col("supply") * F.col("open")).cast(wide)
        rows = rows.withColumn("full", is_full | (F.col("supply") == 0))
        active = F.when(F.col("full"), 0).otherwise(F.col("weight")).cast(wide)
        rows = rows.withColumns({"active": active, "rest": (F.col("amount") - F.sum(F.when(F.col("full"), F.col("supply")).otherwise(0)).over(part)).cast(wide)})
        rows = rows.withColumns({"upto": F.sum("active").over(part.orderBy(name)).cast(wide), "all": F.sum("active").over(part).cast(wide)})
        share = lambda c: F.call_function("div", (F.col("rest") * c).cast(wide), F.col("all"))
        rows = rows.withColumn("budget", F.when(F.col("full"), F.col("supply")).otherwise(share(F.col("upto")) - share(F.col("upto") - F.col("active"))).cast("decimal(20,0)"))
        given = cut(rows.select(*levels[:depth], "budget"))
    return given.withColumn("budget", F.col("budget").cast("long"))


def mix_sources(docs: DataFrame, fraction: float = 0.5, epochs: int = 2, seed: int = 7, weights: dict[tuple, float] | None = None, domain: Column | None = None) -> DataFrame:
    """doc_id, domain, lang, source, n_tokens, copies (epochs that take the row) and leaf_budget, of each row.

    fraction: the budget as a part of all tokens; epochs: how often a leaf may be repeated at most; weights: see budgets().
    """
    tokens = F.size(F.filter(F.split(F.coalesce("text", F.lit("")), SPACE), lambda w: w != "")).cast("long")
    rows = docs.select("doc_id", "lang", "source", (default_domain() if domain is None else domain).alias("domain"), tokens.alias("n_tokens"), F.crc32(F.coalesce("text", F.lit("")).cast("binary")).alias("crc"))
    rows = cut(rows.withColumns({f"k{i}": coded(c) for i, c in enumerate(LEVELS)}))
    keys = [f"k{i}" for i in range(len(LEVELS))]
    leaves = cut(rows.groupBy(*keys).agg(F.sum("n_tokens").alias("tokens"), F.count(F.lit(1)).alias("rows")))
    total = int(leaves.agg(F.sum("tokens")).first()[0] or 0)
    plan = leaves.join(budgets(leaves.select(*keys, (F.col("tokens") * epochs).alias("supply")), int(Fraction(str(fraction)) * total), weights), keys)
    whole = F.when(F.col("tokens") > 0, F.least(F.call_function("div", F.col("budget"), F.col("tokens")), F.lit(epochs))).otherwise(F.lit(epochs)).cast("int")
    plan = plan.withColumn("whole", whole)
    rest = F.when((F.col("whole") < epochs) & (F.col("tokens") > 0), F.col("budget") - F.col("whole") * F.col("tokens")).otherwise(0).cast("long")
    plan = cut(plan.select(*keys, F.col("budget").alias("leaf_budget"), "whole", rest.alias("rest"), F.greatest(F.lit(1), F.ceil(F.col("rows") / ROWS_A_RANGE)).cast("int").alias("ranges")))
    few = plan.limit(BROADCAST_LEAVES + 1).count() <= BROADCAST_LEAVES
    rows = rows.join(F.broadcast(plan) if few else plan, keys)

    # the order of the epoch that is taken in part; its hash is cut into as many ranges as the leaf needs
    order = F.xxhash64(F.lit(seed), "whole", "doc_id", "crc")
    rows = rows.withColumns({"place": order, "range": F.pmod(F.shiftrightunsigned(order, 33) * F.col("ranges") / F.lit(1 << 31), F.col("ranges")).cast("int")})
    partly = rows.where("rest > 0")
    sums = partly.groupBy(*keys, "range").agg(F.sum("n_tokens").alias("in_range"))
    so_far = Window.partitionBy(*keys).orderBy("range").rowsBetween(Window.unboundedPreceding, -1)
    sums = sums.withColumn("before", F.coalesce(F.sum("in_range").over(so_far), F.lit(0)))
    # only the range in which the budget ends is ordered
    partly = partly.join(sums, [*keys, "range"])
    inside = Window.partitionBy(*keys, "range").orderBy("place", "doc_id", "crc").rowsBetween(Window.unboundedPreceding, 0)
    edge = partly.where("before < rest and before + in_range > rest").withColumn("upto", F.sum("n_tokens").over(inside) + F.col("before"))
    sure = partly.where("not (before < rest and before + in_range > rest)").withColumn("upto", F.col("before") + F.col("in_range"))
    columns = ["doc_id", *LEVELS, "n_tokens"]
    done = edge.unionByName(sure).select(*columns, (F.col("whole") + F.when(F.col("upto") <= F.col("rest"), 1).otherwise(0)).cast("int").alias("copies"), "leaf_budget")
    return done.unionByName(rows.where("rest = 0").select(*columns, F.col("whole").cast("int").alias("copies"), "leaf_budget"))
