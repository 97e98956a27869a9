"""What the methods are compared with: the symmetric join, full materialisation, and sampling before the join."""

from __future__ import annotations

from contextlib import contextmanager
from dataclasses import dataclass
from functools import reduce

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.spec import QuerySpec
from ..plans.tree import condition, root_at
from .blocks import COMPACT_AFTER, Scratch
from .prefix import cut


#: A join goes in so many parts, or in fewer if they had less than so many rows of the cut edge's two tables.
PARTS, PART_ROWS = 4, 1_000_000


@contextmanager
def shuffles_dropped(spark: SparkSession):
    """Shuffle files of each action inside are deleted when it ends, not when the driver's garbage is collected."""
    name = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(name, None)
    spark.conf.set(name, "true")
    try:
        yield
    finally:
        spark.conf.unset(name) if before is None else spark.conf.set(name, before)


def named(df: DataFrame, alias: str) -> DataFrame:
    return df.select(*(F.col(c).alias(f"{alias}__{c}") for c in df.columns))


@dataclass(frozen=True)
class JoinOrder:
    """Edges in the order in which they are joined, each with the side of more rows first; a guess of the number of
    results; how many tasks are to share a key of the last join; and the rows of each table."""

    edges: list[tuple[str, str]]
    guess: float
    share: int
    rows: dict[str, int]


def plan(spec: QuerySpec, frames: dict[str, DataFrame], known: dict | None = None) -> JoinOrder:
    """Edges whose joins stay small come first and the one that makes the most results last, so that only tables and
    small joins are shuffled: the results go from the last join straight to what reads them. The guesses are from the
    numbers of rows and of different keys (one pass over each table); they decide the order and nothing else.
    known: what was found of tables before, with the tables.
    """
    known = {} if known is None else known
    for a, df in frames.items():
        key = (id(df), tuple(spec.join_columns(a)))
        if key not in known:
            each = [F.approx_count_distinct(c).alias(c) for c in spec.join_columns(a)]
            known[key] = df.agg(F.count(F.lit(1)).alias("rows_"), *each).first().asDict(), df
    about = {a: known[id(df), tuple(spec.join_columns(a))][0] for a, df in frames.items()}
    part, rows = {a: a for a in frames}, {a: float(about[a]["rows_"]) for a in frames}

    def keys(p) -> int:
        return max(about[p.left][p.left_col], about[p.right][p.right_col], 1)

    def joined(e) -> float:
        n = rows[part[e.a]] * rows[part[e.b]]
        for p in e.preds:
            n /= keys(p) if p.op == "=" else 100 if p.op == "band" else 2
        return n

    out, left, share = [], list(spec.edges), 1
    while left:
        # how many rows there are more than in the larger side, or fewer
        e = min(left, key=lambda e: (joined(e) / max(rows[part[e.a]], rows[part[e.b]], 1), joined(e)))
        left.remove(e)
        n, (x, y) = joined(e), sorted((e.a, e.b), key=lambda a: -rows[part[a]])
        keep, gone = part[x], part[y]
        part = {a: keep if g == gone else g for a, g in part.items()}
        rows[keep] = n
        out.append((x, y))
        if not left and e.equal:
            share = max(1, min(32, 200 // max(map(keys, e.equal))))
    return JoinOrder(out, rows[part[next(iter(frames))]], share, {a: about[a]["rows_"] for a in frames})


def order_of(spec: QuerySpec) -> JoinOrder:
    """The plan of a query's own tables, made once."""
    if not hasattr(spec, "_order"):
        spec._order = plan(spec, spec.tables)
    return spec._order


def in_parts(spec: QuerySpec, frames: dict[str, DataFrame], order: JoinOrder, least_rows: int = PART_ROWS) -> list[dict[str, DataFrame]]:
    """The frames cut by a hash of an equality edge's columns: each result is in the join of exactly one part.

    The edge is the one whose tables have the most rows, which are then never all shuffled at once.
    """
    kinds = {a: dict(df.dtypes) for a, df in frames.items()}
    # equal values of these types have equal hashes; of two types, or of floating point, they need not
    preds = [p for e in spec.edges for p in e.equal if kinds[p.left][p.left_col] == kinds[p.right][p.right_col] in ("smallint", "int", "bigint", "date", "string")]
    p = max(preds, key=lambda p: order.rows[p.left] + order.rows[p.right], default=None)
    n = 1 if p is None else min(PARTS, (order.rows[p.left] + order.rows[p.right]) // least_rows)
    if n <= 1:
        return [frames]
    only = lambda a, c, i: frames[a].where(F.pmod(F.hash(c), F.lit(n)) == i)
    return [{**frames, p.left: only(p.left, p.left_col, i), p.right: only(p.right, p.right_col, i)} for i in range(n)]


def full_join(spec: QuerySpec, frames: dict[str, DataFrame] | None = None, hint: str | None = None, order: JoinOrder | None = None, counts: bool = False) -> DataFrame:
    """The whole join, columns alias__column. hint: 'shuffle_hash' or 'merge' for hash and tree indexes.

    counts: if the last join has few keys and no other predicate, each row of its left side meets one row more, without
    ids, whose column `stands` is how many results the row has there (null for those results).
    """
    frames, order = frames or spec.tables, order or order_of(spec)
    part, made = {a: a for a in frames}, {a: named(df, a) for a, df in frames.items()}
    for a, b in order.edges:
        on = reduce(lambda x, y: x & y, (condition(p) for p in spec.edge(a, b).preds))
        left, right = made[part[a]], made[part[b]]
        if (a, b) == order.edges[-1] and order.share > 1:  # few keys: each is shared by several tasks
            if counts and not spec.edge(a, b).ranged:
                keys = [f"{b}__{c}" for c in dict.fromkeys(spec.edge(a, b).columns(b))]
                more = right.groupBy(*keys).agg(F.count(F.lit(1)).alias("stands"))
                right = right.withColumn("stands", F.lit(None).cast("long")).unionByName(more, allowMissingColumns=True)
            left = left.withColumn("share_a", F.pmod(F.monotonically_increasing_id(), F.lit(order.share)).cast("int"))
            right = right.withColumn("share_b", F.explode(F.sequence(F.lit(0), F.lit(order.share - 1))))
            on = on & (F.col("share_a") == F.col("share_b"))
        keep, gone = part[a], part[b]
        made[keep] = left.join(right.hint(hint) if hint else right, on)
        part = {x: keep if g == gone else g for x, g in part.items()}
    out = made[part[next(iter(frames))]]
    stands = [c for c in out.columns if c == "stands"]
    return out.select(*(f"{a}__{c}" for a in root_at(spec, next(iter(frames))).walk() for c in frames[a].columns), *stands)


def full_join_counts(spec: QuerySpec, columns: list[str]) -> DataFrame:
    """The whole join by some of its columns (alias__column), with n, how many results have them.

    Rows of a joined part that agree in all that is still asked of them are one row, with their number: a result is
    counted, not written out, so that nothing larger than its tables' own combinations is shuffled.
    """
    order, left = order_of(spec), list(spec.edges)
    part, made = {a: a for a in spec.tables}, {}

    def merged(df: DataFrame, members: list[str], n: str) -> DataFrame:
        later = {f"{x}__{c}" for e in left for x in (e.a, e.b) if x in members for c in e.columns(x)}
        keep = [c for c in df.columns if c in later or c in columns]
        return df.groupBy(*keep).agg(F.expr(f"sum({n}) AS n"))

    for a, df in spec.tables.items():
        made[a] = merged(named(df, a).withColumn("n", F.lit(1).cast("long")), [a], "n")
    for a, b in order.edges:
        edge = spec.edge(a, b)
        left.remove(edge)
        on = reduce(lambda x, y: x & y, (condition(p) for p in edge.preds))
        keep, gone = part[a], part[b]
        both = made[keep].withColumnRenamed("n", "n_a").join(made[gone].withColumnRenamed("n", "n_b"), on)
        part = {x: keep if g == gone else g for x, g in part.items()}
        made[keep] = merged(both, [x for x, g in part.items() if g == keep], "n_a * n_b")
    return made[part[next(iter(spec.tables))]].select(*columns, "n")


def least(join: DataFrame, m: int, seed: int, guess: float) -> tuple[DataFrame, int]:
    """The m results (rids alone) with the least random keys, with their `key`, and the number of all results, in one pass.

    Keys are uniform, so the least m lie below a bound known from the number of results: those below it are rows of their
    own, all others are only counted. The bound is from a guess; if too few lie below, from the number found.
    In a join with `stands`, its rows say how many results there are, and most results end at the comparison with the bound.
    """
    columns = [c for c in join.columns if c.endswith("__rid")]
    counted = "stands" in join.columns
    while True:
        bound = min(1.0, (4 * m + 50) / max(guess, 1.0))
        drawn = join.select(*columns, *(["stands"] if counted else [F.lit(1).cast("long").alias("stands")])).withColumn("key", F.rand(seed))
        if counted:
            drawn = drawn.where((F.col("key") < bound) | F.col("stands").isNotNull())
        kept = drawn.withColumn("one", F.when(F.col("stands").isNull() if counted else F.col("key") < bound, F.monotonically_increasing_id()))
        first = [F.first(c).alias(c) for c in (*columns, "key")]
        # a group for each result below the bound, one (null) for all others
        rows = cut(kept.groupBy("one").agg(F.sum("stands").alias("n_"), *first))
        n, low = (int(x) for x in rows.agg(F.coalesce(F.sum("n_"), F.lit(0)), F.count("one")).first())
        if bound == 1.0 or low >= min(m, n):
            return rows.where("one IS NOT NULL").orderBy("key").limit(m).drop("one", "n_"), n
        guess = n if n < guess else guess / 4


def slim(spec: QuerySpec, frames: dict[str, DataFrame]) -> dict[str, DataFrame]:
    """The tables' join columns and rid: all that a join needs to tell its results apart."""
    seen: dict = {}
    for a, df in frames.items():
        seen.setdefault((id(df), tuple(spec.join_columns(a))), df.select(*spec.join_columns(a), "rid"))
    return {a: seen[id(df), tuple(spec.join_columns(a))] for a, df in frames.items()}


def with_payload(rows: DataFrame, frames: dict[str, DataFrame]) -> DataFrame:
    """Few results of slim tables (at most m rows) with all columns of their rows."""
    out = rows.select("key", *(f"{a}__rid" for a in frames))
    for a, df in frames.items():
        ids = rows.select(F.col(f"{a}__rid").alias("rid")).distinct()
        out = named(df.join(ids, "rid", "left_semi").dropDuplicates(), a).join(out, f"{a}__rid")
    return out.select("key", *(f"{a}__{c}" for a, df in frames.items() for c in df.columns))


def counted_sample(spec: QuerySpec, m: int, seed: int) -> tuple[DataFrame, int]:
    """m results without replacement by the least random keys over the whole join, and the join's size.

    Tables without rid have a hash of the whole row for one: rows of one hash are equal rows, or another hash is taken.
    """
    order = order_of(spec)
    for salt in range(100):
        made: dict = {}
        for df in spec.tables.values():
            made.setdefault(id(df), df if "rid" in df.columns else df.withColumn("rid", F.xxhash64(F.lit(salt), *df.columns)))
        frames = {a: made[id(df)] for a, df in spec.tables.items()}
        low, n = least(full_join(spec, slim(spec, frames), order=order), m, seed, order.guess)
        low = cut(low)
        rows = cut(with_payload(low, frames))
        if rows.count() == low.count():
            break
    return rows.select(*(f"{a}__{c}" for a, df in spec.tables.items() for c in df.columns)), n


def full_join_sample(spec: QuerySpec, m: int, seed: int) -> DataFrame:
    """m results without replacement by the least random keys over the whole join."""
    return counted_sample(spec, m, seed)[0]


def sample_then_join(spec: QuerySpec, p: float, seed: int) -> DataFrame:
    """The negative control: each table sampled first. Results come at equal rates, but not independently."""
    rate = p ** (1 / len(spec.tables))
    return full_join(spec, {a: df.sample(rate, seed + i) for i, (a, df) in enumerate(spec.tables.items())})


class SymmetricJoin:
    """Keeps the least m random keys over all results; each insert computes all new results, each refill the whole join."""

    def __init__(self, spec: QuerySpec, m: int, seed: int = 1, index: str = "hash"):
        self.spec, self.m, self.seed = spec, m, seed
        self.hint = "shuffle_hash" if index == "hash" else "merge"
        self.frames = dict(spec.tables)
        self.scratch = Scratch(next(iter(spec.tables.values())).sparkSession)
        self.rows_materialised = 0
        self.known: dict = {}
        self.unions = dict.fromkeys(spec.tables, 0)
        self.sample = self._merge(None, self.frames)

    def _merge(self, old: DataFrame | None, frames: dict[str, DataFrame]) -> DataFrame:
        """The least m keys of old and of the new results of these frames, which are computed and counted in one pass, or part by part."""
        order = plan(self.spec, frames, self.known)
        parts = in_parts(self.spec, slim(self.spec, frames), order)
        low, self.last = None, 0
        with shuffles_dropped(self.scratch.spark):
            for part in parts:
                join = full_join(self.spec, part, self.hint, order, counts=True)
                new, n = least(join, self.m, self.seed + self.rows_materialised, order.guess / len(parts))
                low = self.scratch.cut(new if low is None else low.unionByName(new).orderBy("key").limit(self.m), self.m)
                self.last += n
                self.rows_materialised += n
            new = with_payload(low, frames)
            return self.scratch.cut((new if old is None else old.unionByName(new)).orderBy("key").limit(self.m), self.m)

    def index_bytes(self) -> int:
        """The size of conventional indexes on all join columns: sorted (columns, rid) for each end of each edge."""
        total = 0
        for e in self.spec.edges:
            for a in (e.a, e.b):
                columns = e.columns(a)
                df = self.scratch.cut(self.frames[a].select(*columns, "rid").sort(*columns))
                total += self.scratch.bytes(df._written_at)
        return total

    def insert(self, inserts: dict[str, DataFrame], lasting: bool = False) -> int:
        """Alias by alias, new results with the new contents before and the old ones behind; how many there were.

        lasting: the frames can be read at any time and give the same rows, so that they are not written here.
        """
        total, written, both = 0, {}, {}
        for a in self.spec.tables:
            if a in inserts:
                columns = self.frames[a].columns
                new = written.setdefault((id(inserts[a]), *columns), None) or (inserts[a].select(*columns) if lasting else cut(inserts[a].select(*columns)))
                written[(id(inserts[a]), *columns)] = new
                self.sample = self._merge(self.sample, {**self.frames, a: new})
                total += self.last
                # two aliases of a table have one union; it is read along, and written from time to time
                pair = id(self.frames[a]), id(new)
                if pair not in both:
                    rows = self.frames[a].unionByName(new)
                    both[pair] = (cut(rows) if self.unions[a] + 1 >= COMPACT_AFTER else rows), self.frames[a]
                self.frames[a] = both[pair][0]
                self.unions[a] = (self.unions[a] + 1) % COMPACT_AFTER
        return total

    def delete(self, deletes: dict[str, DataFrame]) -> int:
        """Purge, and if rows are missing then, sample the whole join anew."""
        for a, gone in deletes.items():
            with shuffles_dropped(self.scratch.spark):
                self.frames[a] = cut(self.frames[a].join(gone.select("rid"), "rid", "left_anti").select(*self.frames[a].columns))
            self.sample = cut(self.sample.join(gone.select(F.col("rid").alias(f"{a}__rid")), f"{a}__rid", "left_anti"))
        left = self.sample.count()
        if left < self.m:
            self.sample = self._merge(None, self.frames)
        return self.m - left


def placed(df: DataFrame) -> DataFrame:
    """df with rid, unique but in no order: a row's place in its file, for a selection of a file's columns; else in what is written."""
    names = [f.rsplit("/", 1)[-1] for f in df.inputFiles()]
    if 0 < len(set(names)) == len(names) <= 1000 and all(n.isascii() and "%" not in n for n in names):
        try:
            file = "0" if len(names) == 1 else "array_position(array(" + ", ".join(f"'{n}'" for n in names) + "), _metadata.file_name)"
            return df.selectExpr("*", f"shiftleft(CAST({file} AS BIGINT), 40) + _metadata.row_index AS rid")
        except AnalysisException:  # not a plain read of Parquet files
            pass
    return cut(df.withColumn("rid", F.monotonically_increasing_id()))


def with_rids(spec: QuerySpec) -> QuerySpec:
    """The same query over tables that carry rid."""
    seen: dict[int, DataFrame] = {}
    out = {}
    for a, df in spec.tables.items():
        if id(df) not in seen:
            seen[id(df)] = df if "rid" in df.columns else placed(df)
        out[a] = seen[id(df)]
    return QuerySpec(out, spec.joins)
