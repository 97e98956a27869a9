"""The aggregate index: weighted vertices in order, cut into blocks, with signed changes beside them.

Rows (order columns, n, ids, w) are range-partitioned by their order and written as Parquet with a folder for each
block. The driver holds one bound and one total for each block; their running sum gives every block's offset. A
question reads only the blocks that it falls into: the sum of the weights before a key, the totals of key ranges, or
the row that covers a number. A change is appended as a small frame of signed rows and moves totals alone; questions
add the changes of the blocks that they read. When the changes have grown, base and changes are written anew.

Frames that are known to have at most LOCAL_ROWS rows (positions, states of a walk, changes), and no more values than
the driver's memory allows, are held by the driver instead of being written. Expressions are SQL text: a bound array of a thousand blocks is one call that way.
"""

from __future__ import annotations

import tempfile
import uuid

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..plans.spec import Edge

#: Rows of a block, and the most rows of a frame that the driver holds.
BLOCK_ROWS, LOCAL_ROWS = 25_000, 100_000
#: Bytes of the driver's heap for each value of a frame that it holds: one is there as Arrow, as a row, in tasks and in
#: broadcasts, several frames at a time, and their garbage makes the heap grow.
HEAP_PER_VALUE = 8192
#: About how many blocks there are at most: larger indexes have larger ones.
BLOCKS = 500
#: Changes are written into the base after this many, or when they are more rows than the base (and a block).
COMPACT_AFTER = 8


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir. Only a local session may do without one."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        folder = spark.conf.get("spark.checkpoint.dir", None)
        if folder is None:
            if not sc.master.startswith("local"):
                raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
            folder = tempfile.mkdtemp(prefix="checkpoint")
        sc.setCheckpointDir(folder)
    return sc.getCheckpointDir()


def few(df: DataFrame) -> int | None:
    """How many rows a frame has that the driver holds."""
    return getattr(df, "_rows", None)


def holds(df: DataFrame, rows: int | None) -> bool:
    """Whether the driver is to hold a frame of so many rows, by their number and by its own memory."""
    if rows is None or rows > LOCAL_ROWS:
        return False
    heap = df.sparkSession._jvm.java.lang.Runtime.getRuntime().maxMemory()
    return rows * len(df.columns) * HEAP_PER_VALUE <= heap


class Scratch:
    """Tables written below one folder of the shared folder, or held by the driver."""

    def __init__(self, spark: SparkSession):
        self.spark, self.folder = spark, f"{shared_folder(spark)}/index-{uuid.uuid4().hex}"
        self.written: list[str] = []

    def path(self) -> str:
        self.written.append(f"{self.folder}/{uuid.uuid4().hex}")
        return self.written[-1]

    def cut(self, df: DataFrame, most: int | None = None) -> DataFrame:
        """Write df, or hold it if it has at most so many rows and they are few, and go on from there."""
        schema = df.schema
        if holds(df, most):
            rows = df.toArrow()
            out = self.spark.createDataFrame(rows, schema) if rows.num_rows else self.spark.createDataFrame([], schema)
            out._rows, out._arrow = rows.num_rows, rows
            return out
        path = self.path()
        df.write.parquet(path)
        out = self.spark.read.schema(schema).parquet(path)
        out._written_at, out._most = path, most
        return out

    def drop(self, path: str) -> None:
        """Delete a table that nothing reads any more."""
        where = self.spark._jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(where, True)

    def since(self, mark: int, keep: set[str] = frozenset()) -> None:
        """Delete what was written after the first `mark` tables, but for `keep`."""
        for p in self.written[mark:]:
            if p not in keep:
                self.drop(p)
        self.written = self.written[:mark] + [p for p in self.written[mark:] if p in keep]

    def bytes(self, path: str | None = None) -> int:
        """The size of a written table, or of all."""
        where = self.spark._jvm.org.apache.hadoop.fs.Path(path or self.folder)
        files = where.getFileSystem(self.spark._jsc.hadoopConfiguration())
        return files.getContentSummary(where).getLength() if files.exists(where) else 0


def literal(value, kind: T.DataType) -> str:
    if value is None:
        return f"CAST(NULL AS {kind.simpleString()})"
    if isinstance(kind, T.BinaryType):
        return f"X'{bytes(value).hex()}'"
    text = str(value).replace("\\", "\\\\").replace("'", "\\'")
    return f"CAST('{text}' AS {kind.simpleString()})"


def count_before(values: str, n: int, goes_on: str) -> str:
    """SQL of how many leading values of an ascending array satisfy goes_on (of {v}), by bisection."""
    mid = "CAST((s.a + s.b) div 2 AS INT)"
    holds = goes_on.replace("{v}", f"get({values}, {mid})")
    return (
        f"aggregate(sequence(1, {n.bit_length() + 1}), named_struct('a', 0, 'b', {n}), (s, i) -> CASE WHEN s.a >= s.b THEN s "
        f"WHEN {holds} THEN named_struct('a', {mid} + 1, 'b', s.b) ELSE named_struct('a', s.a, 'b', {mid}) END).a"
    )


class Blocks:
    """An aggregate index over rows (order columns, n, ids, w): n tuples, the exclusive or of their rids, their weight."""

    def __init__(self, scratch: Scratch, path: str | None, schema: T.StructType, order: list[str], kind: str, held: DataFrame | None = None):
        """path: the folder of the base; or held: a base of one block that the driver has."""
        self.scratch, self.path, self.held, self.schema, self.order, self.kind = scratch, path, held, schema, order, kind
        self.type = {f.name: f.dataType for f in schema}
        self.deltas: list[DataFrame] = []
        self.read: DataFrame | None = None
        self.delta_rows = self.rewritten = 0
        if held is not None:
            self.ids, self.firsts, self.rows_in_base = [0], [], few(held)
            self.by_block = {0: sum(int(x) for x in held._arrow.column("w").to_pylist())}
            return
        first = self.base().groupBy("block").agg(F.expr(f"min(struct({', '.join(order)}))").alias("first"), F.expr("sum(w)").alias("w"), F.expr("count(*)").alias("rows"))
        found = sorted(first.collect(), key=lambda r: r["block"])  # a row for each block
        self.ids = [r["block"] for r in found] or [0]
        self.firsts = [tuple(r["first"]) for r in found]
        self.by_block = {r["block"]: int(r["w"]) for r in found} or {0: 0}
        self.rows_in_base = sum(r["rows"] for r in found)

    @staticmethod
    def build(rows: DataFrame, order: list[str], scratch: Scratch, kind: str = "long", most: int | None = None) -> Blocks:
        """most: a bound of the number of rows, if one is known."""
        extra = ["ids"] if "ids" in rows.columns else ["CAST(0 AS BIGINT) AS ids"]
        rows = rows.selectExpr(*order, "CAST(n AS BIGINT) AS n", *extra, f"CAST(w AS {kind}) AS w")
        schema = rows.schema
        if most is None:
            rows = scratch.cut(rows)
            most = rows.count()
        base = rows.selectExpr("0 AS block", "*")
        if most <= BLOCK_ROWS and holds(base, most):
            return Blocks(scratch, None, schema, order, kind, held=scratch.cut(base, most))
        path = scratch.path()
        rows.repartitionByRange(-(-most // max(BLOCK_ROWS, most // BLOCKS)), *order).withColumn("block", F.spark_partition_id()).write.partitionBy("block").parquet(path)
        return Blocks(scratch, path, schema, order, kind)

    def clone(self) -> Blocks:
        """Another index over the same base, with changes of its own from here on."""
        out = object.__new__(Blocks)
        out.__dict__.update(self.__dict__)
        out.deltas, out.by_block = list(self.deltas), dict(self.by_block)
        return out

    def base(self) -> DataFrame:
        if self.held is not None:
            return self.held
        if self.read is None:  # once: each read lists the folders of all blocks
            schema = T.StructType([*self.schema.fields, T.StructField("block", T.IntegerType())])
            self.read = self.scratch.spark.read.schema(schema).parquet(self.path)
        return self.read

    def rows(self, touched: DataFrame | list[int] | None = None, keys: DataFrame | None = None) -> DataFrame:
        """block, order columns, n, ids and w of the rows (of the touched blocks: their ids, or a frame of them).

        keys: only rows of these values of some order columns; they are chosen before changes are added.
        """
        if touched is None or self.held is not None:
            some = lambda df: df
        elif isinstance(touched, list):
            some = lambda df: df.where(f"block IN ({', '.join(map(str, touched)) or 'NULL'})")
        else:
            ids = F.broadcast(touched)  # a row for each block at most
            some = lambda df: df.join(ids, "block", "left_semi")
        columns = ["block", *self.order, "n", "ids", "w"]
        if keys is not None:
            near = some
            some = lambda df: near(df).join(keys, keys.columns, "left_semi")
        out = some(self.base()).select(*columns)
        if not self.deltas:
            return out
        for d in self.deltas:
            out = out.union(some(d).select(*columns))
        if keys is not None:
            out = out.groupBy("block", *self.order).agg(F.expr("sum(n) AS n"), F.expr("bit_xor(ids) AS ids"), F.expr(f"CAST(sum(w) AS {self.kind}) AS w"))
            return out.where("n <> 0 or w <> 0")
        out = out.repartition("block").groupBy("block", *self.order).agg(F.expr("sum(n) AS n"), F.expr("bit_xor(ids) AS ids"), F.expr(f"CAST(sum(w) AS {self.kind}) AS w"))
        return out.where("n <> 0 or w <> 0")

    @property
    def total(self) -> int:
        return sum(self.by_block.values())

    @property
    def starts(self) -> list[int]:
        """The weight before each block."""
        out, at = [], 0
        for i in self.ids:
            out.append(at)
            at += self.by_block[i]
        return out

    def _numbers(self, values: list[int]) -> str:
        kind = T.LongType() if self.kind == "long" else T.DecimalType(38, 0)
        return f"array({', '.join(literal(v, kind) for v in values)})"

    def _offset(self) -> str:
        if len(self.ids) == 1:
            return self._numbers([0])[6:-1]
        by_id = [0] * (max(self.ids) + 1)
        for i, s in zip(self.ids, self.starts, strict=True):
            by_id[i] = s
        return f"get({self._numbers(by_id)}, block)"

    def _nth(self, count: str) -> str:
        """SQL of the id of the block with the last of so many starts."""
        if len(self.ids) == 1:
            return str(self.ids[0])
        return f"get(array({', '.join(map(str, self.ids))}), greatest({count} - 1, 0))"

    def block_of(self, prefix: list[str], fa: str = "fa", fb: str = "fb", values: list[str] | None = None) -> str:
        """SQL of the block in which a bound falls (see before)."""
        if len(self.ids) == 1:
            return str(self.ids[0])
        *most, last = prefix
        at = [self.order.index(c) for c in prefix]

        def point(vs: list[str], a: str, b: str) -> str:
            return f"struct({', '.join([*vs[:-1], a, vs[-1], b])})"

        firsts = ", ".join(point([literal(f[i], self.type[self.order[i]]) for i in at], "0", "0") for f in self.firsts)
        bound = point([f"CAST({v} AS {self.type[c].simpleString()})" for v, c in zip(values or prefix, prefix, strict=True)], f"CAST({fa} AS INT)", f"CAST({fb} AS INT)")
        return self._nth(count_before(f"array({firsts})", len(self.firsts), f"{{v}} < {bound}"))

    def _touched(self, asked: list[DataFrame], small: bool) -> DataFrame | list[int]:
        """The blocks of asked frames: listed if the frames are few rows, which needs no job; else as a frame."""
        if self.held is not None:
            return [0]
        if small:
            return sorted({r[0] for a in asked for r in a.select("block").collect()})
        out = asked[0].select("block")
        for a in asked[1:]:
            out = out.union(a.select("block"))
        return out.distinct()

    def before(self, asked: DataFrame | list[DataFrame], prefix: list[str], out: str = "before", everywhere: bool = False, small: bool = False) -> DataFrame:
        """asked with `out`, the weight of the rows before each bound; the bound's columns are left out.

        asked has the columns prefix (the index's names), fa (-1 or 1: before or behind all rows of the columns but the
        last) and fb (-1 or 1: before or behind all rows of all columns), of which one is 0. everywhere: it asks all
        blocks. small: it is few rows.
        """
        asked = asked if isinstance(asked, list) else [asked]
        keep = [c for c in asked[0].columns if c not in (*prefix, "fa", "fb")]
        want = T.StructType([f for f in asked[0].schema if f.name in keep]).simpleString()
        asked = [a.selectExpr(f"{self.block_of(prefix)} AS block", "*") for a in asked]
        union = self.rows(None if everywhere else self._touched(asked, small)).selectExpr("block", *prefix, "0 AS fa", "0 AS fb", "w", f"CAST(NULL AS {want}) AS want")
        for a in asked:
            union = union.union(a.selectExpr("block", *(f"CAST({c} AS {self.type[c].simpleString()}) AS {c}" for c in prefix), "CAST(fa AS INT) AS fa", "CAST(fb AS INT) AS fb", f"CAST(0 AS {self.kind}) AS w", f"struct({', '.join(keep)}) AS want"))
        order = ", ".join([*prefix[:-1], "fa", prefix[-1], "fb"])
        found = union.selectExpr("block", "want", f"sum(w) OVER (PARTITION BY block ORDER BY {order} ROWS UNBOUNDED PRECEDING) AS upto").where("want IS NOT NULL")
        return found.selectExpr("want.*", f"CAST(upto + {self._offset()} AS {self.kind}) AS {out}")

    def locate(self, targets: DataFrame, number: str, keep: list[str], small: bool = False) -> DataFrame:
        """targets without `number`, with `hit` (the struct of `keep` of the row that covers it) and `rem`, what is left of it."""
        others = [c for c in targets.columns if c != number]
        want = T.StructType([f for f in targets.schema if f.name in others]).simpleString()
        # an empty block starts where the next one does: the last block with that start covers the number
        block = self._nth(count_before(self._numbers(self.starts), len(self.ids), f"{{v}} <= {number}"))
        asked = targets.selectExpr(f"{block} AS block", "*")
        rows = self.rows(self._touched([asked], small)).where("w > 0")
        rows = rows.selectExpr("block", *keep, f"CAST(sum(w) OVER (PARTITION BY block ORDER BY {', '.join(self.order)} ROWS UNBOUNDED PRECEDING) - w AS {self.kind}) AS at")
        row = f"struct(struct({', '.join(keep)}) AS kept, at)"
        index = rows.selectExpr("block", "at", "0 AS side", f"{row} AS row", f"CAST(NULL AS {want}) AS want")
        kind = index.schema["row"].dataType.simpleString()
        wanted = asked.selectExpr("block", f"CAST({number} - {self._offset()} AS {self.kind}) AS at", "1 AS side", f"CAST(NULL AS {kind}) AS row", f"struct({', '.join(others)}) AS want")
        found = index.union(wanted).selectExpr("side", "at", "want", "last(row, true) OVER (PARTITION BY block ORDER BY at, side ROWS UNBOUNDED PRECEDING) AS hit").where("side = 1")
        return found.selectExpr("want.*", "hit.kept AS hit", f"CAST(at - hit.at AS {self.kind}) AS rem")

    # edges

    def sides(self, edge: Edge, own: str, values: list[str]) -> tuple[list[str], list[tuple[list[str], int, int]]]:
        """The order columns that an edge uses, and the low and the high bound (values, fa, fb) of the rows of `own`
        that join a vertex of the edge's other end with these values (SQL)."""
        columns, other = edge.columns(own), edge.other(own)
        if edge.ranged is None:
            return columns, [(values, 0, f) for f in (-1, 1)]
        _, op, _ = edge.ranged.seen_from(other)
        *equal, x = values
        if op == "band":
            width = edge.ranged.width
            if isinstance(self.type[columns[-1]], T.IntegralType):
                width = -int(-width // 1)
            return columns, [([*equal, f"{x} - {width!r}"], 0, 1), ([*equal, f"{x} + {width!r}"], 0, -1)]
        low, high, at = ([*equal, "NULL"], -1, 0), ([*equal, "NULL"], 1, 0), lambda f: ([*equal, x], 0, f)
        return columns, {"<": [at(1), high], "<=": [at(-1), high], ">": [low, at(-1)], ">=": [low, at(1)]}[op]

    def span(self, asked: DataFrame, edge: Edge, own: str, everywhere: bool = False, small: bool = False) -> DataFrame:
        """For each different vertex of the other end in `asked`: its edge columns, start and total of its joining rows here."""
        theirs = edge.columns(edge.other(own))
        v = asked.selectExpr(f"struct({', '.join(theirs)}) AS vertex_asked")
        v = v if small else v.distinct()
        columns, bounds = self.sides(edge, own, [f"vertex_asked.{c}" for c in theirs])
        both = [v.selectExpr("vertex_asked", f"{i} AS side_asked", *(f"CAST({x} AS {self.type[c].simpleString()}) AS {c}" for x, c in zip(values, columns, strict=True)), f"{fa} AS fa", f"{fb} AS fb") for i, (values, fa, fb) in enumerate(bounds)]
        found = self.before(both, columns, everywhere=everywhere, small=small)
        ends = found.groupBy("vertex_asked").agg(F.expr("max(CASE WHEN side_asked = 0 THEN before END) AS start"), F.expr("max(CASE WHEN side_asked = 1 THEN before END) AS stop"))
        return ends.selectExpr("vertex_asked.*", "start", f"CAST(stop - start AS {self.kind}) AS total")

    def near(self, asked: DataFrame, edge: Edge, own: str) -> DataFrame:
        """The rows of the blocks in which rows can be that join one of `asked` (edge columns of the other end)."""
        if len(self.ids) == 1:
            return self.rows()
        columns, bounds = self.sides(edge, own, edge.columns(edge.other(own)))
        return self.rows(self._between(asked, columns, bounds))

    def _between(self, asked: DataFrame, columns: list[str], bounds: list[tuple[list[str], int, int]]) -> list[int]:
        """The blocks from the low to the high bound of each row of asked."""
        ids = f"array({', '.join(map(str, self.ids))})"
        low, high = (f"array_position({ids}, {self.block_of(columns, str(fa), str(fb), values)})" for values, fa, fb in bounds)
        if few(asked) is not None:  # without a job
            places = {(r[0], r[1]) for r in asked.selectExpr(low, high).collect()}
        else:
            places = asked.selectExpr(f"{low} AS low", f"{high} AS high").distinct().collect()  # at most a pair of blocks for each
        return sorted({i for a, z in places for i in self.ids[a - 1 : z]})

    def range_total(self, asked: DataFrame, column: str, low: str, high: str) -> DataFrame:
        """asked with `total`, the weight of the rows whose first order column is in [low, high)."""
        both = None
        for i, end in enumerate((low, high)):
            side = asked.selectExpr(f"struct({', '.join(asked.columns)}) AS vertex_asked", f"{i} AS side_asked", f"CAST({end} AS {self.type[column].simpleString()}) AS {column}", "0 AS fa", "-1 AS fb")
            both = side if both is None else both.union(side)
        found = self.before(both, [column])
        ends = found.groupBy("vertex_asked").agg(F.expr("max(CASE WHEN side_asked = 1 THEN before END) - max(CASE WHEN side_asked = 0 THEN before END) AS total"))
        return ends.select("vertex_asked.*", "total")

    # equality: the rows of keys

    def matching(self, keys: DataFrame, columns: list[str], own: list[str]) -> DataFrame:
        """The rows whose leading order columns `own` are among keys (columns, in the same order)."""
        named = keys.selectExpr(*(f"CAST({c} AS {self.type[o].simpleString()}) AS {o}" for c, o in zip(columns, own, strict=True)))
        named._rows = few(keys)
        # keys that are a good part of the rows are in all blocks
        all_blocks = len(self.ids) == 1 or few(keys) is None and (getattr(keys, "_most", None) or 0) * 20 > self.rows_in_base
        touched = None if all_blocks else self._between(named, own, [(own, 0, -1), (own, 0, 1)])
        return self.rows(touched, named if few(keys) is None else F.broadcast(named))

    def totals(self, keys: DataFrame, columns: list[str], own: list[str]) -> DataFrame:
        """columns of the keys that have rows, with `total`, their weight, and `rows`, how many rows weigh anything."""
        found = self.matching(keys, columns, own).where("w <> 0").groupBy(*own).agg(F.expr(f"CAST(sum(w) AS {self.kind}) AS total"), F.expr("count(*) AS rows"))
        return found.selectExpr(*(f"{o} AS {c}" for c, o in zip(columns, own, strict=True)), "total", "rows")

    def pick(self, state: DataFrame, key: str, own: list[str], number: str, keep: list[str]) -> DataFrame:
        """As locate(), the number counting within the rows of a key: `key` is a struct of values of the order columns `own`.

        A key's rows are summed in one task: for keys of few rows.
        """
        others = [c for c in state.columns if c != number]
        want = T.StructType([f for f in state.schema if f.name in others]).simpleString()
        keys = state.select(f"{key}.*")
        keys._rows = few(state)
        rows = self.matching(keys, keys.columns, own).where("w > 0")
        part, order = ", ".join(own), ", ".join([c for c in self.order if c not in own] or own)
        rows = rows.selectExpr(*own, f"struct({', '.join(keep)}) AS kept", f"CAST(sum(w) OVER (PARTITION BY {part} ORDER BY {order} ROWS UNBOUNDED PRECEDING) - w AS {self.kind}) AS at")
        kind = rows.schema["kept"].dataType.simpleString()
        union = rows.selectExpr(*own, "at", "0 AS side", "struct(kept, at) AS row", f"CAST(NULL AS {want}) AS want").union(
            state.selectExpr(*(f"CAST({key}.{c} AS {self.type[o].simpleString()}) AS {o}" for c, o in zip(keys.columns, own, strict=True)), f"CAST({number} AS {self.kind}) AS at", "1 AS side", f"CAST(NULL AS struct<kept:{kind},at:{self.kind.replace('long', 'bigint')}>) AS row", f"struct({', '.join(others)}) AS want")
        )
        found = union.selectExpr("side", "at", "want", f"last(row, true) OVER (PARTITION BY {part} ORDER BY at, side ROWS UNBOUNDED PRECEDING) AS hit").where("side = 1")
        return found.selectExpr("want.*", "hit.kept AS hit", f"CAST(at - hit.at AS {self.kind}) AS rem")

    # changes

    def append(self, delta: DataFrame, most: int | None = None) -> int:
        """Add signed rows (order columns, n, ids, w), at most `most` if that is known; how many there were."""
        d = delta.selectExpr(f"{self.block_of(self.order, '0', '1')} AS block", *self.order, "CAST(n AS BIGINT) AS n", "ids", f"CAST(w AS {self.kind}) AS w").where("n <> 0 or w <> 0")
        d = self.scratch.cut(d, most)
        if few(d) is not None:
            blocks, weights = np.asarray(d._arrow.column("block")), d._arrow.column("w").to_pylist()
            moved = {}
            for b, w in zip(blocks.tolist(), weights, strict=True):
                moved[b] = moved.get(b, 0) + int(w)
            n = few(d)
        else:
            found = d.groupBy("block").agg(F.expr("sum(w) AS w"), F.expr("count(*) AS rows")).collect()  # a row for each block at most
            moved, n = {r["block"]: int(r["w"]) for r in found}, sum(r["rows"] for r in found)
        if n:
            for b, w in moved.items():
                self.by_block[b] += w
            self.deltas = [*self.deltas, d]
            self.delta_rows += n
            if len(self.deltas) >= COMPACT_AFTER or self.delta_rows > max(BLOCK_ROWS, self.rows_in_base):
                self.compact()
        return n

    def compact(self) -> None:
        fresh = Blocks.build(self.rows().drop("block"), self.order, self.scratch, self.kind)
        fresh.rewritten = self.rewritten + fresh.rows_in_base
        self.__dict__.update(fresh.__dict__)

    def bytes(self) -> int:
        """What base and changes take, written or held."""
        return sum(map(self.scratch.bytes, self.folders())) + sum(df._arrow.nbytes for df in [self.held, *self.deltas] if df is not None and few(df) is not None)

    def folders(self) -> set[str]:
        """The folders that the index reads."""
        return {self.path, *(getattr(d, "_written_at", None) for d in self.deltas)} - {None}
