"""The weighted join graph as DataFrames: vertices, weights for every root, access by number.

A vertex of an alias is a combination of its join attributes; it stands for the rows that have them. For an alias c
seen from a neighbour p, a row's weight is the number of ways to extend it on c's side of the tree: the product of
what its other neighbours send; a vertex's weight is the sum over its rows. What c sends to p is, for each vertex of
p, the sum of the weights of c's joining vertices. For equality edges that is a grouped sum; for comparisons and bands
it is two sums below a key of c's aggregate index (see blocks). Each directed edge has such an index, which is enough
for every root; a further index over rows picks the row inside a vertex, whose rows all weigh the same.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.spec import QuerySpec
from ..plans.tree import root_at
from .blocks import BLOCK_ROWS, LOCAL_ROWS, Blocks, Scratch, few
from .prefix import row_number


def vertices(df: DataFrame, columns: list[str]) -> DataFrame:
    """The vertices of a table: distinct join attributes and how many rows each stands for. Nulls join nothing."""
    return df.dropna(subset=columns).groupBy(*columns).agg(F.count(F.lit(1)).alias("n_tuples"))


def grouped(df: DataFrame, columns: list[str]) -> DataFrame:
    """As vertices(), with n, the rows, and ids, the exclusive or of their rids: the rid itself where n is 1."""
    if "rid" in columns:  # each row is a group
        return df.dropna(subset=columns).selectExpr(*columns, "CAST(1 AS BIGINT) AS n", "rid AS ids")
    ids = "bit_xor(rid)" if "rid" in df.columns else "CAST(0 AS BIGINT)"
    return df.dropna(subset=columns).groupBy(*columns).agg(F.expr("count(*) AS n"), F.expr(f"{ids} AS ids"))


def edges(spec: QuerySpec, a: str, b: str) -> DataFrame:
    """The edges of the join graph between the vertices of two neighbours (columns alias__column): for inspection and tests."""
    edge = spec.edge(a, b)
    ends = [vertices(spec.tables[x], spec.join_columns(x)).select(*(F.col(c).alias(f"{x}__{c}") for c in spec.join_columns(x))) for x in (a, b)]
    from ..plans.tree import condition

    return ends[0].join(ends[1], reduce(lambda x, y: x & y, (condition(p) for p in edge.preds)))


def div(x: str, y: str, kind: str) -> str:
    """SQL of the whole part of x / y for x >= 0, y > 0."""
    return f"{x} div {y}" if kind == "long" else f"CAST(({x} - {x} % {y}) / {y} AS {kind})"


class JoinIndex:
    """Vertices, messages and aggregate indexes of a query; each is made when first asked for, and kept.

    consolidate=False: each row is a vertex of its own (the form without consolidation).
    """

    #: Whether an aggregate index has the vertices that join nothing now: changes need them.
    whole = False

    def __init__(self, spec: QuerySpec, kind: str = "long", rids: bool = True, consolidate: bool = True):
        self.spec, self.kind, self.consolidate = spec, kind, consolidate
        self.scratch = Scratch(next(iter(spec.tables.values())).sparkSession)
        self.frames: dict[str, DataFrame] = {}
        seen: dict[int, DataFrame] = {}  # one row numbering for all aliases of a table
        for a, df in spec.tables.items():
            if "rid" in df.columns or not (rids or not consolidate):
                self.frames[a] = df
            else:
                if id(df) not in seen:
                    seen[id(df)] = row_number(df)
                self.frames[a] = seen[id(df)]
        self._vertices: dict = {}
        self._blocks: dict[tuple[str, str | None], Blocks] = {}
        self._tuples: dict[str, Blocks] = {}
        self._shared: dict = {}  # aggregate indexes by what they hold: equal copies of a table have one
        self.sums: dict[tuple[str, str], DataFrame] = {}

    # vertices

    def columns(self, alias: str) -> list[str]:
        """What tells an alias's vertices apart."""
        return [*self.spec.join_columns(alias), *([] if self.consolidate else ["rid"])]

    def order(self, c: str, p: str | None) -> list[str]:
        edge = self.spec.edge(c, p).columns(c) if p else []
        return [*edge, *(x for x in self.columns(c) if x not in edge)]

    def vertices(self, alias: str) -> tuple[DataFrame, int]:
        """An alias's vertices with n, the rows of each; and how many vertices there are."""
        key = (id(self.frames[alias]), tuple(self.columns(alias)))
        if key not in self._vertices:
            v = self.scratch.cut(grouped(self.frames[alias], self.columns(alias)))
            self._vertices[key] = v, v.count()
        return self._vertices[key]

    # weights

    def source(self, c: str) -> DataFrame:
        """c's vertices if they were made already, else its rows, as vertices of one row each."""
        made = self._vertices.get((id(self.frames[c]), tuple(self.columns(c))))
        columns = self.spec.join_columns(c)
        return made[0] if made else self.frames[c].dropna(subset=columns).selectExpr(*columns, "1 AS n")

    def sent(self, c: str, p: str, rows: DataFrame | None = None) -> DataFrame:
        """p's edge columns and `total`, what c sends to each vertex of p (of `rows`, if given) that has partners."""
        edge = self.spec.edge(c, p)
        if edge.ranged is not None:
            if rows is not None:
                return self.blocks(c, p).span(rows.dropna(subset=edge.columns(p)), edge, c).where("total > 0").drop("start")
            if (c, p) not in self.sums:
                v = self.vertices(p)[0]
                self.sums[c, p] = self.scratch.cut(self.blocks(c, p).span(v, edge, c, everywhere=True).where("total > 0").drop("start"))
        elif (c, p) not in self.sums:
            own, theirs = edge.columns(c), edge.columns(p)
            made = self._blocks.get((c, p))
            rows = self.weigh(c, p, self.source(c)) if made is None or made.deltas else made.rows().where("w > 0")
            seen = rows.groupBy(*own).agg(F.sum("w").cast(self.kind).alias("total"))
            self.sums[c, p] = seen.select(*(F.col(x).alias(y) for x, y in zip(own, theirs, strict=True)), "total")
        return self.sums[c, p]

    def weigh(self, c: str, p: str | None, rows: DataFrame, part: bool = False, whole: bool = False) -> DataFrame:
        """rows (c's columns and n) with t_k of each neighbour k but p, and `w` of the whole vertex, without those of weight 0.

        part: rows are not all of c's. whole: with those of weight 0.
        """
        near = [k for k in self.spec.neighbours(c) if k != p]
        for k in near:
            rows = rows.join(self.sent(k, c, rows if part else None).withColumnRenamed("total", f"t_{k}"), self.spec.edge(c, k).columns(c), "left" if whole else "inner")
            if whole:
                rows = rows.withColumn(f"t_{k}", F.expr(f"coalesce(t_{k}, CAST(0 AS {self.kind}))"))
        return rows.selectExpr("*", f"{self.product('n', near)} AS w")

    def product(self, first: str, near: list[str]) -> str:
        """SQL of first times the totals that some neighbours send."""
        out = f"CAST({first} AS {self.kind})"
        for k in near:
            out = f"CAST({out} * t_{k} AS {self.kind})"
        return out

    def weighted(self, c: str, p: str | None, frame: DataFrame | None = None) -> DataFrame:
        """c's rows (join columns, rid) with `w`, their weight seen from p (None: c is the root)."""
        rows = (self.frames[c] if frame is None else frame).dropna(subset=self.spec.join_columns(c))
        rows = rows.select(*dict.fromkeys([*self.spec.join_columns(c), *(["rid"] if "rid" in rows.columns else [])]), F.lit(1).alias("n"))
        out = self.weigh(c, p, rows, part=frame is not None)
        return out.select(*(x for x in rows.columns if x != "n"), "w")

    def size(self, root: str | None = None) -> int:
        """The number of join results."""
        root = root or next(iter(self.spec.tables))
        row = self.weigh(root, None, self.source(root)).agg(F.sum("w")).first()
        return int(row[0] or 0)

    def all_messages(self) -> dict[tuple[str, str], DataFrame]:
        """The messages of all directed edges: two for each edge, enough for every root."""
        return {(c, p): self.sent(c, p) for e in self.spec.edges for c, p in ((e.a, e.b), (e.b, e.a))}

    # aggregate indexes

    def signature(self, c: str, p: str | None) -> tuple:
        """What the aggregate index of c seen from p is made of."""
        below = [(tuple((*q.seen_from(c), q.width) for q in self.spec.edge(c, k).preds), self.signature(k, c)) for k in self.spec.neighbours(c) if k != p]
        return (id(self.frames[c]), tuple(self.order(c, p)), tuple(below))

    def blocks(self, c: str, p: str | None) -> Blocks:
        """The aggregate index of c's vertices seen from p (None: as the root)."""
        if (c, p) not in self._blocks:
            mark = self.signature(c, p)
            if mark not in self._shared:
                v, count = self.vertices(c)
                rows = v
                if any(k != p for k in self.spec.neighbours(c)):
                    rows = self.weigh(c, p, v, whole=self.whole)
                else:
                    rows = v.selectExpr("*", "n AS w")
                self._shared[mark] = Blocks.build(rows, self.order(c, p), self.scratch, self.kind, count)
            self._blocks[c, p] = self._shared[mark].clone()
        return self._blocks[c, p]

    def tuples(self, c: str) -> Blocks:
        """The aggregate index of c's rows within its vertices: row w weighs 1."""
        if c not in self._tuples:
            order = [*self.spec.join_columns(c), "rid"]
            mark = (id(self.frames[c]), tuple(order), "rows")
            if mark not in self._shared:
                rows = self.frames[c].dropna(subset=order[:-1]).selectExpr(*order, "1 AS n", "1 AS w")
                self._shared[mark] = Blocks.build(rows, order, self.scratch, self.kind)
            self._tuples[c] = self._shared[mark].clone()
        return self._tuples[c]

    def rows_of(self, c: str, rows: DataFrame) -> Blocks:
        """The same over some of c's rows alone."""
        order = [*self.spec.join_columns(c), "rid"]
        return Blocks.build(rows.dropna(subset=order[:-1]).selectExpr(*order, "1 AS n", "1 AS w"), order, self.scratch, self.kind)

    def rows_within(self, c: str, vertices: DataFrame) -> Blocks:
        """An index of rows that has those of some vertices (column `vertex`) at least."""
        return self.tuples(c)

    # access by number

    def locate(self, a: str, p: str | None, state: DataFrame, number: str, own: tuple[Blocks, DataFrame] | None = None) -> DataFrame:
        """state with a's vertex v_<a> that covers `number`, its row rid_<a>, the t (and s) of its children, and `rem`.

        Behind an equality edge the number counts within the rows of the key k_<a>, which are c_<a> many; keys of more
        rows than a block has are searched like numbers of the whole index.
        """
        blocks, among = own or (self.blocks(a, p), None)
        kids = [k for k in self.spec.neighbours(a) if k != p]
        most, keep = few(state), [*self.columns(a), "n", "ids"]
        if p is None or self.spec.edge(a, p).ranged is not None:
            found = blocks.locate(state, number, keep, small=most is not None)
        else:
            found = self.within(blocks, state, f"k_{a}", self.spec.edge(a, p).columns(a), f"c_{a}", number, keep).drop(f"k_{a}", f"c_{a}")
        state = self.scratch.cut(found.withColumnRenamed("hit", f"v_{a}"), most)
        if kids:
            state = self.scratch.cut(self.below(a, kids, state), most)
        if not self.consolidate:
            return state.selectExpr("*", f"v_{a}.rid AS rid_{a}")
        others = [c for c in state.columns if c != "rem"]
        each, columns = self.product("1", kids), self.spec.join_columns(a)
        state = state.selectExpr(*others, f"struct({', '.join(f'v_{a}.{c}' for c in columns)}) AS vertex", f"v_{a}.n AS n", f"{div('rem', each, self.kind)} AS nth", f"CAST(rem % {each} AS {self.kind}) AS held")
        # a vertex of one row needs no search for it
        single = state.where("n = 1").selectExpr(*others, "held AS rem", f"v_{a}.ids AS rid_{a}")
        many = state.where("n > 1")
        if most is not None:
            left = sum(v > 1 for (v,) in state.select("n").collect())
            if not left:
                single._rows = most
                return single
            many._rows = left
        else:
            many = self.scratch.cut(many)
            left = many.count()
            if not left:
                return single
            if left <= LOCAL_ROWS:
                many = self.scratch.cut(many, left)
        if among is None:
            rows = self.rows_within(a, many)
        else:
            keys = many.select("vertex.*").distinct()
            rows = self.rows_of(a, among.join(F.broadcast(keys) if few(many) is not None else keys, keys.columns, "left_semi"))
        found = self.within(rows, many, "vertex", columns, "n", "nth", ["rid"])
        return self.scratch.cut(single.unionByName(found.selectExpr(*others, "held AS rem", f"hit.rid AS rid_{a}")), most)

    def within(self, blocks: Blocks, state: DataFrame, key: str, own: list[str], rows: str, number: str, keep: list[str]) -> DataFrame:
        """state without `number`, with `hit` and `rem` of the row of the key that covers it; `rows` says how many rows the key has."""
        most = few(state)
        usual, hot = state.where(f"{rows} <= {BLOCK_ROWS}"), state.where(f"{rows} > {BLOCK_ROWS}")
        usual._rows = hot._rows = most
        out = blocks.pick(usual, key, own, number, keep)
        if most is not None and not any(r > BLOCK_ROWS for (r,) in state.select(rows).collect()):
            return out
        names = hot.select(f"{key}.*").columns
        asked = hot.selectExpr("*", *(f"{key}.{c} AS {o}" for c, o in zip(names, own, strict=True)), "0 AS fa", "-1 AS fb")
        first = blocks.before(asked, own, small=most is not None).selectExpr(*(c for c in hot.columns if c != number), f"CAST({number} + before AS {self.kind}) AS {number}")
        return out.unionByName(blocks.locate(self.scratch.cut(first, most), number, keep, small=most is not None))

    def below(self, a: str, kids: list[str], state: DataFrame, starts: bool = False) -> DataFrame:
        """state with t_k, what the rows of each child k weigh that join v_<a>.

        With s_k, where they start in the child's order, for comparisons and bands (starts: for all edges); else with
        k_k, the key, and c_k, how many vertices it has.
        """
        most = few(state)
        for k in kids:
            edge = self.spec.edge(a, k)
            theirs = edge.columns(a)
            asked = state.selectExpr(*(f"v_{a}.{c} AS {c}" for c in theirs))
            asked._rows = most
            if starts or edge.ranged is not None:
                m = self.blocks(k, a).span(asked, edge, k, small=most is not None)
                m = m.selectExpr(*(f"{c} AS _{c}" for c in theirs), f"start AS s_{k}", f"total AS t_{k}")
                more = []
            else:
                m = self.blocks(k, a).totals(asked, theirs, edge.columns(k))
                m = m.selectExpr(*(f"{c} AS _{c}" for c in theirs), f"total AS t_{k}", f"rows AS c_{k}")
                more = [f"struct({', '.join(f'_{c}' for c in theirs)}) AS k_{k}"]
            state = state.join(m, F.expr(" AND ".join(f"v_{a}.{c} = _{c}" for c in theirs))).selectExpr("*", *more).drop(*(f"_{c}" for c in theirs))
            if k != kids[-1] and most is not None:
                state = self.scratch.cut(state, most)
        return state

    def decode(self, positions: DataFrame, root: str | None = None, own: tuple[Blocks, DataFrame] | None = None) -> DataFrame:
        """positions (pos, l) with rid_<alias> of the l-th join result. own: the root's index and rows, if not all its rows."""
        tree = root_at(self.spec, root or next(iter(self.spec.tables)))
        most = few(positions)
        state = positions.withColumnRenamed("l", f"x_{tree.root}")
        state._rows = most
        for a in tree.walk():
            kids = tree.children[a]
            state = self.locate(a, tree.parent[a], state, f"x_{a}", own if a == tree.root else None)
            digits, rem = [], "rem"
            for k in kids:
                digits.append(f"CAST({rem} % t_{k}{f' + s_{k}' if self.spec.edge(a, k).ranged is not None else ''} AS {self.kind}) AS x_{k}")
                rem = f"({div(rem, f't_{k}', self.kind)})"
            gone = {"rem", f"v_{a}", *(f"{s}_{k}" for k in kids for s in "st")}
            state = state.selectExpr(*(c for c in state.columns if c not in gone), *digits)
            if most is None:
                state = self.scratch.cut(state)
            state._rows = most
        return state

    def rank(self, rids: DataFrame, root: str | None = None) -> DataFrame:
        """rids (rid_<alias> columns of join results) with `l`, each one's number: the inverse of decode().

        Rows that are no join results are dropped by the joins or get a number that decodes to another result.
        """
        tree = root_at(self.spec, root or next(iter(self.spec.tables)))
        out = self.scratch.cut(rids)
        most = out.count()
        most = most if most <= LOCAL_ROWS else None
        small = most is not None
        for a in tree.walk():
            p, columns = tree.parent[a], self.spec.join_columns(a)
            known = self.frames[a].selectExpr(f"struct({', '.join([*columns, 'rid'])}) AS v_{a}", f"rid AS rid_{a}")
            out = self.scratch.cut(known.join(out, f"rid_{a}"), most)
            bound = lambda names: [f"v_{a}.{c} AS {c}" for c in names] + ["0 AS fa", "-1 AS fb"]  # noqa: E731, B023
            order = self.order(a, p)
            out = self.scratch.cut(self.blocks(a, p).before(out.selectExpr("*", *bound(order)), order, f"lo_{a}", small=small), most)
            nth = "0"
            if self.consolidate:
                out = self.scratch.cut(self.tuples(a).before(out.selectExpr("*", *bound(columns)), columns, "first", small=small), most)
                out = self.scratch.cut(self.tuples(a).before(out.selectExpr("*", *bound([*columns, "rid"])), [*columns, "rid"], "nth", small=small), most)
                nth = "nth - first"
            out = self.below(a, tree.children[a], out, starts=True)
            out = self.scratch.cut(out.selectExpr(*(c for c in out.columns if c not in ("nth", "first", f"v_{a}")), f"CAST({nth} AS {self.kind}) AS nth_{a}", f"{self.product('1', tree.children[a])} AS each_{a}"), most)

        def number(a: str) -> str:
            inner = f"CAST(0 AS {self.kind})"
            for k in reversed(tree.children[a]):
                inner = f"CAST({number(k)} - s_{k} + t_{k} * {inner} AS {self.kind})"
            return f"(lo_{a} + nth_{a} * each_{a} + {inner})"

        return out.selectExpr(*rids.columns, f"CAST({number(tree.root)} AS {self.kind}) AS l")

    def materialise(self, rids: DataFrame) -> DataFrame:
        """The result rows (columns alias__column) of rid rows. Spark broadcasts rids if they are small, else both sides are shuffled."""
        out = rids
        for a in self.spec.tables:
            payload = self.payload(a, rids).select(*(F.col(c).alias(f"{a}__{c}") for c in self.spec.tables[a].columns if c != "rid"), F.col("rid").alias(f"rid_{a}"))
            out = payload.join(out, f"rid_{a}")
        return out.drop(*(f"rid_{a}" for a in self.spec.tables))

    def payload(self, alias: str, rids: DataFrame) -> DataFrame:
        """The alias's rows, those of rids (rid_<alias>) at least."""
        return self.frames[alias]

    def get(self, positions: DataFrame, root: str | None = None) -> DataFrame:
        return self.materialise(self.decode(positions, root))
