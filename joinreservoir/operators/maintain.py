"""A sample of a join's result that is kept under inserts and deletes without computing the join.

An insert batch is taken alias by alias: the new results of alias i are those of its new rows with the new contents
of the aliases before and the old contents of those behind it, so each is counted once, and with i as the root they
are one range of numbers. The reservoir says which numbers of the range to take; only those are built. Deleted rows
purge the sample, which is refilled by draws from the index. A change of rows is told along the directed edges as
signed weights of the vertices that it reaches, for every kind of edge, and appended to the aggregate indexes.

Base rows carry `rid`, unique in their table. The sample is (slot, rid_<alias>...) of at most m rows (Bernoulli: p W).
"""

from __future__ import annotations

import random
from collections import Counter

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.spec import QuerySpec, SynopsisSpec
from ..plans.tree import root_at
from .blocks import COMPACT_AFTER, Blocks, few, holds
from .draw import positions_frame
from .index import JoinIndex, grouped
from .reservoir import reservoir


#: A change that reaches more than one in so many of an index's rows isn't appended: the index is made anew when asked.
RENEW = 4
#: Passes over a table for few of its rows before its index of rows is made.
SCANS = 3


class LiveIndex(JoinIndex):
    """A join index that follows signed changes of the tables.

    An edge's index is made when it is first asked, and kept up from then on; a change is told only towards indexes that
    are there. While a change of an alias is told, only indexes seen towards it are asked, which don't depend on it: it
    is all one whether they were made before.

    all_roots=False keeps only the weights of one root (the ablation): the indexes of another root are then made anew
    whenever a row of that alias comes, and forgotten at the next change.
    """

    whole = True

    def __init__(self, spec: QuerySpec, kind: str = "long", root: str | None = None, consolidate: bool = True, all_roots: bool = True):
        super().__init__(spec, kind, consolidate=consolidate)
        self.counters: Counter = Counter()
        #: The written tables that each alias's frame reads beside its own.
        self.pending: dict[str, list[str]] = {a: [] for a in spec.tables}
        self.root = root or next(iter(spec.tables))
        tree = root_at(spec, self.root)
        self.parent = tree.parent
        self.kept = {(a, tree.parent[a]) for a in tree.walk()}
        if all_roots:
            self.kept |= {(p, a) for a, p in self.kept if p is not None}
        #: Each alias's table as it was last written, and the changes since then.
        self.stored = {a: (df, []) for a, df in self.frames.items()}
        #: What a batch made of a frame, for aliases that share it; with the frames, so that ids stay theirs.
        self.made: dict[tuple, tuple] = {}
        self.scans: Counter = Counter()

    def blocks(self, c: str, p: str | None) -> Blocks:
        if (c, p) not in self._blocks and self.parent[c] == p:
            # what is below will be asked too: its sums are read from its indexes then
            for k in self.others(c, {p}):
                self.blocks(k, c)
        return super().blocks(c, p)

    def once(self, make, *of, mark=None):
        """make(), or what it gave in this batch for the same frames and mark."""
        key = (*map(id, of), mark)
        if key not in self.made:
            self.made[key] = make(), of
        return self.made[key][0]

    def some(self, alias: str, keep) -> DataFrame:
        """The alias's rows that keep(frame) leaves, a semi-join: it goes ahead of what was deleted."""
        first, changes = self.stored[alias]
        out = keep(first)
        for sign, rows in changes:
            out = out.unionByName(keep(rows.select(*first.columns))) if sign > 0 else out.join(rows.select("rid"), "rid", "left_anti").select(*first.columns)
        return out

    def payload(self, alias: str, rids: DataFrame) -> DataFrame:
        if few(rids) is None:
            return self.frames[alias]
        ids = F.broadcast(rids.selectExpr(f"rid_{alias} AS rid").distinct())
        return self.some(alias, lambda df: df.join(ids, "rid", "left_semi").select(*df.columns))

    def scanned(self, alias: str) -> bool:
        """Whether few rows are to be found by a pass over the table, as its index of rows isn't there yet."""
        if alias in self._tuples:
            return False
        self.scans[alias] += 1
        return self.scans[alias] <= SCANS

    def rows_within(self, alias: str, vertices: DataFrame) -> Blocks:
        if few(vertices) is None or not self.scanned(alias):
            return self.tuples(alias)
        keys = F.broadcast(vertices.select("vertex.*").distinct())
        return self.rows_of(alias, self.some(alias, lambda df: df.join(keys, keys.columns, "left_semi").select(*df.columns)))

    def size(self, root: str | None = None) -> int:
        return self.blocks(root or self.root, None).total

    def delta(self, alias: str, rows: DataFrame, sign: int, most: int) -> DataFrame:
        """The vertices of some rows (at most `most`; n times sign) with t_k of every neighbour, 0 where one sends nothing."""
        columns = self.columns(alias)
        v = self.once(lambda: self.scratch.cut(grouped(rows, columns).selectExpr(*columns, f"n * {sign} AS n", "ids"), most), rows, mark=(sign, *columns))
        return self.scratch.cut(self.received(alias, v, set()), most)

    def others(self, c: str, without: set[str]) -> list[str]:
        return [k for k in self.spec.neighbours(c) if k not in without]

    def received(self, c: str, v: DataFrame, without: set[str]) -> DataFrame:
        """v with t_k of c's neighbours but some."""
        for k in self.others(c, without):
            edge = self.spec.edge(c, k)
            theirs = edge.columns(c)
            asked = v.select(*theirs)
            asked._rows, asked._most = few(v), getattr(v, "_most", None)
            if edge.ranged is None and few(v) is None and (k, c) not in self._blocks:
                m = self.sent(k, c)  # many rows: sums of all keys cost less than an index
            else:
                m = self.blocks(k, c).totals(asked, theirs, edge.columns(k)) if edge.ranged is None else self.blocks(k, c).span(asked, edge, k, small=few(v) is not None)
            v = v.join(m.selectExpr(*theirs, f"total AS t_{k}"), theirs, "left").fillna(0, [f"t_{k}"]) if self.kind == "long" else v.join(m.selectExpr(*theirs, f"total AS t_{k}"), theirs, "left").withColumn(f"t_{k}", F.expr(f"coalesce(t_{k}, CAST(0 AS {self.kind}))"))
            v._rows, v._most = few(asked), asked._most
        return v

    def present(self, alias: str, rows: DataFrame) -> DataFrame:
        """Join columns and rid of those rows that are in the table and can have partners."""
        order = [*self.spec.join_columns(alias), "rid"]
        if self.consolidate and set(order) <= set(rows.columns) and not (few(rows) is None or self.scanned(alias)):
            return self.tuples(alias).matching(rows.dropna(subset=order).select(*order), order, order).where("n > 0").select(*order)
        return self.frames[alias].select(*order).join(rows.select("rid"), "rid", "left_semi").dropna(subset=order).select(*order)

    def change(self, alias: str, rows: DataFrame, v: DataFrame, sign: int, most: int, named: DataFrame | None = None) -> None:
        """Add (1) or take away (-1) rows of an alias, v being their delta(), and tell all edges that lead away from it.

        named: the rids to take away from the table, if not only those of rows.
        """
        if alias in self._tuples:
            order = self.tuples(alias).order
            self.counters["rows_appended"] += self.tuples(alias).append(rows.dropna(subset=order[:-1]).selectExpr(*order, f"{sign} AS n", "CAST(0 AS BIGINT) AS ids", f"{sign} AS w"), most)
        told = []
        for p in [*self.spec.neighbours(alias), None]:
            if self._live(alias, p):
                w = v.selectExpr(*self.columns(alias), "n", "ids", f"{self.product('n', self.others(alias, {p}))} AS w")
                self._append(alias, p, w, most)
                if p is not None:
                    told.append((p, self._sum(alias, p, w, few(v))))
        for p, d in told:
            if d is not None:
                self._tell(alias, p, d)
        if named is None:
            named = rows
        first, changes = self.stored[alias]
        before, columns = self.frames[alias], self.frames[alias].columns
        if sign > 0:
            self.frames[alias] = self.once(lambda: before.unionByName(rows.select(*columns)), before, rows, mark=sign)
        else:
            self.frames[alias] = self.once(lambda: before.join(named.select("rid"), "rid", "left_anti").select(*columns), before, named, mark=sign)
        self.stored[alias] = first, [*changes, (sign, rows if sign > 0 else named)]
        # the tables' changes are read along with them, and folded in from time to time
        self.pending[alias].append(getattr(named, "_written_at", ""))
        if len(self.pending[alias]) > COMPACT_AFTER:
            now = self.frames[alias]
            self.frames[alias] = self.once(lambda: self.scratch.cut(now), now, mark="written")
            self.stored[alias] = self.frames[alias], []
            self.pending[alias] = [self.frames[alias]._written_at]
        self._forget()

    def _forget(self) -> None:
        """What depends on the tables and isn't kept up."""
        now = {id(df) for df in self.frames.values()}
        for key in [k for k in self._vertices if k[0] not in now]:
            del self._vertices[key]
        self._shared.clear()
        self.sums.clear()
        for e in [e for e in self._blocks if e not in self.kept]:
            del self._blocks[e]

    def _live(self, p: str, q: str | None) -> bool:
        """Whether the index of p seen from q, or one that depends on it, is there to be kept up."""
        return (p, q) in self.kept and (p, q) in self._blocks or q is not None and bool(self._listens(q, p))

    def _drop(self, p: str, q: str | None) -> None:
        """Forget the index of p seen from q and all that depend on it."""
        self._blocks.pop((p, q), None)
        for r in self._listens(q, p) if q is not None else []:
            self._drop(q, r)

    def _append(self, c: str, p: str | None, rows: DataFrame, most: int | None) -> None:
        """Add signed rows, `most` of them, to an index that is there; if they are a large part of it, forget it."""
        b = self._blocks.get((c, p))
        if b is None or (c, p) not in self.kept:
            return
        if b.held is None and most is not None and most * RENEW > b.rows_in_base:
            del self._blocks[c, p]
            return
        self.counters["rows_appended"] += b.append(rows, most)

    def _listens(self, p: str, c: str) -> list[str | None]:
        """For whom p's weights depend on what c sends: further neighbours, None for p as the root."""
        return [q for q in [*self.spec.neighbours(p), None] if q != c and self._live(p, q)]

    def _sum(self, c: str, p: str, rows: DataFrame, most: int | None) -> DataFrame | None:
        """The change of c's weights for each combination of its edge columns; None if nothing depends on it."""
        if not self._listens(p, c):
            return None
        own = self.spec.edge(c, p).columns(c)
        return self.scratch.cut(rows.groupBy(*own).agg(F.expr(f"CAST(sum(w) AS {self.kind}) AS w")).where("w <> 0"), most)

    def _tell(self, c: str, p: str, change: DataFrame) -> None:
        """Pass on a change of what c sends (c's edge columns, w) to the vertices of p that it reaches."""
        n = few(change) if few(change) is not None else change.count()
        self.counters["keys_touched"] += n
        if not n:
            return
        edge = self.spec.edge(c, p)
        own, theirs = edge.columns(c), edge.columns(p)
        listens = self._listens(p, c)
        change._rows = few(change)
        made = next((b for x in (c, *listens) if (b := self._blocks.get((p, x)))), None)
        ordered = (p, c) in self._blocks
        if edge.ranged is None:
            if ordered:
                rows = made.matching(_known(change.select(*own), n), own, theirs)
            else:
                rows = made.rows() if made else self.vertices(p)[0]
            dt = change.selectExpr(*(f"{x} AS {y}" for x, y in zip(own, theirs, strict=True)), "w AS dt")
        else:
            rows = made.near(change, edge, p) if ordered else made.rows() if made else self.vertices(p)[0]
            rows = self.scratch.cut(rows.where("n > 0").select(*self.columns(p), "n"))
            small = Blocks.build(change.selectExpr(*own, "1 AS n", "w"), own, self.scratch, self.kind, n)
            dt = small.span(rows, edge, c, everywhere=True).where("total <> 0").selectExpr(*theirs, "total AS dt")
        hit = rows.where("n > 0").select(*self.columns(p), "n").join(dt, theirs)
        if few(change) is None and made and made.held is None and hit.count() * RENEW > made.rows_in_base:
            for q in listens:
                self._drop(p, q)
            return
        hit = self.scratch.cut(hit)
        reached = hit.count()
        self.counters["vertices_touched"] += reached
        if not reached:
            return
        hit = self.scratch.cut(self.received(p, _known(hit, reached), {c}), reached)
        told = []
        for q in listens:
            w = hit.selectExpr(*self.columns(p), "CAST(0 AS BIGINT) AS n", "CAST(0 AS BIGINT) AS ids", f"CAST({self.product('n', self.others(p, {c, q}))} * dt AS {self.kind}) AS w")
            self._append(p, q, w, reached)
            if q is not None and (d := self._sum(p, q, w, few(hit))) is not None:
                told.append((q, d))
        for q, d in told:
            self._tell(p, q, d)

    def bytes(self) -> int:
        """The size of all aggregate indexes; a base that two share counts once."""
        bases = {id(b.held) if b.path is None else b.path: b for b in [*self._blocks.values(), *self._tuples.values()]}
        return sum(b.bytes() for b in bases.values())

    def written(self) -> set[str]:
        """The folders that the index still reads."""
        out = {p for written in self.pending.values() for p in written}
        out |= {getattr(v, "_written_at", "") for v, _ in self._vertices.values()}
        for b in [*self._blocks.values(), *self._tuples.values()]:
            out |= b.folders()
        return out


def _known(df: DataFrame, rows: int) -> DataFrame:
    """df as a frame of so many rows, which are held if they are few."""
    if holds(df, rows):
        df._rows = rows
    df._most = rows
    return df


class JoinSynopsis:
    def __init__(self, spec: QuerySpec, synopsis: SynopsisSpec, kind: str = "long", skips: bool = True, root: str | None = None, consolidate: bool = True, all_roots: bool = True, index: LiveIndex | None = None):
        self.index, self.synopsis = index or LiveIndex(spec, kind, root, consolidate, all_roots), synopsis
        self.aliases = list(spec.tables)
        self.random = random.Random(synopsis.seed * 7919 + 1)
        self.reservoir = reservoir(synopsis.kind, synopsis.m, synopsis.p, synopsis.seed, skips=skips)
        self.version = 0
        self.counters = self.index.counters
        self.scratch = self.index.scratch
        self.sample = self.scratch.spark.createDataFrame([], "slot long, " + ", ".join(f"rid_{a} long" for a in self.aliases))
        #: The most rows of a sample of fixed size.
        self.most = None if synopsis.kind == "bernoulli" else synopsis.m
        self.size = 0
        # what is there already is a stream of results under one root
        if index is None:
            self._extend(self.index.root, self.index.blocks(self.index.root, None).total, None)

    def _extend(self, alias: str, new: int, own: tuple[Blocks, DataFrame] | None) -> None:
        """Offer results 0 to new - 1 of alias's new rows (None: of all rows) to the reservoir and build those that are taken."""
        base = self.reservoir.seen
        if self.synopsis.kind == "bernoulli":
            numbers = self.reservoir.frame(self.scratch.spark, new, self.index.kind)
            named = None
            self.counters["rows_materialised"] += self.reservoir.taken
        else:
            taken = self.reservoir.offer(new)
            at = [taken[s] - base for s in taken]
            numbers = positions_frame(self.index, at) if taken else None
            named = self.scratch.spark.createDataFrame(list(enumerate(taken)), "pos long, slot long") if taken else None
            self.counters["rows_materialised"] += len(at)
        if numbers is not None and new:
            rows = self.index.decode(numbers, alias, own)
            rows = rows.withColumn("slot", F.col("pos") + base) if named is None else rows.join(named, "pos")
            rows = rows.select("slot", *(f"rid_{a}" for a in self.aliases))
            held = self.sample if named is None else self.sample.join(named.select("slot"), "slot", "left_anti")
            self.sample = self.scratch.cut(held.unionByName(rows), self.most)
        self.size += new

    def apply(self, inserts: dict[str, DataFrame] | None = None, deletes: dict[str, DataFrame] | None = None) -> dict[str, int]:
        """One batch: deletes (frames with rid), refill, inserts (frames with the table's columns and rid).

        Deletes that also carry the join columns spare a search of the table for them. Rows that are inserted and
        deleted in the same batch should be left out by the caller (see normalise).
        """
        counts = {}
        mark = len(self.scratch.written)
        index = self.index
        for a in self.aliases:
            if deletes and a in deletes:
                named = index.once(lambda: self.scratch.cut(deletes[a].dropDuplicates(["rid"])), deletes[a])  # noqa: B023
                most = index.once(named.count, named)
                _known(named, most)
                gone = index.once(lambda: self.scratch.cut(index.present(a, named), most), named, index.frames[a], mark=tuple(index.columns(a)))  # noqa: B023
                v = index.delta(a, gone, -1, most)
                lost = -int(v.agg(F.expr(f"sum({index.product('n', index.others(a, set()))})")).first()[0] or 0)
                index.change(a, gone, v, -1, most, named)
                self.sample = self.scratch.cut(self.sample.join(named.selectExpr(f"rid AS rid_{a}"), f"rid_{a}", "left_anti").select(*self.sample.columns), self.most)
                self.size -= lost
                counts[f"lost_{a}"] = lost
        if deletes:
            self.reservoir.shrink(self.size)
            if self.synopsis.kind != "bernoulli":
                self._refill()
        for a in self.aliases:
            if inserts and a in inserts:
                columns = index.frames[a].columns
                rows = index.once(lambda: self.scratch.cut(inserts[a].select(*columns)), inserts[a], mark=tuple(columns))  # noqa: B023
                most = index.once(rows.count, rows)
                v = index.delta(a, rows, 1, most)
                order = index.columns(a)
                own = Blocks.build(v.selectExpr(*order, "n", "ids", f"{index.product('n', index.others(a, set()))} AS w").where("w > 0"), order, self.scratch, index.kind, few(v))
                self._extend(a, own.total, (own, rows))
                counts[f"new_{a}"] = own.total
                index.change(a, rows, v, 1, most)
        self.version += 1
        self.counters["random_numbers"] = self.reservoir.draws
        # the intermediate tables of this batch
        index.made.clear()
        index._forget()
        self.scratch.since(mark, index.written() | {getattr(self.sample, "_written_at", "")})
        return counts

    def _refill(self) -> None:
        """Draw what is missing from the index; without replacement, drop what is in the sample already."""
        rids = [f"rid_{a}" for a in self.aliases]
        held = self.scratch.cut(_from(self.sample, "slot", 0), self.most)
        n, m = held.count(), self.synopsis.m
        goal = (min(m, self.size) if self.synopsis.kind == "wor" else m) if self.size else 0
        while n < goal:
            need = goal - n
            if self.synopsis.kind == "wor" and 2 * goal > self.size:
                numbers = list(range(self.size))  # so few results that all are listed
                self.random.shuffle(numbers)
            else:
                draws = need if self.synopsis.kind == "wr" else int(need / (1 - n / self.size) + 3 * need**0.5) + 1
                numbers = [self.random.randrange(self.size) for _ in range(draws)]
            self.counters["redraws"] += len(numbers)
            new = self.index.decode(positions_frame(self.index, numbers), self.index.root)
            if self.synopsis.kind == "wor":
                new = self.scratch.cut(new.groupBy(*rids).agg(F.min("pos").alias("pos")).join(held.select(*rids), rids, "left_anti"), len(numbers))
                self.counters["redraw_duplicates"] += len(numbers) - new.count()
            new = _from(new.orderBy("pos").limit(need), "pos", n).withColumnRenamed("pos", "slot")
            held = self.scratch.cut(held.unionByName(new.select("slot", *rids)), self.most)
            n = held.count()
        self.sample = held

    def read(self) -> DataFrame:
        """The sample's rows, columns alias__column."""
        return self.index.materialise(self.sample)


def _from(rows: DataFrame, column: str, first: int) -> DataFrame:
    """rows (at most m) with `column` numbered from first in its order."""
    return rows.withColumn(column, (F.row_number().over(Window.partitionBy(F.lit(0)).orderBy(column)) - 1 + first).cast("long"))


def normalise(inserts: DataFrame, deletes: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Without the rows that one batch both inserts and deletes."""
    return inserts.join(deletes.select("rid"), "rid", "left_anti"), deletes.join(inserts.select("rid"), "rid", "left_anti")
