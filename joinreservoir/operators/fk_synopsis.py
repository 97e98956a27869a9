"""A maintained sample whose foreign-key sub-joins are contracted, driven by changes of the tables themselves.

A row that comes on the key side makes no result: nothing refers to it yet. It is kept to be looked up. A row on the
referring side comes with the rows that it refers to. A key-side row may go once no row refers to it any more.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.fk import ForeignKey, contract, deletable, expand_inserts
from ..plans.spec import QuerySpec, SpecError, SynopsisSpec
from .baseline import with_rids
from .maintain import JoinSynopsis


class FkSynopsis:
    """spec: the query over the tables (with rid, or numbered here); keys as in contract()."""

    def __init__(self, spec: QuerySpec, keys: list[ForeignKey], synopsis: SynopsisSpec, **options):
        self.spec, self.keys = with_rids(spec), keys
        self.tables = dict(self.spec.tables)
        small, self.members = contract(self.spec, keys)
        self.nodes = list(small.tables)
        frames = {n: df.withColumn("rid", F.col(f"{n}__rid")) for n, df in small.tables.items()}
        self.synopsis = JoinSynopsis(QuerySpec(frames, small.joins), synopsis, **options)

    @property
    def size(self) -> int:
        return self.synopsis.size

    def _node(self, alias: str, rows: DataFrame) -> DataFrame:
        """New rows of a node's leading alias with the rows that they refer to, directly or by others."""
        out = rows.select(*(F.col(c).alias(f"{alias}__{c}") for c in rows.columns))
        inside = {alias}
        for fk in reversed(self.keys):  # a key's own references were contracted before it
            if fk.child in inside and fk.parent in self.members[alias]:
                parent = self.tables[fk.parent]
                named = parent.select(*(F.col(c).alias(f"{fk.parent}__{c}") for c in parent.columns))
                out = expand_inserts(out, named, ForeignKey(fk.child, f"{fk.child}__{fk.column}", fk.parent, f"{fk.parent}__{fk.key}"))
                inside.add(fk.parent)
        return out.withColumn("rid", F.col(f"{alias}__rid"))

    def apply(self, inserts: dict[str, DataFrame] | None = None, deletes: dict[str, DataFrame] | None = None) -> dict[str, int]:
        """One batch by alias: rows that go (with rid), then rows that come (columns of the table and rid)."""
        inserts, deletes = inserts or {}, deletes or {}
        scratch = self.synopsis.scratch
        gone = {a: df for a, df in deletes.items() if a in self.nodes}
        for a, df in gone.items():
            self.tables[a] = self.tables[a].join(df.select("rid"), "rid", "left_anti").select(*self.tables[a].columns)
        for a, df in deletes.items():
            if a not in self.nodes:
                left = self.tables[a].join(df.select("rid"), "rid", "left_semi")
                for fk in self.keys:
                    if fk.parent == a and left.count() > deletable(left, self.tables[fk.child], fk).count():
                        raise SpecError(f"rows of {fk.child} still refer to rows of {a} that are to go")
                self.tables[a] = scratch.cut(self.tables[a].join(df.select("rid"), "rid", "left_anti").select(*self.tables[a].columns))
        kept = {a: self._written(df, self.tables[a].columns) for a, df in inserts.items()}
        for a, df in kept.items():
            self.tables[a] = self.tables[a].unionByName(df)
        leading = {a: self._node(a, df) for a, df in kept.items() if a in self.nodes}
        return self.synopsis.apply(leading, gone)

    def _written(self, df: DataFrame, columns: list[str]) -> DataFrame:
        """New rows in a folder of their own, as the tables go on reading them."""
        df = df.select(*columns)
        path = f"{self.synopsis.scratch.folder}-tables/{len(self.synopsis.scratch.written)}-{id(df)}"
        df.write.parquet(path)
        return self.synopsis.scratch.spark.read.schema(df.schema).parquet(path)

    def read(self) -> DataFrame:
        """The sample's rows, columns alias__column of the query's own aliases, without rids."""
        rows = self.synopsis.read()
        named = [(f"{n}__{a}__{c}", f"{a}__{c}") for n in self.nodes for a in self.members[n] for c in self.spec.tables[a].columns if c != "rid"]
        return rows.select(*(F.col(x).alias(y) for x, y in named))


def broken(spec: QuerySpec, rows: DataFrame) -> int:
    """How many rows (columns alias__column) break a join predicate."""
    from ..plans.tree import condition

    ok = reduce(lambda a, b: a & b, (condition(p) for p in spec.joins))
    return int(rows.agg(F.coalesce(F.sum(F.when(ok, 0).otherwise(1)), F.lit(0))).first()[0])
