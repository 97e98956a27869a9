"""Foreign-key contraction: a table joined on its unique key is looked up by the rows that refer to it.

The pair becomes one node whose rows are those of the referring table, so the weights of the key side are not kept.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .spec import JoinPred, QuerySpec, SpecError


@dataclass(frozen=True)
class ForeignKey:
    """child.column refers to the unique parent.key."""

    child: str
    column: str
    parent: str
    key: str


def verify(spec: QuerySpec, fk: ForeignKey) -> dict[str, int]:
    """How many keys repeat, and how many referring rows have no partner."""
    keys = spec.tables[fk.parent].select(F.col(fk.key).alias("_fk_key"))
    repeated = keys.groupBy("_fk_key").count().where("count > 1").count()
    orphans = spec.tables[fk.child].where(F.col(fk.column).isNotNull()).join(keys, F.col(fk.column) == F.col("_fk_key"), "left_anti").count()
    return {"repeated": repeated, "orphans": orphans}


def contract(spec: QuerySpec, keys: list[ForeignKey], check: bool = False) -> tuple[QuerySpec, dict[str, list[str]]]:
    """The contracted spec, and the aliases that each of its nodes holds. Columns of a merged node are alias__column."""
    if check:
        for fk in keys:
            if verify(spec, fk)["repeated"]:
                raise SpecError(f"{fk.parent}.{fk.key} is not unique")
    node = {a: a for a in spec.tables}
    frames = {a: df.select(*(F.col(c).alias(f"{a}__{c}") for c in df.columns)) for a, df in spec.tables.items()}
    merged: set[tuple[str, str]] = set()
    for fk in keys:
        edge = spec.edge(fk.child, fk.parent)
        if edge.ranged or len(edge.preds) != 1:
            raise SpecError("only a single equality can be contracted")
        child, parent = node[fk.child], node[fk.parent]
        if child == parent or not parent_is_whole(fk, node):
            raise SpecError(f"{fk.parent} is merged already; the edge stays")
        frames[child] = frames[child].join(frames.pop(parent), F.col(f"{fk.child}__{fk.column}") == F.col(f"{fk.parent}__{fk.key}"))
        node = {a: child if n == parent else n for a, n in node.items()}
        merged.add((fk.child, fk.parent))
    joins = [JoinPred(node[p.left], f"{p.left}__{p.left_col}", p.op, node[p.right], f"{p.right}__{p.right_col}", p.width) for p in spec.joins if (p.left, p.right) not in merged and (p.right, p.left) not in merged]
    members: dict[str, list[str]] = {}
    for a, n in node.items():
        members.setdefault(n, []).append(a)
    return QuerySpec(frames, joins), members


def parent_is_whole(fk: ForeignKey, node: dict[str, str]) -> bool:
    """Whether the key side's node still has one row for each of its rows (it is led by that alias)."""
    return node[fk.parent] == fk.parent


def expand_inserts(updates: DataFrame, parents: DataFrame, fk: ForeignKey) -> DataFrame:
    """Referring rows inserted, with the row they refer to; a key-side insert alone makes no result."""
    return updates.join(parents, updates[fk.column] == parents[fk.key])


def deletable(keys: DataFrame, referring: DataFrame, fk: ForeignKey) -> DataFrame:
    """The key-side rows that no row refers to any more."""
    return keys.join(referring, keys[fk.key] == referring[fk.column], "left_anti")
