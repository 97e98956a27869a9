"""Query trees: a root, and for each alias its children in listed order."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

from .spec import JoinPred, QuerySpec, SpecError


@dataclass(frozen=True)
class QueryTree:
    root: str
    children: dict[str, list[str]]
    parent: dict[str, str | None]

    def walk(self) -> list[str]:
        """Parents before children; the children of an alias in reverse, so the first listed changes fastest."""
        out, todo = [], [self.root]
        while todo:
            a = todo.pop()
            out.append(a)
            todo += self.children[a]
        return out

    @property
    def shape(self) -> str:
        degrees = [len(c) + (self.parent[a] is not None) for a, c in self.children.items()]
        if max(degrees) <= 2:
            return "chain"
        return "star" if sum(d > 1 for d in degrees) == 1 else "tree"


def root_at(spec: QuerySpec, root: str) -> QueryTree:
    children: dict[str, list[str]] = {}
    parent: dict[str, str | None] = {root: None}
    todo = [root]
    while todo:
        a = todo.pop()
        children[a] = [b for b in spec.neighbours(a) if b != parent[a]]
        for b in children[a]:
            parent[b] = a
            todo.append(b)
    return QueryTree(root, children, parent)


def spanning(tables: dict, joins: list[JoinPred], filters: dict | None = None) -> tuple[QuerySpec, list[JoinPred]]:
    """A tree of the given predicates, and the predicates left over, to be checked on results."""
    group = {a: a for a in tables}

    def find(a: str) -> str:
        while group[a] != a:
            a = group[a]
        return a

    kept: list[JoinPred] = []
    rest: list[JoinPred] = []
    used: dict[frozenset, list[JoinPred]] = {}
    for p in sorted(joins, key=lambda p: p.op != "="):
        pair = frozenset((p.left, p.right))
        if pair in used:
            taken = {(a, c) for q in used[pair] for a, c in ((q.left, q.left_col), (q.right, q.right_col))}
            if not taken & {(p.left, p.left_col), (p.right, p.right_col)} and (p.op == "=" or all(q.op == "=" for q in used[pair])):
                kept.append(p)
                used[pair].append(p)
            else:
                rest.append(p)
        elif find(p.left) != find(p.right):
            group[find(p.left)] = find(p.right)
            used[pair] = [p]
            kept.append(p)
        else:
            rest.append(p)
    return QuerySpec(tables, kept, filters or {}), rest


def condition(p: JoinPred) -> Column:
    """The predicate on columns named alias__column."""
    a, b = F.col(f"{p.left}__{p.left_col}"), F.col(f"{p.right}__{p.right_col}")
    match p.op:
        case "=":
            return a == b
        case "<":
            return a < b
        case "<=":
            return a <= b
        case ">":
            return a > b
        case ">=":
            return a >= b
        case "band":
            return F.abs(a - b) < p.width
    raise SpecError(p.op)
