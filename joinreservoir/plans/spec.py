"""The declaration of a join query and of the sample to keep of its result."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame

MIRROR = {"=": "=", "<": ">", "<=": ">=", ">": "<", ">=": "<=", "band": "band"}


#: Names that the index uses beside the join columns.
RESERVED = frozenset("block n ids w rid fa fb side row kept want at upto before start stop total rows vertex_asked side_asked vertex nth held hit rem pos dt".split())


class SpecError(ValueError):
    """A query specification that can't be run."""


@dataclass(frozen=True)
class JoinPred:
    """left_alias.left_col op right_alias.right_col; for op 'band': their absolute difference is under width."""

    left: str
    left_col: str
    op: str
    right: str
    right_col: str
    width: float | int | None = None

    def seen_from(self, parent: str) -> tuple[str, str, str]:
        """The parent's column, the operator and the child's column of `parent op child`."""
        if parent == self.left:
            return self.left_col, self.op, self.right_col
        return self.right_col, MIRROR[self.op], self.left_col


@dataclass(frozen=True)
class Edge:
    """All predicates between two aliases: equalities and at most one comparison or band."""

    a: str
    b: str
    preds: tuple[JoinPred, ...]

    def other(self, alias: str) -> str:
        return self.b if alias == self.a else self.a

    def columns(self, alias: str) -> list[str]:
        """The alias's columns: those of equalities, then the one of the comparison."""
        ordered = sorted(self.preds, key=lambda p: p.op != "=")
        return [p.left_col if alias == p.left else p.right_col for p in ordered]

    @property
    def ranged(self) -> JoinPred | None:
        return next((p for p in self.preds if p.op != "="), None)

    @property
    def equal(self) -> list[JoinPred]:
        return [p for p in self.preds if p.op == "="]


@dataclass
class QuerySpec:
    """aliases: {alias: DataFrame}, filters already applied; joins: predicates that make the aliases a tree."""

    tables: dict[str, DataFrame]
    joins: list[JoinPred]
    filters: dict[str, str] = field(default_factory=dict)

    def __post_init__(self) -> None:
        self.tables = {a: (df.where(self.filters[a]) if a in self.filters else df) for a, df in self.tables.items()}
        self.validate()
        pairs: dict[tuple[str, str], list[JoinPred]] = {}
        for p in self.joins:
            key = (p.left, p.right) if (p.right, p.left) not in pairs else (p.right, p.left)
            pairs.setdefault(key, []).append(p)
        self.edges = [Edge(a, b, tuple(ps)) for (a, b), ps in pairs.items()]
        for e in self.edges:
            if len(e.preds) - len(e.equal) > 1:
                raise SpecError(f"{e.a} and {e.b} have more than one comparison; give the others as a residual")
            if any(len(set(e.columns(x))) < len(e.preds) for x in (e.a, e.b)):
                raise SpecError(f"an attribute is in two predicates between {e.a} and {e.b}; give one as a residual")
        if len(self.edges) != len(self.tables) - 1:
            raise SpecError("the joins must make the aliases a tree")
        seen, todo = set(), [next(iter(self.tables))]
        while todo:
            a = todo.pop()
            seen.add(a)
            todo += [e.other(a) for e in self.edges if a in (e.a, e.b) and e.other(a) not in seen]
        if seen != set(self.tables):
            raise SpecError("the join graph is not connected")

    def validate(self) -> None:
        for p in self.joins:
            if p.op not in MIRROR:
                raise SpecError(f"operator {p.op} is not supported")
            if p.op == "band" and not (p.width is not None and p.width > 0):
                raise SpecError("a band needs a width over 0")
            for a, c in ((p.left, p.left_col), (p.right, p.right_col)):
                if a not in self.tables:
                    raise SpecError(f"no alias {a}")
                if c not in self.tables[a].columns:
                    raise SpecError(f"{a} has no column {c}")
                if c.lower() in RESERVED:
                    raise SpecError(f"{a}.{c}: rename the join column, the index uses this name")
        for f in self.filters:
            if f not in self.tables:
                raise SpecError(f"no alias {f}")

    def neighbours(self, alias: str) -> list[str]:
        return [e.other(alias) for e in self.edges if alias in (e.a, e.b)]

    def edge(self, a: str, b: str) -> Edge:
        return next(e for e in self.edges if {e.a, e.b} == {a, b})

    def join_columns(self, alias: str) -> list[str]:
        """The alias's columns in predicates, in the table's own order."""
        used = {c for e in self.edges if alias in (e.a, e.b) for c in e.columns(alias)}
        return [c for c in self.tables[alias].columns if c in used]


@dataclass(frozen=True)
class SynopsisSpec:
    """kind: 'wor' or 'wr' (m rows without or with replacement) or 'bernoulli' (each row with probability p)."""

    kind: str
    m: int = 0
    p: float = 0.0
    seed: int = 1

    def __post_init__(self) -> None:
        if self.kind not in ("wor", "wr", "bernoulli"):
            raise SpecError(f"no synopsis kind {self.kind}")
        if self.kind == "bernoulli" and not 0 < self.p <= 1:
            raise SpecError("p must be over 0 and at most 1")
        if self.kind != "bernoulli" and self.m <= 0:
            raise SpecError("m must be over 0")
