"""Draws from a join index: positions, one random number per draw or one per level, residual predicates, a cursor."""

from __future__ import annotations

import random
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.spec import JoinPred
from ..plans.tree import condition, root_at
from .blocks import LOCAL_ROWS, few
from .index import JoinIndex


def positions_frame(index: JoinIndex, numbers: list[int]) -> DataFrame:
    """Numbers (at most as many as the sample has rows) as (pos, l)."""
    spark = index.scratch.spark
    rows = spark.createDataFrame(pd.DataFrame({"pos": np.arange(len(numbers)), "l": [str(x) for x in numbers]}), "pos long, l string")
    rows = rows.selectExpr("pos", f"CAST(l AS {index.kind}) AS l")
    rows._rows = len(numbers) if len(numbers) <= LOCAL_ROWS else None
    return rows


def spread_positions(index: JoinIndex, m: int, size: int) -> DataFrame:
    """m positions (i * 7919 + 13) mod size: the deterministic ones of the tests."""
    return positions_frame(index, [(i * 7919 + 13) % size for i in range(m)] if size else [])


def walk_single(index: JoinIndex, count: int, seed: int, root: str | None = None) -> DataFrame:
    """count results with replacement, each from one random number in [0, W)."""
    root = root or next(iter(index.spec.tables))
    size = index.blocks(root, None).total
    r = random.Random(seed)
    return index.decode(positions_frame(index, [r.randrange(size) for _ in range(count)] if size else []), root)


def walk_multi(index: JoinIndex, count: int, seed: int, root: str | None = None) -> DataFrame:
    """count results with replacement, a fresh random number at each level: the variant with several numbers a draw."""
    tree = root_at(index.spec, root or next(iter(index.spec.tables)))
    size = index.blocks(tree.root, None).total
    r = random.Random(seed)
    positions = positions_frame(index, [r.randrange(size) for _ in range(count)] if size else [])
    state, most = positions.withColumnRenamed("l", f"x_{tree.root}"), few(positions)
    state._rows = most
    for level, a in enumerate(tree.walk()):
        kids = tree.children[a]
        state = index.locate(a, tree.parent[a], state, f"x_{a}")
        for j, k in enumerate(kids):
            u = F.rand(seed * 1000 + level * 10 + j)
            start = F.col(f"s_{k}") if f"s_{k}" in state.columns else F.lit(0)
            state = state.withColumn(f"x_{k}", (F.least(F.floor(u * F.col(f"t_{k}")), F.col(f"t_{k}") - 1) + start).cast(index.kind))
        state = index.scratch.cut(state.drop("rem", f"v_{a}", *(f"{s}_{k}" for k in kids for s in "st")), most)
    return state


def with_residual(rows: DataFrame, residual: list[JoinPred]) -> DataFrame:
    """Those materialised results that satisfy the predicates outside of the tree."""
    for p in residual:
        rows = rows.where(condition(p))
    return rows


@dataclass
class Accepted:
    """Results drawn with replacement that satisfy a residual predicate, and how many were drawn for them."""

    rows: DataFrame
    accepted: int
    drawn: int
    size: int


def accept_reject(index: JoinIndex, residual: list[JoinPred], m: int, seed: int, root: str | None = None, most: int = 1 << 20) -> Accepted:
    """m results of a query with predicates outside of its tree: draws from the tree's results, kept if they satisfy them.

    The draws follow the rate of acceptance seen so far; after `most` draws what was found is given back.
    """
    root = root or next(iter(index.spec.tables))
    size = index.blocks(root, None).total
    kept, accepted, drawn = None, 0, 0
    while size and accepted < m and drawn < most:
        n = min(most - drawn, max(2 * m if not drawn else 0, int(1.2 * (m - accepted) * drawn / max(1, accepted)) + 10 if drawn else 0))
        rows = with_residual(index.materialise(walk_single(index, n, seed * 1_000_003 + drawn, root)), residual)
        rows = index.scratch.cut(rows.withColumn("pos", F.col("pos") + drawn))
        kept = rows if kept is None else kept.unionByName(rows)
        accepted, drawn = accepted + rows.count(), drawn + n
    if kept is None:
        kept = index.materialise(index.decode(positions_frame(index, []), root))
    return Accepted(kept.orderBy("pos").limit(m), accepted, drawn, size)


class ResultCursor:
    """A forward iterator over the results of one root in their order, or of some of its rows: current and skip only."""

    def __init__(self, index: JoinIndex, root: str | None = None, at: int = 0):
        self.index, self.root, self.at = index, root or next(iter(index.spec.tables)), at
        self.size = index.blocks(self.root, None).total

    def skip(self, k: int) -> ResultCursor:
        self.at += k
        return self

    def ended(self) -> bool:
        return self.at >= self.size

    def current(self, ahead: int = 1) -> DataFrame:
        """The result at the cursor, and those of the ahead - 1 numbers behind it."""
        return self.index.get(positions_frame(self.index, list(range(self.at, min(self.size, self.at + ahead)))), self.root)
