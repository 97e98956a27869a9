"""Versions of a maintained synopsis in a shared folder: the frames first, the pointer to them last.

A version that was not finished has no pointer and is not seen; committing a version again overwrites it.
"""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.spec import QuerySpec, SynopsisSpec
from .blocks import Blocks
from .maintain import JoinSynopsis, LiveIndex


def commit(spark: SparkSession, folder: str, frames: dict[str, DataFrame], version: int, meta: dict) -> None:
    for name, df in frames.items():
        df.write.mode("overwrite").parquet(f"{folder}/v{version}/{name}")
    row = [(version, json.dumps(meta | {"frames": list(frames)}))]
    spark.createDataFrame(row, "version long, meta string").coalesce(1).write.mode("append").parquet(f"{folder}/pointer")


def load(spark: SparkSession, folder: str, version: int | None = None) -> tuple[int, dict[str, DataFrame], dict]:
    """The frames and meta of a version, or of the last one."""
    rows = spark.read.parquet(f"{folder}/pointer")
    rows = rows.where(F.col("version") == version) if version is not None else rows
    last = rows.orderBy(F.desc("version")).first()
    meta = json.loads(last["meta"])
    return last["version"], {n: spark.read.parquet(f"{folder}/v{last['version']}/{n}") for n in meta["frames"]}, meta


def save(s: JoinSynopsis, folder: str) -> None:
    """The tables, the sample, and the aggregate indexes with their changes written in."""
    index, k = s.index, s.synopsis
    named = {f"index_{c}_{p or ''}": b for (c, p), b in index._blocks.items() if (c, p) in index.kept} | {f"tuples_{a}": b for a, b in index._tuples.items()}
    frames = {f"table_{a}": df for a, df in index.frames.items()} | {"sample": s.sample} | {n: b.rows().drop("block") for n, b in named.items()}
    meta = {"size": s.size, "kind": k.kind, "m": k.m, "p": k.p, "seed": k.seed, "root": index.root, "consolidate": index.consolidate, "counters": dict(s.counters)}
    commit(s.scratch.spark, folder, frames, s.version, meta)


def restore(spark: SparkSession, folder: str, joins: list, version: int | None = None, kind: str = "long") -> JoinSynopsis:
    """The synopsis of a version. Skips are drawn anew for its size: what comes next doesn't depend on draws not yet used."""
    number, frames, meta = load(spark, folder, version)
    tables = {n.removeprefix("table_"): df for n, df in frames.items() if n.startswith("table_")}
    spec = SynopsisSpec(meta["kind"], meta["m"], meta["p"], meta["seed"] + 1_000_003 * (number + 1))
    query = QuerySpec(dict(tables), joins)
    index = SavedIndex(query, frames, kind, meta["root"], meta["consolidate"])
    s = JoinSynopsis(query, spec, kind, index=index)
    s.sample, s.size, s.version = frames["sample"], meta["size"], number
    s.reservoir.shrink(s.size)
    s.counters.update(meta["counters"])
    return s


class SavedIndex(LiveIndex):
    """A live index whose aggregate indexes were saved: they are put into blocks again, no weight is counted anew."""

    def __init__(self, spec: QuerySpec, saved: dict[str, DataFrame], kind: str, root: str, consolidate: bool):
        self.saved = saved
        super().__init__(spec, kind, root, consolidate)
        for c, p in self.kept:
            if f"index_{c}_{p or ''}" in saved:
                self.blocks(c, p)
        for c in spec.tables:
            if f"tuples_{c}" in saved:
                self.tuples(c)
        self.saved = {}

    def blocks(self, c: str, p: str | None) -> Blocks:
        name = f"index_{c}_{p or ''}"
        if (c, p) not in self._blocks and name in self.saved:
            self._blocks[c, p] = Blocks.build(self.saved[name], self.order(c, p), self.scratch, self.kind)
        return super().blocks(c, p)

    def tuples(self, c: str) -> Blocks:
        if c not in self._tuples and f"tuples_{c}" in self.saved:
            self._tuples[c] = Blocks.build(self.saved[f"tuples_{c}"], [*self.spec.join_columns(c), "rid"], self.scratch, self.kind)
        return super().tuples(c)
