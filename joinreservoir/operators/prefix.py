"""Global prefix sums over range partitions, row numbers, and a table's own aggregate index.

A table is range-partitioned by its order; sums within a partition and the offsets of partitions (one number each)
give global sums. No task sees more than one partition, and ties in the leading columns are split by the later ones.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .blocks import Blocks, Scratch

WIDE = "decimal(38,0)"


def cut(df: DataFrame) -> DataFrame:
    """Write df, in columns and compressed, to the cluster's shared checkpoint folder and go on from there."""
    return Scratch(df.sparkSession).cut(df)


def parts(df: DataFrame) -> int:
    return int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))


def running(df: DataFrame, order: list[str], value: str, out: str = "lo", kind: str = "long") -> tuple[DataFrame, list[tuple]]:
    """df with `pid` and `out`, the sum of `value` over all rows before; and (pid, first, end) of each partition with rows."""
    spark = df.sparkSession
    ranged = cut(df.repartitionByRange(parts(df), *order).withColumn("pid", F.spark_partition_id()))
    totals = sorted(ranged.groupBy("pid").agg(F.sum(value).alias("s")).collect())  # a row for each partition
    bounds, offset = [], 0
    for pid, s in totals:
        bounds.append((pid, offset, offset + int(s or 0)))
        offset += int(s or 0)
    within = Window.partitionBy("pid").orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    first = F.broadcast(spark.createDataFrame([(p, str(a)) for p, a, _ in bounds], "pid int, first string"))
    out_col = (F.coalesce(F.sum(value).over(within), F.lit(0)).cast(kind) + F.col("first").cast(kind)).cast(kind)
    return ranged.join(first, "pid").withColumn(out, out_col).drop("first"), bounds


def build(df: DataFrame, order: list[str], kind: str = "long") -> Blocks:
    """The aggregate index of df's column w over its order, for the sum below a key, totals of ranges and the l-th item."""
    rows = df.where("w > 0").dropna(subset=order).groupBy(*order).agg(F.count(F.lit(1)).alias("n"), F.sum("w").cast(kind).alias("w"))
    return Blocks.build(rows, order, Scratch(df.sparkSession), kind)


def row_number(df: DataFrame, order: list[str] | None = None, out: str = "rid") -> DataFrame:
    """df with the global number of each row in the order of all columns (or of `order`).

    One shuffle and one table written: a row's place in its sorted partition is the low part of its id there.
    """
    order = order or df.columns
    ranged = df.repartitionByRange(parts(df), *order).sortWithinPartitions(*order)
    rows = Scratch(df.sparkSession).cut(ranged.withColumn("id_", F.monotonically_increasing_id()))
    found = rows.groupBy(F.shiftright("id_", 33).alias("pid")).agg(F.count(F.lit(1)).alias("n")).collect()  # a row for each partition
    first, at = [0] * (1 + max((r["pid"] for r in found), default=0)), 0
    for r in sorted(found):
        first[r["pid"]], at = at, at + r["n"]
    offsets = ", ".join(f"{x}L" for x in first)
    out_df = rows.selectExpr(*df.columns, f"(id_ & {2**33 - 1}L) + get(array({offsets}), CAST(shiftright(id_, 33) AS INT)) AS {out}")
    out_df._written_at = rows._written_at
    return out_df
