"""Contiguous shards of near equal bytes, cut from a global prefix sum of sizes.

Rows are range-partitioned by doc_id; each partition's total gives every partition its offset, so the running sum
of bytes and the running row number are global without one task that sees all rows. The byte range is cut at equal
targets: a row belongs to the shard that its middle byte falls in, so a shard's size differs from its target by
less than the two rows at its ends. Ties of doc_id are ordered by content; equal rows may take each other's slots.

A null text has no bytes, so its size is the row overhead alone. An empty table gives no rows. A null doc_id sorts
first. Columns beyond doc_id and text are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, shuffle_parts


def byte_shards(docs: DataFrame, shards: int = 40, overhead: int = 16) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot (gapless in a shard) and grown_shard (null: the law is by bytes)."""
    spark = docs.sparkSession
    text = F.coalesce("text", F.lit(""))
    rows = docs.select("doc_id", (F.octet_length(text) + F.lit(overhead)).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"))
    order = ["doc_id", "text_crc32", "size"]
    rows = cut(rows.repartitionByRange(shuffle_parts(spark), *order).withColumn("part", F.spark_partition_id()))

    # one row a partition: at most as many as there are shuffle partitions
    totals = rows.groupBy("part").agg(F.sum("size").alias("bytes"), F.count(F.lit(1)).alias("rows"))
    so_far = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = totals.select("part", *(F.coalesce(F.sum(c).over(so_far), F.lit(0)).alias(f"{c}_before") for c in ("bytes", "rows")), F.sum("bytes").over(Window.partitionBy()).alias("total"))

    within = Window.partitionBy("part").orderBy(*order)
    placed = rows.join(F.broadcast(offsets), "part").withColumns({
        "before": F.sum("size").over(within.rowsBetween(Window.unboundedPreceding, 0)) - F.col("size") + F.col("bytes_before"),
        "number": F.row_number().over(within) - 1 + F.col("rows_before"),
    })
    middle = (F.col("before") + F.col("size") / 2) / F.col("total")
    placed = placed.withColumn("shard", F.least(F.floor(middle * shards), F.lit(shards - 1)).cast("int"))
    starts = placed.groupBy("shard").agg(F.min("number").alias("start"))
    placed = placed.join(F.broadcast(starts), "shard")
    return placed.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", (F.col("number") - F.col("start")).cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"))
