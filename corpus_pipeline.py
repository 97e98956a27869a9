"""The corpus pipeline: toxicity, near duplicates, benchmark passages, mixing and sharding, in this order.

Each stage gets what its predecessor kept, as a table. A null doc_id is never a near duplicate or contaminated.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from joinreservoir.llm import decontam, mixing, neardup, sharding, toxicity
from joinreservoir.llm.common import cut, shared_folder, table


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return toxicity.without_toxic(docs, toxicity.train(docs, table(spark, sf_dir, "labels")))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    gone = neardup.near_duplicates(docs).where("not kept").select(F.col("doc_id").alias("id")).distinct()
    return neardup.with_ids(docs, cut(gone), "left_anti")


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontam.clean(docs, table(spark, sf_dir, "benchmark"))


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Half of the tokens, no document twice."""
    gone = mixing.mix_sources(docs, fraction=0.5, epochs=1, weights=mixing.TARGET_WEIGHTS).where("copies = 0").select(F.col("doc_id").alias("id")).distinct()
    return neardup.with_ids(docs, cut(gone), "left_anti")


def shard(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return sharding.byte_shards(docs)


STAGES = [("toxicity", drop_toxic), ("near_duplicates", drop_near_duplicates), ("decontamination", drop_contaminated), ("mixing", mix), ("sharding", shard)]

#: A network and hashed orders can't be had in SQL; tests/llm compare the stages with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the table documents, each written as Parquet in the shared checkpoint folder and read again."""
    docs = table(spark, sf_dir, "documents")
    folder = f"{shared_folder(spark)}/pipeline-{uuid.uuid4().hex}"
    path = spark._jvm.org.apache.hadoop.fs.Path
    last = None
    for name, stage in STAGES[:-1]:
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{name}")
        docs = spark.read.parquet(f"{folder}/{name}")
        if last is not None:  # the stage before is not read any more
            path(last).getFileSystem(spark._jsc.hadoopConfiguration()).delete(path(last), True)
        last = f"{folder}/{name}"
    return STAGES[-1][1](spark, docs, sf_dir)
