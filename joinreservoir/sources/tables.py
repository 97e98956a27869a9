"""Reading tables, and the deterministic update logs made of them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def row_hash(df: DataFrame):
    """md5 of a row's columns in text form: the order in which fact rows arrive."""
    return F.md5(F.concat_ws("|", *(F.coalesce(F.col(c).cast("string"), F.lit("")) for c in df.columns)))


def arrival_batches(df: DataFrame, batches: int) -> DataFrame:
    """df with `batch`: rows in hash order, dealt over so many batches (a hash range each)."""
    return df.withColumn("batch", F.floor(F.conv(F.substring(row_hash(df), 1, 7), 16, 10).cast("long") * batches / (16**7)).cast("int"))


def deletes(df: DataFrame, batch: int, share: float) -> DataFrame:
    """The rows of earlier batches that are deleted after this one: a share of them by another hash."""
    pick = F.conv(F.substring(F.md5(F.concat_ws("|", F.lit(batch), row_hash(df.drop("batch")))), 1, 7), 16, 10).cast("long")
    return df.where((F.col("batch") <= batch) & (pick < int(share * 16**7)))


def stream(spark: SparkSession, folder: str, schema, max_files: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", max_files).parquet(folder)
