"""Functions that the built-in ones can't express: digits of a number, grouped reservoirs, samples as table functions."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


@F.pandas_udf(T.ArrayType(T.LongType()))
def digits(number: pd.Series, bases: pd.Series) -> pd.Series:
    """The mixed-radix digits of each number, the first base's digit first."""

    def split(n, bs):
        out = []
        for b in bs:
            out.append(int(n % b))
            n //= b
        return out

    return pd.Series([split(n, b) for n, b in zip(number, bases, strict=True)])


def grouped_reservoir(df: DataFrame, keys: list[str], m: int, seed: int) -> DataFrame:
    """m rows of each group by the least random keys: a partial top-m per task, so no task holds a whole group."""
    from pyspark.sql import Window

    r = df.withColumn("_key", F.xxhash64(F.lit(seed), *df.columns)).withColumn("_part", F.pmod(F.xxhash64("_key"), F.lit(64)))
    first = r.withColumn("_rn", F.row_number().over(Window.partitionBy(*keys, "_part").orderBy("_key"))).where(F.col("_rn") <= m)
    last = first.withColumn("_rn", F.row_number().over(Window.partitionBy(*keys).orderBy("_key"))).where(F.col("_rn") <= m)
    return last.select(*df.columns)


@F.udtf(returnType=T.StructType([T.StructField("pos", T.LongType()), T.StructField("l", T.LongType())]))
class Positions:
    """positions(n, w, seed): n random numbers below w."""

    def eval(self, n: int, w: int, seed: int):
        import random

        r = random.Random(seed)
        for i in range(n):
            yield i, r.randrange(w)


def register_sample(spark: SparkSession, name: str, sample: DataFrame, m: int) -> None:
    """Make a sample of at most m rows readable in SQL as `SELECT * FROM name()`.

    The function carries the rows in its code, to every task that calls it: for samples of some thousand rows.
    """
    rows = [tuple(r) for r in sample.limit(m + 1).collect()]
    if len(rows) > m:
        raise ValueError(f"{name}: the sample has more than {m} rows")

    class Sample:
        def eval(self):
            yield from rows

    spark.udtf.register(name, F.udtf(Sample, returnType=sample.schema))


def register_sizes(spark: SparkSession, sizes: dict[str, int]) -> None:
    """Make join_size(name) known to SQL, over a view of the given sizes (a row for each query)."""
    spark.createDataFrame(list(sizes.items()), "name string, size long").createOrReplaceTempView("join_sizes")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION join_size(asked STRING) RETURNS BIGINT RETURN (SELECT max(size) FROM join_sizes WHERE name = asked)")


def register(spark: SparkSession) -> None:
    spark.udtf.register("positions", Positions)
    spark.udf.register("mixed_digits", digits)
