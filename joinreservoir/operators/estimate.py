"""Estimates of aggregates over a join from its sample and its exact size, and tests of a sample's uniformity."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

Z95 = 1.959963984540054


def total(sample: DataFrame, value: Column, size: int, kind: str = "wor", p: float | None = None) -> DataFrame:
    """estimate, error (standard), low and high (95 %) of the sum of value over all results."""
    s = sample.agg(F.count(F.lit(1)).alias("m"), F.avg(value.cast("double")).alias("mean"), F.coalesce(F.var_samp(value.cast("double")), F.lit(0.0)).alias("var"), F.sum(value.cast("double")).alias("sum"), F.sum(value.cast("double") ** 2).alias("squares"))
    if kind == "bernoulli":
        estimate, error = F.col("sum") / p, F.sqrt(F.col("squares") * (1 - p)) / p
    else:
        left = F.greatest(F.lit(0.0), 1 - F.col("m") / F.lit(float(size))) if kind == "wor" else F.lit(1.0)
        estimate, error = F.col("mean") * size, F.sqrt(F.col("var") / F.col("m") * left) * size
    return s.select(estimate.alias("estimate"), error.alias("error")).withColumns({"low": F.col("estimate") - Z95 * F.col("error"), "high": F.col("estimate") + Z95 * F.col("error")})


def average(sample: DataFrame, value: Column, size: int, kind: str = "wor") -> DataFrame:
    row = total(sample, value, size, kind)
    return row.select(*((F.col(c) / size).alias(c) for c in row.columns))


def ratio(sample: DataFrame, a: Column, b: Column) -> DataFrame:
    """The ratio of two sums, with its linearised standard error."""
    r = sample.agg((F.sum(a) / F.sum(b)).alias("r")).first()["r"]
    return sample.agg(F.lit(r).alias("estimate"), (F.stddev_samp(a - r * b) / F.sqrt(F.count(F.lit(1))) / F.avg(b)).alias("error"))


def grouped_counts(sample: DataFrame, keys: list[str], size: int, m: int) -> DataFrame:
    """The estimated number of results of each group in the sample."""
    n = F.count(F.lit(1))
    return sample.groupBy(*keys).agg((n / m * size).alias("estimate"), (F.sqrt(n / m * (1 - n / m) / m) * size).alias("error"))


def quantiles(sample: DataFrame, value: str, at: list[float]) -> DataFrame:
    return sample.agg(F.percentile(value, at).alias("quantiles"))


def count_with_residual(accepted: int, drawn: int, size: int) -> tuple[float, float]:
    """The estimated results that satisfy a residual predicate, and the standard error."""
    a = accepted / drawn
    return a * size, math.sqrt(a * (1 - a) / drawn) * size


def chi_square(counts: list[int]) -> float:
    """The statistic of equal expected counts."""
    e = sum(counts) / len(counts)
    return sum((c - e) ** 2 / e for c in counts)


def critical(degrees: int, z: float = 3.09) -> float:
    """The chi-square quantile at a normal quantile z (cube-root approximation)."""
    k = 2 / (9 * degrees)
    return degrees * (1 - k + z * math.sqrt(k)) ** 3
