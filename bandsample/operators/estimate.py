"""Estimates from a sample of known design. All return one small frame from one aggregate."""

from __future__ import annotations

import math

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from bandsample.operators.strata import attach


def _moments(y: Column) -> list[Column]:
    return [F.avg(y).alias("m"), F.var_samp(y).alias("s2"), F.count("*").alias("k")]


def mean(s: DataFrame, y: Column, n: int) -> DataFrame:
    """Mean and its variance s^2/k (1 - k/n)."""
    return s.agg(*_moments(y)).select(F.col("m").alias("estimate"), (F.col("s2") / F.col("k") * (1 - F.col("k") / n)).alias("variance"), "k", F.lit(n).alias("n"))


def total(s: DataFrame, y: Column, n: int) -> DataFrame:
    return mean(s, y, n).select((F.col("estimate") * n).alias("estimate"), (F.col("variance") * n * n).alias("variance"), "k", "n")


def proportion(s: DataFrame, cond: Column, n: int) -> DataFrame:
    return mean(s, cond.cast("double"), n)


def ratio(s: DataFrame, y: Column, x: Column, n: int) -> DataFrame:
    """Total of y over total of x, with the variance of the residuals."""
    sums = s.agg(F.sum(y).alias("sy"), F.sum(x).alias("sx"), F.sum(y * y).alias("yy"), F.sum(x * x).alias("xx"), F.sum(x * y).alias("xy"), F.count("*").alias("k"))
    r, k = F.col("sy") / F.col("sx"), F.col("k")
    left = F.col("yy") - 2 * r * F.col("xy") + r * r * F.col("xx")
    mx = F.col("sx") / k
    return sums.select(r.alias("estimate"), (left / (k - 1) / k * (1 - k / n) / (mx * mx)).alias("variance"), k, F.lit(n).alias("n"))


def domain_total(s: DataFrame, y: Column, cond: Column, n: int) -> DataFrame:
    """Total over the rows of a domain: rows outside count as zero."""
    return total(s, F.when(cond, y).otherwise(F.lit(0.0)), n)


def by_group(s: DataFrame, y: Column, by: list[str], n: int) -> DataFrame:
    """Domain totals for every group of the sample, in one pass."""
    k = s.count()
    sums = s.groupBy(*by).agg(F.sum(y).alias("sy"), F.sum(y * y).alias("yy"), F.count("*").alias("rows"))
    s2 = (F.col("yy") - F.col("sy") * F.col("sy") / k) / (k - 1)
    return sums.select(*by, (F.col("sy") * (n / k)).alias("estimate"), (s2 / k * (1 - k / n) * n * n).alias("variance"), "rows")


def strat_mean(s: DataFrame, y: Column, by: list[str], sizes: DataFrame) -> DataFrame:
    """Mean of strata weighted by size; the variance is null if a stratum has one sampled row."""
    per = attach(s.groupBy(*by).agg(*_moments(y)), sizes.select(*by, "n"), by)
    n, k = F.col("n"), F.col("k")
    part = F.when(k == n, F.lit(0.0)).otherwise(n * n * F.col("s2") / k * (1 - k / n))
    open_ = F.max(part.isNull().cast("int"))
    whole = per.agg(F.sum(n * F.col("m")).alias("t"), F.sum(part).alias("v"), open_.alias("open"), F.sum(n).alias("n"), F.sum(k).alias("k"))
    return whole.select((F.col("t") / F.col("n")).alias("estimate"), F.when(F.col("open") == 0, F.col("v") / F.col("n") / F.col("n")).alias("variance"), "k", "n")


def strat_total(s: DataFrame, y: Column, by: list[str], sizes: DataFrame) -> DataFrame:
    m = strat_mean(s, y, by, sizes)
    return m.select((F.col("estimate") * F.col("n")).alias("estimate"), (F.col("variance") * F.col("n") * F.col("n")).alias("variance"), "k", "n")


def design_effect(stratified: DataFrame, simple: DataFrame) -> DataFrame:
    """Variance of a stratified estimate over that of a simple one."""
    a, b = stratified.select(F.col("variance").alias("v1")), simple.select(F.col("variance").alias("v2"))
    return a.crossJoin(F.broadcast(b)).select((F.col("v1") / F.col("v2")).alias("design_effect"))


def interval(estimate: DataFrame, z: float = 1.959963984540054) -> DataFrame:
    half = z * F.sqrt("variance")
    return estimate.withColumns({"low": F.col("estimate") - half, "high": F.col("estimate") + half})


def needed_k(variance: float, error: float, n: int, z: float = 1.959963984540054) -> int:
    """Rows to sample so that the interval's half-width is `error`."""
    k0 = z * z * variance / (error * error)
    return math.ceil(k0 / (1 + k0 / n))


def udf_variance():
    """Sample variance as a grouped-aggregate UDF, to compare with the built-in."""
    @F.pandas_udf("double")
    def f(v: pd.Series) -> float:
        return float(v.var(ddof=1))

    return f
