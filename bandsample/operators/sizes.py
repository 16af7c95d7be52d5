"""How many rows: of a table, of its strata, and of the samples from them."""

from __future__ import annotations

from decimal import ROUND_CEILING, ROUND_FLOOR, ROUND_HALF_UP, Decimal

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

_MODES = {"nearest": ROUND_HALF_UP, "ceil": ROUND_CEILING, "floor": ROUND_FLOOR}


def count(df: DataFrame) -> int:
    """Rows of df; on an unfiltered Parquet scan Spark answers from the footers."""
    return df.count()


def target(n: int, k: int | None = None, p: float | str | Decimal | None = None, mode: str = "nearest", cap: bool = False) -> int:
    """Sample size from k or a rate; the rate is exact in decimals, so 7% of 100 is 7."""
    if (k is None) == (p is None):
        raise ValueError("give either k or p")
    if k is None:
        rate = Decimal(str(p))
        if not 0 <= rate <= 1:
            raise ValueError(f"rate {p} is not in [0, 1]")
        return int((rate * n).to_integral_value(_MODES[mode]))
    if k < 0 or (k > n and not cap):
        raise ValueError(f"cannot take {k} of {n} rows")
    return min(k, n)


def strata(df: DataFrame, by: list[str]) -> DataFrame:
    """by columns and n, a row for each stratum (null is a stratum)."""
    return df.groupBy(*by).agg(F.count("*").alias("n"))


def _rounded(x: Column, mode: str) -> Column:
    return {"nearest": F.floor(x + F.lit(Decimal("0.5"))), "ceil": F.ceil(x), "floor": F.floor(x)}[mode].cast("long")


def allocate(sizes: DataFrame, by: list[str], how: str = "proportional", k: int | None = None, p: float | str | None = None, k_by: DataFrame | None = None, rounding: str = "nearest", cap: int | None = None) -> DataFrame:
    """Adds k_i to strata sizes.

    proportional: round(p * n_i), or with k shares of k by largest remainder, so that they add
    up; equal: k to each, at most n_i; capped: all rows up to `cap`; custom: k_i from `k_by`.
    """
    n = F.col("n").cast("decimal(20,0)")
    if how == "proportional" and p is not None:
        return sizes.withColumn("k_i", _rounded(n * F.lit(Decimal(str(p))), rounding))
    if how == "proportional":
        everything = Window.partitionBy()
        total = F.sum("n").over(everything)
        base = sizes.withColumn("whole", F.floor(F.lit(k).cast("decimal(18,0)") * F.col("n").cast("decimal(18,0)") / total.cast("decimal(18,0)")).cast("long"))
        base = base.withColumn("rest", F.lit(k).cast("decimal(20,0)") * n - F.col("whole").cast("decimal(20,0)") * total.cast("decimal(20,0)"))
        rank = F.row_number().over(Window.orderBy(F.desc("rest"), *[F.col(b).asc_nulls_last() for b in by]))
        missing = F.lit(k) - F.sum("whole").over(everything)
        return base.withColumn("k_i", F.col("whole") + (rank <= missing).cast("long")).drop("whole", "rest")
    if how == "equal":
        return sizes.withColumn("k_i", F.least(F.lit(k).cast("long"), "n"))
    if how == "capped":
        return sizes.withColumn("k_i", F.least(F.lit(cap).cast("long"), "n"))
    if how == "custom":
        same = [F.col(f"a.{b}").eqNullSafe(F.col(f"b.{b}")) for b in by]
        joined = sizes.alias("a").join(k_by.alias("b"), same, "left")
        return joined.select(*[F.col(f"a.{b}") for b in by], F.col("a.n"), F.least(F.coalesce("b.k_i", F.lit(0)).cast("long"), F.col("a.n")).alias("k_i"))
    raise ValueError(how)
