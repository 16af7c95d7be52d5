"""Samplers from SQL text: cut functions, a cut table, ranked and recursive queries."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bandsample.functions import cuts, keys

FUNCTIONS = {
    "cut_hi": ("least(k / n - ln(risk) / n + sqrt(ln(risk) / n * ln(risk) / n - 2 * ln(risk) / n * k / n), 1)"),
    "cut_lo": ("greatest(k / n - 2 * ln(risk) / (3 * n) - sqrt(4 * ln(risk) * ln(risk) / (9 * n * n) - 2 * ln(risk) / n * k / n), 0)"),
}


def install(spark: SparkSession) -> None:
    """Temporary SQL functions cut_hi and cut_lo of (k, n, risk); the optimiser inlines them."""
    for name, body in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}(k DOUBLE, n DOUBLE, risk DOUBLE) RETURNS DOUBLE RETURN {body}")


@F.udtf(returnType="k long, n long, lo double, hi double")
class CutTable:
    """Rows of cuts for k = step, 2 step, ... up to n."""

    def eval(self, n: int, step: int):
        k = step
        while k <= n:
            yield k, n, cuts.lo(k, n), cuts.hi(k, n)
            k += step


def register_cut_table(spark: SparkSession) -> None:
    spark.udtf.register("cut_table", CutTable)


def register(df: DataFrame, name: str) -> DataFrame:
    df.createOrReplaceTempView(name)
    return df


def ranked_sample(spark: SparkSession, view: str, columns: list[str], k: int) -> DataFrame:
    """The k rows of smallest key of a view that has u and tie, in SQL alone."""
    names = ", ".join(columns)
    return spark.sql(f"SELECT {names} FROM (SELECT *, row_number() OVER (ORDER BY u, tie) AS r FROM {view}) WHERE r <= {k}")


def banded_sample(spark: SparkSession, view: str, columns: list[str], k: int, n: int, risk: float = cuts.RISK) -> DataFrame:
    """The band sampler as one SQL text over a view that has u and tie."""
    install(spark)
    names, args = ", ".join(columns), f"CAST({k} AS DOUBLE), CAST({n} AS DOUBLE), CAST({risk!r} AS DOUBLE)"
    return spark.sql(
        f"WITH gated AS (SELECT *, u < cut_lo({args}) AS accepted FROM {view} WHERE u < cut_hi({args})),"
        f" held AS (SELECT *, row_number() OVER (ORDER BY u, tie) AS r FROM gated WHERE NOT accepted)"
        f" SELECT {names} FROM gated WHERE accepted UNION ALL"
        f" SELECT {names} FROM held WHERE r <= {k} - (SELECT count(*) FROM gated WHERE accepted)"
    )


def select_cte(spark: SparkSession, view: str, columns: list[str], k: int) -> DataFrame:
    """Sequential selection as a recursive query over a small view with u and position."""
    names = ", ".join(f"v.{c}" for c in columns)
    n = spark.table(view).count()
    return spark.sql(
        f"WITH RECURSIVE walk(position, taken, yes) AS ("
        f" SELECT 0L, 0L, false UNION ALL"
        f" SELECT w.position + 1, w.taken + CAST(v.u * ({n} - w.position) < {k} - w.taken AS BIGINT), v.u * ({n} - w.position) < {k} - w.taken"
        f" FROM walk w JOIN {view} v ON v.position = w.position + 1)"
        f" SELECT {names} FROM walk JOIN {view} v ON v.position = walk.position WHERE walk.yes"
    )


def keyed_view(df: DataFrame, ids: list, name: str, seed: int = keys.SEED) -> DataFrame:
    return register(keys.portable(df, ids, seed), name)


def plan_text(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()
