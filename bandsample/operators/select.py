"""The k rows of smallest key, without sorting the table."""

from __future__ import annotations

from typing import NamedTuple

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

#: Rows that a bounded heap may hold, and keys of the bin that holds the last rank.
HEAP = 4096
EDGE = 100_000
BINS = 1 << 12


class Cut(NamedTuple):
    """The k-th smallest key; of its `have` rows of exactly this key `need` belong to the k smallest."""

    u: float
    tie: int
    need: int
    have: int


def top_k(df: DataFrame, k: int) -> DataFrame:
    """A bounded heap in every task, merged: for k that one task can hold."""
    return df.orderBy("u", "tie").limit(k)


def kth_key(df: DataFrame, k: int, edge: int = EDGE) -> Cut | None:
    """The key of rank k, for any k; None if there are fewer rows.

    The key's histogram is refined around the bin that holds the rank until that bin has few
    rows; only their keys are ordered. Every pass reads the key alone and moves BINS counts.
    """
    low, width, before = 0.0, 1.0, 0
    keys = df.select("u", "tie")
    while True:
        inside = keys.filter((F.col("u") >= low) & (F.col("u") < low + width))
        bins = inside.groupBy(F.least(F.floor((F.col("u") - low) * (BINS / width)), F.lit(BINS - 1)).alias("bin")).agg(F.count("*").alias("n"))
        counts = dict(map(tuple, bins.collect()))  # at most BINS rows
        for b in sorted(counts):
            if before + counts[b] >= k:
                break
            before += counts[b]
        else:
            return None
        low, width = low + b * width / BINS, width / BINS
        if counts[b] <= edge or width < 2.0**-47:  # a bin must stay wider than the keys are fine
            break
    same = keys.filter((F.col("u") >= low) & (F.col("u") < low + width)).groupBy("u", "tie").agg(F.count("*").alias("have"))
    upto = F.sum("have").over(Window.orderBy("u", "tie"))
    at = same.withColumn("upto", upto).filter(F.col("upto") >= k - before).orderBy("u", "tie").first()
    return Cut(at["u"], at["tie"], k - before - at["upto"] + at["have"], at["have"])


def taken(df: DataFrame, cut: Cut) -> DataFrame:
    """The rows up to the cut: one filter, unless some rows that share the cut's key do not belong."""
    same = (F.col("u") == cut.u) & (F.col("tie") == F.lit(cut.tie))
    below = (F.col("u") < cut.u) | ((F.col("u") == cut.u) & (F.col("tie") < F.lit(cut.tie)))
    if cut.need == cut.have:
        return df.filter((F.col("u") < cut.u) | ((F.col("u") == cut.u) & (F.col("tie") <= F.lit(cut.tie))))
    return df.filter(below).unionByName(df.filter(same).limit(cut.need))


def k_smallest(df: DataFrame, k: int, heap: int = HEAP, edge: int = EDGE) -> DataFrame:
    """The k rows of smallest (u, tie), for any k.

    Up to `heap` rows by bounded heaps. Beyond, the key of rank k is found first and one filter
    takes the rows up to it, so no task holds rows.
    """
    if k <= 0:
        return df.limit(0)
    if k <= heap:
        return top_k(df, k)
    cut = kth_key(df, k, edge)
    return df if cut is None else taken(df, cut)


def k_smallest_by(df: DataFrame, by: list[str], k: Column | int) -> DataFrame:
    """The k rows of smallest key in each stratum, by ranking inside the strata."""
    rank = F.row_number().over(Window.partitionBy(*by).orderBy("u", "tie"))
    return df.withColumn("_rank", rank).filter(F.col("_rank") <= k).drop("_rank")
