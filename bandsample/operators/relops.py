"""Relational operators that a user of samples needs around them.

Thin forms over DataFrame functions: each names the join strategy, frame or aggregate it wants
and leaves the rest to the optimiser. `s` is a sample, `fact` a large table, `dim` a small one.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

#: A dimension is broadcast only up to so many rows.
DIMENSION_ROWS = 1_000_000


# -- projection and filter ----------------------------------------------------------


def project(df: DataFrame, cols: list[str], rename: dict[str, str] | None = None, drop: list[str] | None = None, add: dict[str, Column] | None = None) -> DataFrame:
    out = df.select(*cols).withColumns(add or {}).drop(*(drop or []))
    return out.withColumnsRenamed(rename or {})


def where(df: DataFrame, cond: Column | str) -> DataFrame:
    return df.filter(cond)


def fetch(s_ids: DataFrame, df: DataFrame, ids: list[str]) -> DataFrame:
    """Payload of sampled identities, read late."""
    return df.join(s_ids.select(*ids), ids, "left_semi")


# -- joins --------------------------------------------------------------------------


def join_broadcast(s: DataFrame, dim: DataFrame, on: list[str], left: list[str] | None = None) -> DataFrame:
    """Hash join with a broadcast dimension, after a check of its rows; by shuffle beyond."""
    small = F.broadcast(dim) if dim.count() <= DIMENSION_ROWS else dim
    if left is None:
        return s.join(small, on)
    return s.join(small, [s[a] == dim[b] for a, b in zip(left, on)])


def join_merge(s: DataFrame, fact: DataFrame, on: Column) -> DataFrame:
    return s.hint("merge").join(fact, on)


def join_hash(s: DataFrame, fact: DataFrame, on: Column) -> DataFrame:
    return s.hint("shuffle_hash").join(fact, on)


def join_outer(left: DataFrame, right: DataFrame, on: list[str], side: str) -> DataFrame:
    return left.join(right, on, side)


def expand_cluster(s: DataFrame, fact: DataFrame, on: Column) -> DataFrame:
    """All fact rows of sampled units."""
    return fact.join(s, on, "left_semi")


def complement(pop: DataFrame, s: DataFrame, ids: list[str]) -> DataFrame:
    return pop.join(s.select(*ids), ids, "left_anti")


def join_theta(left: DataFrame, right: DataFrame, cond: Column) -> DataFrame:
    """Any condition; the right side must be a small list (checked), since all pairs are tried."""
    if right.count() > 10_000:
        raise ValueError("a nested loop needs a small right side")
    return left.join(F.broadcast(right), cond)


def join_range(left: DataFrame, right: DataFrame, on: str, ts: str, before: str, after: str) -> DataFrame:
    """Rows of right within [ts - before, ts + after] of left rows of the same key."""
    r = right.select(*[F.col(c).alias(f"r_{c}") for c in right.columns])
    at, other = F.col(ts), F.col(f"r_{ts}")
    near = (F.col(on) == F.col(f"r_{on}")) & (other >= at - F.expr(f"INTERVAL {before}")) & (other <= at + F.expr(f"INTERVAL {after}"))
    return left.join(r, near)


def join_asof(left: DataFrame, right: DataFrame, on: str, ts: str, order: str, value: str) -> DataFrame:
    """For each left row the value of the latest earlier right row of its key.

    Both sides are put in one list by key and time and the last right value is carried on: one
    shuffle, no pairs.
    """
    l = left.select("*", F.lit(None).cast("struct<v:long,t:timestamp_ntz>").alias("_v"), F.lit(1).alias("_side"))
    r = right.select(
        *[F.col(c) if c in (on, ts, order) else F.lit(None).cast(dict(left.dtypes)[c]).alias(c) for c in left.columns],
        F.struct(F.col(value).cast("long").alias("v"), F.col(ts).cast("timestamp_ntz").alias("t")).alias("_v"),
        F.lit(0).alias("_side"),
    )
    w = Window.partitionBy(on).orderBy(F.col(ts), F.desc("_side"), order).rowsBetween(Window.unboundedPreceding, -1)
    both = l.unionByName(r).withColumn("asof", F.last("_v", ignorenulls=True).over(w))
    return both.filter("_side = 1").withColumn("asof", F.col("asof.v")).drop("_v", "_side")


def attach_row(df: DataFrame, row: DataFrame) -> DataFrame:
    return df.crossJoin(F.broadcast(row.limit(1)))


def overlap(s1: DataFrame, s2: DataFrame, ids: list[str]) -> DataFrame:
    return s1.select(*ids).join(s2.select(*ids), ids)


# -- aggregates ---------------------------------------------------------------------


def money(c: str) -> Column:
    """A double as an exact decimal, so that sums do not depend on order."""
    return F.col(c).cast("decimal(18,4)")


def agg_basic(s: DataFrame, by: list[str], col: str) -> DataFrame:
    x = money(col)
    return s.groupBy(*by).agg(
        F.count("*").alias("rows"),
        F.sum(x).cast("double").alias("total"),
        F.min(col).alias("low"),
        F.max(col).alias("high"),
        F.round(F.sum(x).cast("double") / F.count("*"), 4).alias("mean"),
    )


def agg_spread(s: DataFrame, by: list[str], col: str) -> DataFrame:
    return s.groupBy(*by).agg(F.round(F.stddev(col), 4).alias("sd"), F.round(F.variance(col), 2).alias("var"))


def agg_distinct(s: DataFrame, col: str) -> DataFrame:
    return s.agg(F.countDistinct(col).alias("values"))


def agg_approx_distinct(s: DataFrame, col: str, rsd: float = 0.02) -> DataFrame:
    return s.agg(F.approx_count_distinct(col, rsd).alias("approx"), F.countDistinct(col).alias("exact"))


def agg_quantile(s: DataFrame, col: str, q: list[float], exact: bool = True) -> DataFrame:
    f = (lambda x: F.percentile(col, F.lit(x))) if exact else (lambda x: F.percentile_approx(col, x, 10000))
    return s.agg(*[f(x).alias(f"q{round(x * 100)}") for x in q])


def agg_sets(s: DataFrame, sets: list[list[str]], cols: list[str], col: str) -> DataFrame:
    return s.groupingSets([[F.col(c) for c in x] for x in sets], *cols).agg(F.count("*").alias("rows"), F.sum(money(col)).cast("double").alias("total"), F.grouping_id().alias("level"))


def agg_rollup(s: DataFrame, cols: list[str]) -> DataFrame:
    return s.rollup(*cols).agg(F.count("*").alias("rows"), F.grouping_id().alias("level"))


def agg_cube(s: DataFrame, cols: list[str]) -> DataFrame:
    return s.cube(*cols).agg(F.count("*").alias("rows"), F.grouping_id().alias("level"))


def agg_pivot(s: DataFrame, by: str, pivot: str, values: list) -> DataFrame:
    return s.groupBy(by).pivot(pivot, values).count().na.fill(0)


def agg_flags(s: DataFrame, by: list[str], conds: dict[str, Column]) -> DataFrame:
    out = []
    for name, c in conds.items():
        out += [F.count_if(c).alias(f"n_{name}"), F.bool_and(c).alias(f"all_{name}"), F.bool_or(c).alias(f"any_{name}")]
    return s.groupBy(*by).agg(*out)


def agg_extreme(s: DataFrame, by: list[str], col: str, order: str) -> DataFrame:
    return s.groupBy(*by).agg(F.max_by(col, order).alias("at_max"), F.min_by(col, order).alias("at_min"))


def agg_collect(s: DataFrame, by: list[str], col: str) -> DataFrame:
    return s.groupBy(*by).agg(F.array_join(F.array_sort(F.collect_list(F.col(col).cast("string"))), ",").alias("values"))


def agg_moments(s: DataFrame, x: str, y: str) -> DataFrame:
    return s.agg(F.round(F.covar_samp(x, y), 2).alias("cov"), F.round(F.corr(x, y), 6).alias("corr"), F.round(F.regr_slope(y, x), 4).alias("slope"))


def agg_sorted(s: DataFrame, by: list[str], col: str) -> DataFrame:
    """Longest value by group: string buffers aggregate after a sort."""
    return s.groupBy(*by).agg(F.max(F.struct(F.length(col).alias("n"), F.col(col))).alias("m")).select(*by, "m.n", F.md5(F.col(f"m.{col}").cast("binary")).alias("digest"))


def agg_having(s: DataFrame, by: list[str], least: int) -> DataFrame:
    return s.groupBy(*by).agg(F.count("*").alias("rows")).filter(F.col("rows") >= least)


def strata_ratio(df: DataFrame, by: list[str]) -> DataFrame:
    return df.groupBy(*by).agg(F.count("*").alias("n")).agg(F.max("n").alias("largest"), F.min("n").alias("smallest"), F.round(F.max("n") / F.min("n"), 6).alias("ratio"))


# -- windows ------------------------------------------------------------------------


def win_rank(s: DataFrame, by: list[str], order: list) -> DataFrame:
    w = Window.partitionBy(*by).orderBy(*order)
    names = {"row_number": F.row_number(), "rank": F.rank(), "dense_rank": F.dense_rank(), "tile": F.ntile(4), "percent": F.round(F.percent_rank(), 6), "cume": F.round(F.cume_dist(), 6)}
    return s.withColumns({k: (f.over(w) if k not in ("percent", "cume") else F.round((F.percent_rank() if k == "percent" else F.cume_dist()).over(w), 6)) for k, f in names.items()})


def win_shift(s: DataFrame, by: list[str], order: list, col: str) -> DataFrame:
    w = Window.partitionBy(*by).orderBy(*order)
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return s.withColumns(
        {"before": F.lag(col).over(w), "after": F.lead(col).over(w), "first": F.first(col).over(whole), "last": F.last(col).over(whole), "second": F.nth_value(col, 2).over(whole)},
    )


def win_rows(s: DataFrame, by: list[str], order: list, col: str, lo: int, hi: int) -> DataFrame:
    w = Window.partitionBy(*by).orderBy(*order)
    run = w.rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return s.withColumns({"running": F.sum(money(col)).over(run).cast("double"), "moving": F.sum(money(col)).over(w.rowsBetween(lo, hi)).cast("double")})


def win_range(s: DataFrame, by: list[str], ts: str, col: str, seconds: int) -> DataFrame:
    w = Window.partitionBy(*by).orderBy(F.unix_timestamp(F.col(ts).cast("timestamp"))).rangeBetween(-seconds, 0)
    return s.withColumn("moving", F.sum(money(col)).over(w).cast("double"))


# -- order and sets -----------------------------------------------------------------


def sorted_page(df: DataFrame, order: list, limit: int, offset: int = 0) -> DataFrame:
    return df.orderBy(*order).offset(offset).limit(limit)


def local_sort(df: DataFrame, order: list[str]) -> DataFrame:
    return df.sortWithinPartitions(*order)


def set_union(a: DataFrame, b: DataFrame, all: bool = True) -> DataFrame:
    whole = a.unionByName(b)
    return whole if all else whole.distinct()


def set_intersect(a: DataFrame, b: DataFrame, all: bool = False) -> DataFrame:
    return a.intersectAll(b) if all else a.intersect(b)


def set_except(a: DataFrame, b: DataFrame, all: bool = False) -> DataFrame:
    return a.exceptAll(b) if all else a.subtract(b)


def partition_check(pop: DataFrame, s: DataFrame, ids: list[str]) -> DataFrame:
    """Rows in the population, the sample, its complement, and in both: n, k, n - k and 0."""
    rest = complement(pop, s, ids)
    tag = s.select(*ids, F.lit(1).alias("a"), F.lit(0).alias("b")).unionByName(rest.select(*ids, F.lit(0).alias("a"), F.lit(1).alias("b")))
    per = tag.groupBy(*ids).agg(F.sum("a").alias("a"), F.sum("b").alias("b"))
    return per.agg(F.count("*").alias("n"), F.sum("a").alias("k"), F.sum("b").alias("rest"), F.count_if((F.col("a") > 0) & (F.col("b") > 0)).alias("both"))


def nested_check(small: DataFrame, large: DataFrame, ids: list[str]) -> DataFrame:
    """Rows of the smaller sample that the larger one lacks: none with the same seed."""
    return small.join(large.select(*ids), ids, "left_anti").agg(F.count("*").alias("missing"))
