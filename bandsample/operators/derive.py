"""Samplers made from the band sampler: splits, folds, clusters, replicates, growth, merging."""

from __future__ import annotations

from decimal import Decimal

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from bandsample.functions import cuts, keys
from bandsample.operators import sizes, strata
from bandsample.operators.band import find_borders, sample
from bandsample.operators.select import k_smallest, kth_key


def _numbered(df: DataFrame, ends: list[int], n: int, ids: list, seed: int, risk: float) -> tuple[keys.Sealed, Column]:
    """The table with keys, and for each row the number of `ends` (ranks, rising) that it lies beyond.

    All borders are found in one pass over the key.
    """
    sealed = keys.seal(df, ids, seed)
    open_ = [k for k in ends if 0 < k < n]
    borders = dict(zip(open_, find_borders(sealed.df, open_, n, risk) if open_ else []))
    beyond = F.lit(0)
    for k in ends:
        past = F.lit(k <= 0) if k not in borders else ~borders[k].inside()
        beyond = beyond + past.cast("int")
    return sealed, beyond


def split(df: DataFrame, shares: dict[str, float | str], ids: list, seed: int = keys.SEED, risk: float = cuts.RISK) -> DataFrame:
    """Adds `part`: exact shares of the rows, by key rank.

    Every border between two parts is a sample of its own: rows clearly below or above it
    decide themselves, only the keys in its band are ordered.
    """
    n, cum, ends = sizes.count(df), Decimal(0), []
    for share in shares.values():
        cum += Decimal(str(share))
        ends.append(sizes.target(n, p=min(cum, Decimal(1))))
    sealed, beyond = _numbered(df, ends[:-1], n, ids, seed, risk)
    names = F.array(*[F.lit(name) for name in shares])
    return sealed.df.select(*sealed.back(), F.element_at(names, beyond + 1).alias("part"))


def split_strata(df: DataFrame, first: str, rest: str, p: float | str, by: list[str], ids: list, seed: int = keys.SEED) -> DataFrame:
    """Two parts, exact in every stratum."""
    run = strata.sample(df, by, p=p, ids=ids, seed=seed)
    names = run.sample.select(*ids).withColumn("_in", F.lit(True))
    return df.join(names, ids, "left").withColumn("part", F.when(F.col("_in"), first).otherwise(rest)).drop("_in")


def folds(df: DataFrame, f: int, ids: list, seed: int = keys.SEED, risk: float = cuts.RISK) -> DataFrame:
    """Adds `fold` 1..f of equal size (first folds larger by one), as key rank ranges."""
    n = sizes.count(df)
    upto, ends = 0, []
    for i in range(f):
        upto += n // f + (i < n % f)
        ends.append(upto)
    sealed, beyond = _numbered(df, ends[:-1], n, ids, seed, risk)
    return sealed.df.select(*sealed.back(), (beyond + 1).alias("fold"))


def balanced(df: DataFrame, by: list[str], k_each: int, ids: list, seed: int = keys.SEED) -> DataFrame:
    return strata.sample(df, by, k=k_each, how="equal", ids=ids, seed=seed).sample


def capped(df: DataFrame, by: list[str], cap: int, ids: list, seed: int = keys.SEED) -> DataFrame:
    """Large strata down to `cap` rows, small ones whole."""
    return strata.sample(df, by, how="capped", cap=cap, ids=ids, seed=seed).sample


def clusters(df: DataFrame, unit: list[str], k: int, seed: int = keys.SEED) -> DataFrame:
    """All rows of k sampled units."""
    units = sample(df.select(*unit).distinct(), k=k, ids=unit, seed=seed)
    return df.join(units, unit, "left_semi")


def two_stage(df: DataFrame, unit: list[str], k: int, p: float | str, ids: list, seed: int = keys.SEED) -> DataFrame:
    """A share p (rounded up) of the rows of each of k sampled units."""
    return strata.sample(clusters(df, unit, k, seed), unit, p=p, ids=ids, seed=seed, rounding="ceil").sample


def replicates(df: DataFrame, k: int, seeds: list[int], ids: list) -> DataFrame:
    """Independent samples of k rows, one for each seed, in one pass; adds `replicate`."""
    many = df.crossJoin(F.broadcast(df.sparkSession.createDataFrame([(s,) for s in seeds], "replicate int")))
    text = F.concat_ws("|", F.col("replicate").cast("string"), *[F.col(c).cast("string") if isinstance(c, str) else c.cast("string") for c in ids])
    hexed = F.md5(text.cast("binary"))
    number = lambda at: F.conv(F.substring(hexed, at, 13), 16, 10).cast("long")
    keyed = many.withColumns({"u": number(1) / F.lit(float(1 << 52)), "tie": number(14)})
    n = sizes.count(df)
    k = sizes.target(n, k)
    high = cuts.hi(k, n, cuts.RISK / max(len(seeds), 1)) if k else 0.0
    near = keyed.filter(F.col("u") < high)
    rank = F.row_number().over(Window.partitionBy("replicate").orderBy("u", "tie"))
    few = near.groupBy("replicate").count().filter(F.col("count") < k).count()
    if few or (k and near.select("replicate").distinct().count() < len(seeds)):
        near = keyed
    return near.withColumn("_r", rank).filter(F.col("_r") <= k).drop("_r", "u", "tie")


def grow(df: DataFrame, k_old: int, k_new: int, ids: list, seed: int = keys.SEED) -> DataFrame:
    """The rows that a sample of k_old lacks to be one of k_new: same keys, so nothing is redrawn."""
    sealed = keys.seal(df, ids, seed)
    old = kth_key(sealed.df, k_old) if k_old else None
    beyond = sealed.df if old is None else sealed.df.filter((F.col("u") > old.u) | ((F.col("u") == old.u) & (F.col("tie") > F.lit(old.tie))))
    return k_smallest(beyond, k_new - k_old).select(*sealed.back())


def merge_bottom_k(parts: list[DataFrame], k: int, ids: list, seed: int = keys.SEED) -> DataFrame:
    """One sample of the union from samples of k of the parts, made with the same seed."""
    whole = parts[0]
    for p in parts[1:]:
        whole = whole.unionByName(p)
    return k_smallest(keys.portable(whole, ids, seed), k).select(*parts[0].columns)
