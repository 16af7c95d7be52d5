"""Stratified samples: the band sampler in every stratum at once.

Held rows grow with the root of a stratum, so the final ranking is far more even than the
strata are. Sizes, cuts and counts of strata travel as small tables; they are broadcast only
while there are at most MANY strata and joined by shuffle beyond.
"""

from __future__ import annotations

from collections.abc import Callable
from decimal import Decimal
from functools import reduce
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from bandsample.functions import cuts, keys
from bandsample.operators import sizes
from bandsample.operators.online import waves_of
from bandsample.operators.select import k_smallest
from bandsample.sources import io

MANY = 200_000
FEW = 64


class Run(NamedTuple):
    sample: DataFrame
    strata: DataFrame  # by columns, n, k_i, accepted, held
    repaired: int


def attach(df: DataFrame, table: DataFrame, by: list[str], rows: int | None = None) -> DataFrame:
    """Join a table with one row per stratum; null strata match each other.

    `rows` is the table's number of rows, counted if not given: up to MANY it is broadcast.
    """
    rows = table.count() if rows is None else rows
    small = F.broadcast(table) if rows <= MANY else table
    renamed = small.select(*[F.col(b).alias(f"_{b}") for b in by], *[c for c in table.columns if c not in by])
    same = [F.col(b).eqNullSafe(F.col(f"_{b}")) for b in by]
    return df.join(renamed, same, "left").drop(*[f"_{b}" for b in by])


def _rank(by: list[str]) -> Column:
    return F.row_number().over(Window.partitionBy(*by).orderBy("u", "tie"))


def limits_of(goal: DataFrame, by: list[str], risk: float) -> DataFrame:
    """by columns, lo and hi of every stratum for its final size; whole or empty strata need no cut."""
    n, k = F.col("n").cast("double"), F.col("k_i")
    lo = F.when(k == F.col("n"), F.lit(2.0)).when(k == 0, F.lit(0.0)).otherwise(cuts.lo_rate(k / n, n, risk))
    hi = F.when(k == F.col("n"), F.lit(2.0)).when(k == 0, F.lit(0.0)).otherwise(cuts.hi_rate(k / n, n, risk))
    return goal.select(*by, lo.alias("lo"), hi.alias("hi"))


def finish(survivors: DataFrame, keyed: DataFrame, goal: DataFrame, by: list[str], columns: list, m: int, risk: float = cuts.RISK) -> Run:
    """Fill every stratum up to its k_i from its held rows; strata whose cuts failed are sampled again.

    `survivors` has u, tie and `accepted`; `goal` has the strata with n and k_i. A stratum is
    right if at most k_i keys lie below its final accept cut and at least k_i below its final
    reject cut, because running cuts never were inside these. Up to FEW failed strata (chance of
    one: the run's risk) are selected by the histogram of their keys; more, as when a caller
    takes a large risk, are ranked.
    """
    u = F.col("u")
    judged = attach(survivors.select(*by, "u", "accepted"), limits_of(goal, by, risk), by, m)
    seen = judged.groupBy(*by).agg(
        F.count_if("accepted").alias("l"),
        F.count_if(~F.col("accepted")).alias("w"),
        F.count_if(u < F.col("lo")).alias("z"),
        F.count_if(u < F.col("hi")).alias("y"),
    )
    zero = lambda c: F.coalesce(c, F.lit(0)).alias(c)
    info = attach(goal, seen, by, m).select(*by, "n", "k_i", *map(zero, ("l", "w", "z", "y")))
    info = io.write_once(info, "strata")
    whole_taken = F.col("k_i") == F.col("n")
    failed = (F.col("l") > F.col("k_i")) | (~whole_taken & (F.col("z") > F.col("k_i"))) | (F.col("y") < F.col("k_i"))
    bad = info.filter(failed).select(*by, "k_i")
    n_bad = bad.count()
    placed = attach(survivors, info.filter(~failed).select(*by, "k_i", "l"), by, m).filter(F.col("k_i").isNotNull())
    taken = placed.filter("accepted")
    fill = placed.filter(~F.col("accepted") & (F.col("k_i") > F.col("l"))).withColumn("_r", _rank(by)).filter(F.col("_r") <= F.col("k_i") - F.col("l"))
    whole = taken.select(*columns).unionByName(fill.select(*columns))
    if 0 < n_bad <= FEW:
        for r in bad.collect():
            mine = [F.col(b).eqNullSafe(F.lit(r[b])) for b in by]
            whole = whole.unionByName(k_smallest(keyed.filter(reduce(Column.__and__, mine)), r["k_i"]).select(*columns))
    elif n_bad:
        again = attach(keyed, bad, by, n_bad).filter(F.col("k_i").isNotNull()).withColumn("_r", _rank(by)).filter(F.col("_r") <= F.col("k_i"))
        whole = whole.unionByName(again.select(*columns))
    return Run(whole, info, n_bad)


def _named(run: Run, by: list[str]) -> Run:
    """The strata's table under the names of its columns; one that a measure is called like is called stratum_..."""
    measures = run.strata.columns[len(by) :]
    names = [f"stratum_{b}" if b in measures else b for b in by]
    return run._replace(strata=run.strata.toDF(*names, *measures))


def _inner(table: DataFrame, by: list[str], sealed: keys.Sealed) -> DataFrame:
    return table.select(*[F.col(f"`{b}`").alias(i) for b, i in zip(by, sealed.inner(by))], *[c for c in ("n", "k_i") if c in table.columns and c not in by])


def sample(df: DataFrame, by: list[str], p: float | str | Decimal | None = None, k: int | None = None, sizes_: DataFrame | None = None, how: str = "proportional", ids: list | None = None, risk: float | None = None, seed: int = keys.SEED, keyer: str = "portable", rounding: str = "nearest", total_risk: float = 1e-4, **allocation) -> Run:
    """k_i rows of every stratum, all columns unchanged; sizes are counted unless given.

    The risk of one cut is the whole run's risk shared by the strata, unless given. Most
    strata of a few rows have no use for cuts: their clamped cuts hold every row, and the
    ranking of held rows does all the work.
    """
    sealed = keys.seal(df, ids, seed, keyer)
    inner = sealed.inner(by)
    known = sizes.strata(df.select(*[F.col(f"`{b}`").alias(i) for b, i in zip(by, inner)]), inner) if sizes_ is None else _inner(sizes_, by, sealed)
    known = io.write_once(known, "sizes")
    m = known.count()
    if "k_by" in allocation:
        allocation["k_by"] = _inner(allocation["k_by"], by, sealed)
    goal = sizes.allocate(known, inner, how, k=k, p=p, rounding=rounding, **allocation)
    goal = io.write_once(goal.select(*inner, "n", "k_i"), "goal")
    risk = risk if risk is not None else cuts.risk_for("strata", total_risk, max(m, 1))
    limits = limits_of(goal, inner, risk)
    u = F.col("u")
    gated = attach(sealed.df, limits, inner, m).filter(u < F.col("hi")).withColumn("accepted", u < F.col("lo")).drop("hi", "lo")
    return _named(finish(gated, sealed.df, goal, inner, sealed.back(), m, risk), by)


def with_counts(df: DataFrame, by: list[str], start: dict | None = None, summary: bool = False) -> DataFrame:
    """Adds `seen` (rows of the task so far) and `seen_here` (of them, in this row's stratum).

    `start` has counts by stratum to count on from. Strata are coded by Arrow dictionaries; only
    the distinct strata of a batch become Python objects. With `summary` every task ends with a
    row per stratum that has only its columns and `task_rows`, the task's rows of it.
    """
    schema = ", ".join(f"`{c}` {t}" for c, t in df.dtypes) + ", seen long, seen_here long" + (", task_rows long" if summary else "")
    names, start = df.columns, start or {}
    out_names = [*names, "seen", "seen_here", *(["task_rows"] if summary else [])]
    at = [names.index(b) for b in by]

    def run(batches):
        total, own, last = sum(start.values()), {}, None
        for batch in batches:
            n, last = batch.num_rows, batch
            if not n:
                continue
            code, parts = np.zeros(n, np.int64), []
            for i in at:
                coded = batch.column(i).dictionary_encode("encode")
                parts.append(coded.dictionary)
                code = code * len(coded.dictionary) + coded.indices.to_numpy()
            values, code = np.unique(code, return_inverse=True)
            order = np.argsort(code, kind="stable")
            count = np.bincount(code)
            here = np.empty(n, np.int64)
            here[order] = np.arange(n) - np.repeat(np.cumsum(count) - count, count) + 1
            base = np.empty(len(values), np.int64)
            for j, (v, c) in enumerate(zip(values.tolist(), count.tolist())):
                key = []
                for part in reversed(parts):
                    v, r = divmod(v, len(part))
                    key.append(part[r].as_py())
                key = tuple(reversed(key))
                before = own.get(key, 0)
                base[j] = before + start.get(key, 0)
                own[key] = before + c
            more = [pa.array(np.arange(n) + total + 1), pa.array(here + base[code])] + ([pa.nulls(n, pa.int64())] if summary else [])
            yield pa.RecordBatch.from_arrays([*batch.columns, *more], names=out_names)
            total += n
        if summary and own:
            strata = {i: pa.array([key[j] for key in own], last.column(i).type) for j, i in enumerate(at)}
            columns = [strata.get(i, pa.nulls(len(own), last.column(i).type)) for i in range(len(names))]
            none = pa.nulls(len(own), pa.int64())
            yield pa.RecordBatch.from_arrays([*columns, none, none, pa.array(list(own.values()), pa.int64())], names=out_names)

    return df.mapInArrow(run, schema)


def _pass(df: DataFrame, by: list[str], ids: list | None, seed: int, keyer: str, counter: str, wave: int | None, gate: Callable[[DataFrame, keys.Sealed], DataFrame], name: str) -> tuple[DataFrame, DataFrame, keys.Sealed]:
    """(rows that `gate` lets through, strata with n, the sealed table) from one scan.

    Each task writes its counts by stratum with its survivors. With the lagged counter, waves
    of files count on from all earlier waves; strata beyond MANY count by task only.
    """
    spark, path, start, out = df.sparkSession, io.fresh_path(df.sparkSession, name), {}, []
    waves, few = waves_of(df, counter, wave), True
    for i, part in enumerate(waves):
        sealed = keys.seal(part, ids, seed, keyer)
        inner = sealed.inner(by)
        passed = gate(with_counts(sealed.df, inner, start if few else {}, True), sealed).drop("seen", "seen_here")
        passed.write.parquet(f"{path}/{i}")
        out.append(f"{path}/{i}")
        if few and i + 1 < len(waves):
            counts = _task_sums(spark.read.schema(passed.schema).parquet(out[-1]), inner).limit(MANY + 1).collect()
            for r in counts:
                key = tuple(r[b] for b in inner)
                start[key] = start.get(key, 0) + r["n"]
            few = len(start) <= MANY
    both = spark.read.schema(passed.schema).parquet(*out)
    known = io.write_once(_task_sums(both, inner), "sizes")
    return both.filter("task_rows is null").drop("task_rows"), known, keys.seal(df, ids, seed, keyer)


def _task_sums(written: DataFrame, by: list[str]) -> DataFrame:
    return written.filter("task_rows is not null").groupBy(*by).agg(F.sum("task_rows").alias("n"))


def by_rate(df: DataFrame, by: list[str], p: float | str | Decimal, ids: list | None = None, risk: float = cuts.RISK, seed: int = keys.SEED, keyer: str = "portable", rounding: str = "nearest", tighten: bool = False, counter: str = "local", wave: int | None = None) -> Run:
    """round(p * n_i) rows of every stratum when no size is known before the scan."""
    rate_hi, rate_lo = cuts.rate_with_slack(F.lit(float(p)), F.col("seen_here"), rounding)
    u, here, note = F.col("u"), F.col("seen_here"), F.col("task_rows").isNotNull()

    def gate(rows: DataFrame, sealed: keys.Sealed) -> DataFrame:
        rows = rows.withColumn("accepted", u < cuts.lo_rate(rate_lo, here, risk))
        return rows.filter(note | F.col("accepted") | (u < cuts.hi_rate(rate_hi, here, risk)))

    survivors, known, sealed = _pass(df, by, ids, seed, keyer, counter, wave, gate, "strata-rate")
    inner = sealed.inner(by)
    goal = sizes.allocate(known, inner, p=p, rounding=rounding).select(*inner, "n", "k_i")
    m = known.count()
    if tighten:
        survivors = _tighten(survivors, goal, inner, m, risk)
    return _named(finish(survivors, sealed.df, goal, inner, sealed.back(), m, risk), by)


def _tighten(survivors: DataFrame, goal: DataFrame, by: list[str], m: int, risk: float) -> DataFrame:
    limits = limits_of(goal, by, risk)
    u = F.col("u")
    return attach(survivors, limits, by, m).withColumn("accepted", F.col("accepted") | (u < F.col("lo"))).filter(F.col("accepted") | (u < F.col("hi"))).drop("hi", "lo")


def by_size(df: DataFrame, by: list[str], k: int | None = None, k_by: DataFrame | None = None, ids: list | None = None, risk: float = cuts.RISK, seed: int = keys.SEED, keyer: str = "portable", tighten: bool = True, counter: str = "local", wave: int | None = None) -> Run:
    """k rows shared by the strata in proportion (or k_i given per stratum), sizes unknown before.

    Without k_i, all rows so far bound the rate and the stratum's own rows the slack; with k_i,
    every stratum is a size-online run of its own. Nothing is accepted early; after the scan
    the final cuts shrink what is held.
    """
    seen, here, u, note = F.col("seen"), F.col("seen_here"), F.col("u"), F.col("task_rows").isNotNull()

    def gate(rows: DataFrame, sealed: keys.Sealed) -> DataFrame:
        if k_by is None:
            passed = rows.filter(note | (u < cuts.hi_size_stratum(F.lit(float(k)), seen, here, risk)))
        else:
            given = attach(rows, _inner(k_by, by, sealed).withColumnRenamed("k_i", "wanted"), sealed.inner(by))
            passed = given.filter(note | ((F.col("wanted") > 0) & (u < cuts.hi_size(F.col("wanted").cast("double"), here, risk)))).drop("wanted")
        return passed.withColumn("accepted", F.lit(False))

    survivors, known, sealed = _pass(df, by, ids, seed, keyer, counter, wave, gate, "strata-size")
    inner = sealed.inner(by)
    goal = sizes.allocate(known, inner, k=k) if k_by is None else sizes.allocate(known, inner, "custom", k_by=_inner(k_by, by, sealed))
    goal = goal.select(*inner, "n", "k_i")
    m = known.count()
    if tighten:
        survivors = _tighten(survivors, goal, inner, m, risk)
    return _named(finish(survivors, sealed.df, goal, inner, sealed.back(), m, risk), by)


def small_groups(df: DataFrame, by: list[str], k: int, ids: list, seed: int = keys.SEED) -> DataFrame:
    """k rows of each stratum, whole strata in Python at once: only for strata that fit a task."""
    keyed = keys.portable(df, ids, seed)

    def pick(rows):
        return rows.sort_values(["u", "tie"]).head(k).drop(columns=["u", "tie"])

    return keyed.groupBy(*by).applyInPandas(pick, df.schema)
