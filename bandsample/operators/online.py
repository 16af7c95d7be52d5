"""Samplers that learn the number of rows while they run, in one scan.

rate-online knows only the rate: cuts start wide and close in as rows pass. size-online knows
only the sample size: nothing can be accepted early, but rejecting gets stricter. Both need
only a lower bound of the rows that have passed, so each task may go by its own count
(`local`), by its own count on top of what all earlier waves had (`lagged`), or all rows may go
through one task (`global`). The sample is the same for all of them: the k rows of smallest
key; only the number of held rows differs.

The lagged counter takes the files of a table in waves, one job after the other. A wave's rows are
counted by the job that passes them, so nothing is counted beforehand and n is known when the
last wave is written.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from decimal import Decimal
from typing import NamedTuple

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from bandsample.functions import cuts, keys
from bandsample.operators import sizes
from bandsample.operators.select import k_smallest
from bandsample.sources import io


#: Waves that the lagged counter makes of a table's files, unless told how many files a wave has.
WAVES = 16


class Run(NamedTuple):
    sample: DataFrame
    n: int
    k: int
    accepted: int
    held: int
    repaired: bool


def local_position(df: DataFrame, name: str = "seen", base: int = 0) -> DataFrame:
    """`base` plus the number of rows of the task so far, this one included; no shuffle, no Python."""
    own = F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1))
    return df.withColumn(name, own + F.lit(base + 1))


def file_waves(df: DataFrame, files: int | None = None) -> list[DataFrame]:
    """A table of files as frames of up to `files` files each (WAVES frames if None), in the order of their paths.

    Each frame's scan lists its own files only. What does not come straight from files is one
    frame.
    """
    path = F.col("_metadata.file_path")
    try:
        found = sorted(r[0] for r in df.select(path).distinct().collect())  # a row per file
    except AnalysisException:
        return [df]
    files = files or max(1, math.ceil(len(found) / WAVES))
    return [df.filter(path.isin(found[i : i + files])) for i in range(0, len(found), files)] or [df]


def waves_of(df: DataFrame, counter: str, wave: int | None) -> list[DataFrame]:
    """The frames that a kind of counter passes one after the other."""
    if counter not in ("global", "local", "lagged"):
        raise ValueError(counter)
    if counter == "lagged":
        return file_waves(df, wave)
    return [df.coalesce(1) if counter == "global" else df]


def _pass(df: DataFrame, ids: list | None, seed: int, keyer: str, counter: str, wave: int | None, gate: Callable[[DataFrame], DataFrame], name: str) -> tuple[DataFrame, int]:
    """(rows that `gate` lets through, written once; number of rows that it was given).

    `gate` gets `seen`, a lower bound of the rows that have passed. The rows are counted in the
    stage that writes the survivors, where a task counts once however often it is tried.
    """
    spark, path, n, out = df.sparkSession, io.fresh_path(df.sparkSession, name), 0, []
    for i, part in enumerate(waves_of(df, counter, wave)):
        rows = Observation()
        given = keys.seal(part, ids, seed, keyer).df.observe(rows, F.count(F.lit(1)).alias("rows"))
        passed = gate(local_position(given, "seen", n)).drop("seen")
        passed.write.parquet(f"{path}/{i}")
        out.append(f"{path}/{i}")
        n += rows.get["rows"]
    return spark.read.schema(passed.schema).parquet(*out), n


def final_cuts(k: int, n: int, risk: float) -> tuple[float, float]:
    """The cuts of the final count. Running cuts never were inside them."""
    if 0 < k < n:
        return cuts.lo(k, n, risk), cuts.hi(k, n, risk)
    return (0.0, 0.0) if k == 0 else (1.0, 1.0)


def _end(survivors: DataFrame, sealed: keys.Sealed, n: int, k: int, risk: float, tighten: bool) -> Run:
    """Count, order what is held; with `tighten` the final cuts decide once more.

    The run is right if at most k keys lie below the final accept cut and at least k below the
    final reject cut, both counted among the survivors; otherwise the same keys are ordered.
    """
    low, high = final_cuts(k, n, risk)
    u = F.col("u")
    if tighten:
        survivors = survivors.withColumn("accepted", F.col("accepted") | (u < low)).filter(F.col("accepted") | (u < high))
    seen = survivors.agg(F.count_if("accepted").alias("l"), F.count("*").alias("all"), F.count_if(u < low).alias("z"), F.count_if(u < high).alias("y")).first()
    held = seen["all"] - seen["l"]
    if seen["z"] > k or seen["y"] < k or seen["l"] > k:
        return Run(k_smallest(sealed.df, k).select(*sealed.back()), n, k, seen["l"], held, True)
    whole = survivors.filter("accepted")
    if k > seen["l"]:
        whole = whole.unionByName(k_smallest(survivors.filter(~F.col("accepted")), k - seen["l"]))
    return Run(whole.select(*sealed.back()), n, k, seen["l"], held, False)


def by_rate(df: DataFrame, p: float | str | Decimal, ids: list | None = None, counter: str = "local", risk: float = cuts.RISK, seed: int = keys.SEED, keyer: str = "portable", rounding: str = "nearest", tighten: bool = False, wave: int | None = None) -> Run:
    """round(p * n) rows when n is not known before the scan."""
    rate_hi, rate_lo = cuts.rate_with_slack(F.lit(float(p)), F.col("seen"), rounding)
    u, high, low = F.col("u"), cuts.hi_rate(rate_hi, F.col("seen"), risk), cuts.lo_rate(rate_lo, F.col("seen"), risk)
    gate = lambda rows: rows.withColumn("accepted", u < low).filter(F.col("accepted") | (u < high))
    survivors, n = _pass(df, ids, seed, keyer, counter, wave, gate, "rate")
    return _end(survivors, keys.seal(df, ids, seed, keyer), n, sizes.target(n, p=p, mode=rounding), risk, tighten)


def by_size(df: DataFrame, k: int, ids: list | None = None, counter: str = "lagged", risk: float = cuts.RISK, seed: int = keys.SEED, keyer: str = "portable", tighten: bool = False, wave: int | None = None) -> Run:
    """min(k, n) rows when only k is known before the scan."""
    high = cuts.hi_size(F.lit(float(max(k, 1))), F.col("seen"), risk)
    gate = lambda rows: rows.filter(F.col("u") < high).withColumn("accepted", F.lit(False))
    survivors, n = _pass(df, ids, seed, keyer, counter, wave, gate, "size")
    return _end(survivors, keys.seal(df, ids, seed, keyer), n, min(k, n), risk, tighten)


def compact(held: DataFrame, k: int) -> DataFrame:
    """Held rows cut to the k of smallest key: samples of parts merge into one of their union."""
    return k_smallest(held, k)
