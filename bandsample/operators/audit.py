"""Measures: size, identity with the full sort, held rows, load, failures, uniformity, time."""

from __future__ import annotations

import time
from collections.abc import Callable
from typing import NamedTuple

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bandsample.functions import cuts, keys


def timed(make: Callable[[], DataFrame]) -> float:
    """Seconds to build and run a frame into a sink that keeps nothing."""
    began = time.perf_counter()
    make().write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def held_rows(df: DataFrame, k: int, n: int, ids: list, risk: float = cuts.RISK, seed: int = keys.SEED) -> DataFrame:
    """survivors, accepted, held, and held over the root of k, in one pass over the key."""
    low, high = cuts.lo(k, n, risk), cuts.hi(k, n, risk)
    u = F.col("u")
    seen = keys.portable(df, ids, seed).agg(F.count_if(u < high).alias("survivors"), F.count_if(u < low).alias("accepted"))
    held = F.col("survivors") - F.col("accepted")
    return seen.withColumns({"held": held, "per_root_k": held / F.sqrt(F.lit(float(k)))})


def survivors_by_seed(df: DataFrame, k: int, n: int, seeds: int, ids: list[str], risk: float = cuts.RISK) -> DataFrame:
    """survivors and accepted rows for every seed, from its portable keys: the two densities around k."""
    low, high = cuts.lo(k, n, risk), cuts.hi(k, n, risk)
    many = df.select(*ids).crossJoin(F.broadcast(df.sparkSession.range(seeds).withColumnRenamed("id", "seed")))
    text = F.concat_ws("|", *[F.col(c).cast("string") for c in ("seed", *ids)])
    u = F.conv(F.substring(F.md5(text.cast("binary")), 1, 13), 16, 10).cast("long") / F.lit(float(1 << 52))
    counts = many.select("seed", u.alias("u")).groupBy("seed").agg(F.count_if(F.col("u") < high).alias("survivors"), F.count_if(F.col("u") < low).alias("accepted"))
    return counts.withColumn("failed", (F.col("survivors") < k) | (F.col("accepted") > k))


class Stages(NamedTuple):
    input_records: int
    shuffle_records: int
    shuffle_bytes: int


def stages(spark: SparkSession, run: Callable[[], object]) -> Stages:
    """What the stages that `run` started read and gave to exchanges, from Spark's own metrics."""
    context = spark.sparkContext
    store, bus, jvm = context._jsc.sc().statusStore(), context._jsc.sc().listenerBus(), context._jvm

    def now() -> dict[tuple, tuple]:
        bus.waitUntilEmpty()
        none = jvm.java.util.ArrayList()
        found = store.stageList(none, False, False, context._gateway.new_array(jvm.double, 0), none)
        listed = [found.apply(i) for i in range(found.size())]
        return {(s.stageId(), s.attemptId()): (s.inputRecords(), s.shuffleWriteRecords(), s.shuffleWriteBytes()) for s in listed}

    before = now()
    run()
    new = [v for key, v in now().items() if key not in before]
    return Stages(*(sum(v[i] for v in new) for i in range(3)))


def same_rows(a: DataFrame, b: DataFrame) -> bool:
    """Whether two samples have the same rows, with their number of repeats."""
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def load_ratio(strata: DataFrame) -> DataFrame:
    """Largest over smallest stratum, in the data and among held rows."""
    ratio = lambda c: F.max(c) / F.min(F.when(F.col(c) > 0, F.col(c)))
    return strata.agg(ratio("n").alias("data_ratio"), ratio("w").alias("held_ratio"), F.sum("w").alias("held"))


def inclusion(df: DataFrame, k: int, seeds: int, ids: list) -> DataFrame:
    """How often each row is in a sample of k over many seeds."""
    from bandsample.operators.derive import replicates

    return replicates(df, k, list(range(seeds)), ids).groupBy(*ids).agg(F.count("*").alias("times"))


def subsets(df: DataFrame, k: int, seeds: int, ids: list) -> DataFrame:
    """How often each whole subset is the sample: all should come up alike."""
    from bandsample.operators.derive import replicates

    name = F.concat_ws(",", F.array_sort(F.collect_list(F.concat_ws("|", *ids))))
    return replicates(df, k, list(range(seeds)), ids).groupBy("replicate").agg(name.alias("subset")).groupBy("subset").agg(F.count("*").alias("times"))


def chi_square(times: list[int], cells: int) -> float:
    """Distance of counts from an even spread over `cells` cells."""
    even = sum(times) / cells
    return sum((t - even) ** 2 / even for t in times) + (cells - len(times)) * even
