"""Samplers over streams, by micro-batch.

Each epoch draws keys, passes its rows in one read through the cuts for the count so far (earlier
epochs and its task, a lower bound of the final count) and overwrites its own folder, so an epoch
that runs again replaces its files. State is one small table per epoch. A snapshot at any epoch
is a sample of all rows up to it: what was accepted, filled up from what was held.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StringType, StructField, StructType

from bandsample.functions import cuts, keys
from bandsample.operators import sizes, strata
from bandsample.operators.online import final_cuts, local_position
from bandsample.operators.select import k_smallest
from bandsample.sources import io


def _epochs(spark: SparkSession, path: str) -> list[int]:
    return sorted({int(f.rsplit("epoch=", 1)[1].split("/")[0]) for f in io.list_files(spark, path) if "epoch=" in f})


def _read(spark: SparkSession, path: str, epochs: list[int]) -> DataFrame | None:
    return spark.read.option("basePath", path).parquet(*[f"{path}/epoch={e}" for e in epochs]) if epochs else None


def _exists(spark: SparkSession, path: str) -> bool:
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(p)


def _before(spark: SparkSession, path: str, epoch: int | None) -> list[int]:
    if not _exists(spark, f"{path}/state"):
        return []
    return [e for e in _epochs(spark, f"{path}/state") if epoch is None or e < epoch]


def commit(batch: DataFrame, path: str, epoch: int) -> None:
    """Write an epoch's rows in place of any earlier try of it."""
    batch.write.mode("overwrite").parquet(f"{path}/epoch={epoch}")


def drain(src: DataFrame, on_epoch, path: str) -> None:
    """Run a stream over all that is there, an epoch for each trigger."""
    src.writeStream.foreachBatch(on_epoch).option("checkpointLocation", f"{path}/checkpoint").trigger(availableNow=True).start().awaitTermination()


def _state(spark: SparkSession, path: str, epoch: int) -> tuple[int, int]:
    """(epochs before, rows of all of them)."""
    done = _before(spark, path, epoch)
    return len(done), _read(spark, f"{path}/state", done[-1:]).first()["n"] if done else 0


def _one_pass(batch: DataFrame, path: str, epoch: int, ids: list, seed: int, gate) -> None:
    """Pass an epoch's rows, counted as they pass: `seen` is all earlier epochs plus the task so far.

    `gate` adds the column `gate` and drops rejected rows. The batch is read once.
    """
    spark, (_, n) = batch.sparkSession, _state(batch.sparkSession, path, epoch)
    rows = Observation()
    given = keys.portable(batch, ids, seed).observe(rows, F.count(F.lit(1)).alias("rows"))
    commit(gate(local_position(given, "seen", n)).drop("seen"), f"{path}/rows", epoch)
    commit(spark.createDataFrame([(n + rows.get["rows"],)], "n long"), f"{path}/state", epoch)


def rate_epoch(path: str, p: float, ids: list, risk: float = cuts.RISK, seed: int = keys.SEED):
    """The epoch function of the rate-online sampler."""
    seen = F.col("seen").cast("double")
    rate_hi, rate_lo = cuts.rate_with_slack(F.lit(float(p)), seen)
    high, low = cuts.hi_rate(rate_hi, seen, risk), cuts.lo_rate(rate_lo, seen, risk)

    def on_epoch(batch: DataFrame, epoch: int) -> None:
        _one_pass(batch, path, epoch, ids, seed, lambda rows: rows.withColumn("gate", cuts.gate(F.col("u"), low, high)).filter("gate <> 'reject'"))

    return on_epoch


def by_rate(src: DataFrame, p: float, ids: list, path: str, risk: float = cuts.RISK, seed: int = keys.SEED) -> None:
    drain(src, rate_epoch(path, p, ids, risk, seed), path)


def by_size(src: DataFrame, k: int, ids: list, path: str, risk: float = cuts.RISK, seed: int = keys.SEED) -> None:
    """Only k is known: rows are held or rejected."""
    high = cuts.hi_size(F.lit(float(max(k, 1))), F.col("seen").cast("double"), risk)

    def on_epoch(batch: DataFrame, epoch: int) -> None:
        _one_pass(batch, path, epoch, ids, seed, lambda rows: rows.filter(F.col("u") < high).withColumn("gate", F.lit("hold")))

    drain(src, on_epoch, path)


def compact(spark: SparkSession, path: str, k: int, risk: float = cuts.RISK) -> DataFrame:
    """Held rows of all epochs after the current cuts, which only close in; written as epochs' rows in place.

    The rows of all epochs so far become those of the last one; the folders before it are
    emptied after it is written, and an epoch that runs again finds its own folder whole.
    """
    done = _before(spark, path, None)
    n = _read(spark, f"{path}/state", done[-1:]).first()["n"]
    epochs = _epochs(spark, f"{path}/rows")
    held = _read(spark, f"{path}/rows", epochs)
    if k < n:
        held = held.filter(F.col("u") < cuts.hi_size(float(k), n, risk))
    kept = io.write_once(held.drop("epoch"), "compact")
    commit(kept, f"{path}/rows", epochs[-1])
    for e in epochs[:-1]:
        io.delete(spark, f"{path}/rows/epoch={e}")
    return kept


def snapshot(spark: SparkSession, path: str, p: float | None = None, k: int | None = None, epoch: int | None = None, risk: float = cuts.RISK, source: DataFrame | None = None, ids: list | None = None, seed: int = keys.SEED) -> DataFrame:
    """The sample of all rows of the epochs up to `epoch` (all if None).

    If a cut failed (chance at most 2 * risk) the sample is taken again from `source`, the stored
    input of these epochs, by the same keys; without a source that is an error.
    """
    done = [e for e in _before(spark, path, None) if epoch is None or e <= epoch]
    n = _read(spark, f"{path}/state", done[-1:]).first()["n"]
    goal = sizes.target(n, min(k, n) if k is not None else None, p)
    rows = _read(spark, f"{path}/rows", [e for e in _epochs(spark, f"{path}/rows") if e in done])
    taken, held = rows.filter("gate = 'accept'"), rows.filter("gate = 'hold'")
    low, high = final_cuts(goal, n, risk)
    seen = rows.agg(F.count_if(F.col("gate") == "accept").alias("l"), F.count_if(F.col("u") < low).alias("z"), F.count_if(F.col("u") < high).alias("y")).first()
    l = seen["l"]
    if seen["z"] > goal or seen["y"] < goal or l > goal:
        if source is None:
            raise RuntimeError("the cuts failed (chance 2 * risk); give the stored input as source")
        return k_smallest(keys.portable(source, ids, seed), goal).drop("u", "tie")
    whole = taken.unionByName(k_smallest(held, goal - l)) if goal > l else taken
    return whole.drop("u", "tie", "gate", "epoch")


def by_rate_strata(src: DataFrame, p: float, by: list[str], ids: list, path: str, risk: float = cuts.RISK, seed: int = keys.SEED) -> None:
    """Every stratum has its own count and cuts; strata may appear at any time."""

    def on_epoch(batch: DataFrame, epoch: int) -> None:
        spark = batch.sparkSession
        done = _before(spark, path, epoch)
        here = batch.groupBy(*by).agg(F.count("*").alias("n"))
        if done:
            here = _read(spark, f"{path}/state", done[-1:]).select(*by, "n").unionByName(here).groupBy(*by).agg(F.sum("n").alias("n"))
        commit(here, f"{path}/state", epoch)
        now = spark.read.parquet(f"{path}/state/epoch={epoch}")
        n = F.col("n").cast("double")
        rate_hi, rate_lo = cuts.rate_with_slack(F.lit(float(p)), n)
        limits = now.select(*by, cuts.hi_rate(rate_hi, n, risk).alias("hi"), cuts.lo_rate(rate_lo, n, risk).alias("lo"))
        gated = strata.attach(keys.portable(batch, ids, seed), limits, by, now.count()).filter(F.col("u") < F.col("hi"))
        commit(gated.withColumn("accepted", F.col("u") < F.col("lo")).drop("hi", "lo"), f"{path}/rows", epoch)

    drain(src, on_epoch, path)


def snapshot_strata(spark: SparkSession, path: str, p: float, by: list[str], columns: list[str]) -> DataFrame:
    done = _before(spark, path, None)
    goal = sizes.allocate(_read(spark, f"{path}/state", done[-1:]).select(*by, "n"), by, p=p).select(*by, "n", "k_i")
    rows = _read(spark, f"{path}/rows", _epochs(spark, f"{path}/rows"))
    run = strata.finish(rows, rows, goal, by, columns, goal.count())
    if run.repaired:
        raise RuntimeError("the cuts failed (chance 2 * risk); sample the stored input again with the same seed")
    return run.sample


def timed(src: DataFrame, ts: str, lateness: str) -> DataFrame:
    """Event time as a timestamp with a watermark (timestamps without zone cannot carry one)."""
    return src.withColumn(ts, F.col(ts).cast("timestamp")).withWatermark(ts, lateness)


def windowed(src: DataFrame, ts: str, size: str, p: float, ids: list, path: str, slide: str | None = None) -> None:
    """Windows of event time as strata: tumbling, or sliding with `slide`."""
    spans = F.window(F.col(ts).cast("timestamp"), size, slide) if slide else F.window(F.col(ts).cast("timestamp"), size)
    marked = src.withColumn("window_start", spans["start"])
    by_rate_strata(marked, p, ["window_start"], [*ids, F.col("window_start").cast("string")] if slide else ids, path)


def sessions(src: DataFrame, ts: str, user: str, gap: str, lateness: str) -> DataFrame:
    """Sessions of a stream: a user's events with no gap of this length between them; start, end and rows."""
    spans = F.session_window(ts, gap)
    return timed(src, ts, lateness).groupBy(spans.alias("span"), user).agg(F.count("*").alias("rows"), F.max(ts).alias("last"))


def session_numbers(df: DataFrame, ts: str, user: str, gap_seconds: int) -> DataFrame:
    """Session numbers of a stored user's events: a new one after a gap. A stratum column for samplers."""
    from pyspark.sql.window import Window

    w = Window.partitionBy(user).orderBy(ts, *[c for c in df.columns if c.endswith("_id") and c != user])
    gap = F.unix_timestamp(F.col(ts).cast("timestamp")) - F.unix_timestamp(F.lag(ts).over(w).cast("timestamp"))
    start = F.coalesce(gap > gap_seconds, F.lit(True)).cast("int")
    return df.withColumn("session", F.sum(start).over(w.rowsBetween(Window.unboundedPreceding, 0)))


def late_counts(src: DataFrame, ts: str, lateness_seconds: int, path: str) -> None:
    """Counts, per epoch, rows older than the newest row of earlier epochs by over the lateness."""

    def on_epoch(batch: DataFrame, epoch: int) -> None:
        spark = batch.sparkSession
        done = _before(spark, path, epoch)
        high = _read(spark, f"{path}/state", done[-1:]).first()["high"] if done else None
        at = F.unix_timestamp(F.col(ts).cast("timestamp"))
        row = batch.agg(F.count("*").alias("n"), F.max(at).alias("high"), F.count_if(at < F.lit((high or 0) - lateness_seconds)).alias("late")).first()
        top = max(x for x in (high, row["high"], 0) if x is not None)
        commit(spark.createDataFrame([(row["n"], row["late"] if high else 0, top)], "n long, late long, high long"), f"{path}/state", epoch)

    drain(src, on_epoch, path)


def dedup(src: DataFrame, ts: str, key: str, lateness: str) -> DataFrame:
    return timed(src, ts, lateness).dropDuplicatesWithinWatermark([key])


def enrich(src: DataFrame, dim: DataFrame, on: str) -> DataFrame:
    """Stream with static table; the table is broadcast only if Spark's size estimate allows."""
    return src.join(dim, on)


def running(src: DataFrame, ts: str, size: str, lateness: str) -> DataFrame:
    return timed(src, ts, lateness).groupBy(F.window(ts, size)).agg(F.count("*").alias("rows"))


def keyed_counts(src: DataFrame, by: str, ids: list[str]) -> DataFrame:
    """Exact rank of every row in its stratum from keyed state. Shuffles all rows: for contrast."""
    import pandas as pd

    out = StructType([StructField(by, StringType()), *[StructField(i, LongType()) for i in ids], StructField("seen_here", LongType())])

    def count(key, frames, state):
        n = state.get[0] if state.exists else 0
        for f in frames:
            yield pd.DataFrame({by: f[by], **{i: f[i] for i in ids}, "seen_here": range(n + 1, n + len(f) + 1)})
            n += len(f)
        state.update((n,))

    return src.select(by, *ids).groupBy(by).applyInPandasWithState(count, out, "n long", "append", "NoTimeout")


def collect_stream(df: DataFrame, path: str, mode: str = "append") -> DataFrame:
    """Run a streaming frame over what is there and give its output as a table."""
    spark, out = df.sparkSession, f"{path}/out"

    def on_epoch(batch: DataFrame, epoch: int) -> None:
        commit(batch, out, 0 if mode == "complete" else epoch)

    df.writeStream.outputMode(mode).foreachBatch(on_epoch).option("checkpointLocation", f"{path}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    return spark.read.option("basePath", out).parquet(out).drop("epoch")


def as_files(df: DataFrame, path: str, order: str, files: int) -> str:
    """A table as files of rising `order`, written one after the other: input for replays."""
    spark, parts = df.sparkSession, io.fresh_path(df.sparkSession, "parts")
    df.repartitionByRange(files, order).sortWithinPartitions(order).write.parquet(parts)
    for name in io.list_files(spark, parts):
        spark.read.schema(df.schema).parquet(name).coalesce(1).write.mode("append").parquet(path)
    io.delete(spark, parts)
    return path


def as_epochs(df: DataFrame, path: str, epoch: Column, epochs: int) -> str:
    """A table as one file for each value 0, 1, ... of `epoch`, written in this order: replays whose epochs are known."""
    for e in range(epochs):
        df.filter(epoch == e).coalesce(1).write.mode("append").parquet(path)
    return path


def window_start(ts: str, size: str) -> Column:
    return F.window(F.col(ts).cast("timestamp"), size)["start"]
