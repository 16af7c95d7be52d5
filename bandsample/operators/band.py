"""The band sampler: an exact simple random sample whose rows almost all decide for themselves.

Each row's key is compared with two cuts. Below `lo` it is in, at or above `hi` it is out, and
only the band between, about 9 sqrt(k) rows, is ordered to fill the sample up to k. The result
is that of ordering all rows by key. If a cut was wrong (chance at most 2 * risk, seen from
the counts), the same keys are used to repair the sample, so the result still is.
"""

from __future__ import annotations

from decimal import Decimal
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from bandsample.functions import cuts, keys
from bandsample.operators import sizes
from bandsample.operators.select import Cut, k_smallest, kth_key, taken
from bandsample.sources import io


#: Held keys that are sorted as one list; beyond, by histogram (k of about 2e11).
HELD = 4_000_000


class Counts(NamedTuple):
    accepted: int
    held: int
    rejected: int


def _finish(df: DataFrame, sealed: keys.Sealed, keep: tuple[str, ...]) -> DataFrame:
    clash = set(keep) & set(sealed.names)
    if clash:
        raise ValueError(f"columns {sorted(clash)} are there already; rename them or do not keep the key's")
    return df.select(*sealed.back(), *keep)


def count_gates(keyed: DataFrame, low: float, high: float, n: int | None = None) -> Counts:
    """Rows by gate, in one pass over the key's columns."""
    u = F.col("u")
    below = keyed.filter(u < high).agg(F.count("*").alias("y"), F.count_if(u < low).alias("l")).first()
    return Counts(below["l"], below["y"] - below["l"], (n if n is not None else keyed.count()) - below["y"])


class Border(NamedTuple):
    """Where rank k ends: at `cut`, or at the accept cut itself if that takes exactly k rows."""

    low: float
    cut: Cut | None
    counts: Counts
    failed: bool

    def inside(self) -> Column:
        if self.cut is None:
            return F.col("u") < self.low
        u, tie = F.col("u"), F.col("tie")
        return (u < self.cut.u) | ((u == self.cut.u) & (tie <= F.lit(self.cut.tie)))


def find_borders(keyed: DataFrame, ks: list[int], n: int, risk: float = cuts.RISK) -> list[Border]:
    """The border of every rank k, 0 < k < n, from the key's columns alone.

    One pass counts the gates of all ranks and sorts the held keys of each, about 9 sqrt(k)
    numbers, of which only the one wanted leaves the cluster. Ranks that hold more than HELD
    keys and failed cuts go through the histogram of the keys.
    """
    u, sums, wanted = F.col("u"), [], []
    limits = [(cuts.lo(k, n, risk), cuts.hi(k, n, risk)) for k in ks]
    few = sum(cuts.expected("band", k=k, n=n, risk=risk)["held"] for k in ks) <= HELD
    for i, (low, high) in enumerate(limits):
        sums += [F.count_if(u < low).alias(f"l{i}"), F.count_if(u < high).alias(f"y{i}")]
        if few:
            sums.append(F.array_sort(F.collect_list(F.when((u >= low) & (u < high), F.struct("u", "tie")))).alias(f"held{i}"))
    near = keyed.select("u", "tie").filter(u < max(high for _, high in limits)).agg(*sums)
    for i, k in enumerate(ks):
        wanted += [f"l{i}", f"y{i}"]
        if few:
            near = near.withColumn(f"at{i}", F.expr(f"if({k} > l{i}, get(held{i}, cast({k} - l{i} - 1 as int)), null)"))
            near = near.withColumn(f"less{i}", F.expr(f"size(filter(held{i}, x -> x < at{i}))")).withColumn(f"same{i}", F.expr(f"size(filter(held{i}, x -> x = at{i}))"))
            wanted += [f"at{i}", f"less{i}", f"same{i}"]
    seen, out = near.select(*wanted).first(), []
    for i, (k, (low, high)) in enumerate(zip(ks, limits)):
        l, y = seen[f"l{i}"], seen[f"y{i}"]
        if l == k:
            cut = None
        elif l > k:
            cut = kth_key(keyed.filter(u < low), k)
        elif y < k:
            cut = kth_key(keyed.filter(u >= high), k - y)
        elif few:
            at = seen[f"at{i}"]
            cut = Cut(at["u"], at["tie"], k - l - seen[f"less{i}"], seen[f"same{i}"])
        else:
            cut = kth_key(keyed.filter((u >= low) & (u < high)), k - l)
        out.append(Border(low, cut, Counts(l, y - l, n - y), l > k or y < k))
    return out


def repair(keyed: DataFrame, k: int, low: float, high: float, counts: Counts) -> DataFrame | None:
    """The sample from the same keys when a cut failed; None if none did."""
    if counts.accepted > k:
        return k_smallest(keyed.filter(F.col("u") < low), k)
    missing = k - counts.accepted - counts.held
    if missing > 0:
        return keyed.filter(F.col("u") < high).unionByName(k_smallest(keyed.filter(F.col("u") >= high), missing))
    return None


def sample(
    df: DataFrame,
    k: int | None = None,
    p: float | str | Decimal | None = None,
    n: int | None = None,
    ids: list | None = None,
    risk: float = cuts.RISK,
    seed: int = keys.SEED,
    keyer: str = "portable",
    mode: str = "counted",
    rounding: str = "nearest",
    cap: bool = False,
    keep: tuple[str, ...] = (),
) -> DataFrame:
    """Exactly k (or round(p * n)) rows of df, all columns unchanged, whatever they are called.

    counted: one pass over the key columns finds the key of rank k among the held ones, then the
    sample is one filter on one scan; plan: one lazy query, the count joined in; staged: one
    pass writes accepted and held rows to a folder, and only held rows are read back to be
    ordered. `keep` adds `u`, `tie` or `gate` to the result.
    """
    n = sizes.count(df) if n is None else n
    k = sizes.target(n, k, p, rounding, cap)
    sealed = keys.seal(df, ids, seed, keyer)
    keyed = sealed.df
    if k == 0 or k == n:
        all_or_none = keyed.withColumn("gate", F.lit("accept"))
        return _finish(all_or_none if k else all_or_none.limit(0), sealed, keep)
    low, high = cuts.lo(k, n, risk), cuts.hi(k, n, risk)
    if mode == "staged":
        return _staged(sealed, k, low, high, keep)
    if mode == "plan":
        return _finish(_planned(keyed, k, low, high), sealed, keep)
    (border,) = find_borders(keyed, [k], n, risk)
    whole = keyed.filter(F.col("u") < low) if border.cut is None else taken(keyed, border.cut)
    gate = F.lit("repair") if border.failed else F.when(F.col("u") < low, "accept").otherwise("hold")
    return _finish(whole.withColumn("gate", gate), sealed, keep)


def _planned(keyed: DataFrame, k: int, low: float, high: float) -> DataFrame:
    """The sample as one lazy query, gate and all."""
    u, rank = F.col("u"), F.row_number().over(Window.orderBy("u", "tie"))
    gated = keyed.filter(u < high)
    taken_ = F.broadcast(gated.agg(F.count_if(u < low).alias("l"), F.count("*").alias("y")))
    # if a cut failed, all rows below it or the rejected ones are ranked; else none of them are
    failed = keyed.crossJoin(taken_).filter(((u < low) & (F.col("l") > k)) | ((u >= high) & (F.col("y") < k)))
    fixed = failed.withColumn("rank", rank).filter(F.col("rank") <= F.when(F.col("l") > k, k).otherwise(F.lit(k) - F.col("y")))
    fill = gated.filter(u >= low).withColumn("rank", rank).crossJoin(taken_).filter(F.col("rank") <= F.lit(k) - F.col("l"))
    accepted = gated.filter(u < low).crossJoin(taken_).filter(F.col("l") <= k)
    parts = ((accepted, "accept"), (fill.drop("rank"), "hold"), (fixed.drop("rank"), "repair"))
    one, two, three = (part.withColumn("gate", F.lit(gate)) for part, gate in parts)
    return one.unionByName(two).unionByName(three)


def _staged(sealed: keys.Sealed, k: int, low: float, high: float, keep: tuple[str, ...]) -> DataFrame:
    keyed = sealed.df
    spark, schema = keyed.sparkSession, keyed.schema
    path = io.fresh_path(spark, "gates")
    io.staged(keyed.filter(F.col("u") < high).withColumn("gate", cuts.gate(F.col("u"), low, high)), path)
    written = {p.rsplit("gate=", 1)[1].split("/")[0] for p in io.list_files(spark, path) if "gate=" in p}
    part = lambda g: spark.read.schema(schema).parquet(f"{path}/gate={g}") if g in written else spark.createDataFrame([], schema)
    accepted, held = part("accept"), part("hold")
    seen = Counts(accepted.count(), held.count(), 0)  # from the footers of what was committed
    fixed = repair(keyed, k, low, high, seen)
    if fixed is not None:
        return _finish(fixed.withColumn("gate", F.lit("repair")), sealed, keep)
    fill = k_smallest(held, k - seen.accepted)
    return _finish(accepted.withColumn("gate", F.lit("accept")).unionByName(fill.withColumn("gate", F.lit("hold"))), sealed, keep)


def routed(df: DataFrame, path: str, files: int, k: int | None = None, p: float | None = None, ids: list | None = None, **more) -> str:
    """Write the sample as exactly `files` files of about equal size."""
    whole = sample(df, k, p, ids=ids, keep=("u", "tie", "gate"), **more)
    return io.write_routed(whole.filter("gate <> 'hold'").drop("gate"), whole.filter("gate = 'hold'").drop("gate"), path, files)


def sample_skip(df: DataFrame, k: int, n: int | None = None, risk: float = cuts.RISK, seed: int = keys.SEED) -> DataFrame:
    """As `sample`, but rejected rows draw nothing: gaps between survivors are geometric.

    Keys depend on the place of rows, so the survivors are written before they are counted;
    a run whose cuts failed is drawn again from the next seed, which no row can influence
    because all rows' keys are independent of the data.
    """
    n = sizes.count(df) if n is None else n
    k = sizes.target(n, k)
    if k in (0, n):
        return df if k else df.limit(0)
    low, high = cuts.lo(k, n, risk), cuts.hi(k, n, risk)
    inner = df.toDF(*[f"_{i}" for i in range(len(df.columns))])
    schema = ", ".join(f"{c} {t}" for c, t in inner.dtypes) + ", u double, tie long"
    names = [*inner.columns, "u", "tie"]

    def run(batches):
        from pyspark import TaskContext

        rng = np.random.default_rng([seed, TaskContext.get().partitionId()])
        wait = int(rng.geometric(high)) if high < 1 else 1
        for batch in batches:
            at = []
            while wait <= batch.num_rows:
                at.append(wait - 1)
                wait += int(rng.geometric(high)) if high < 1 else 1
            wait -= batch.num_rows
            rows = batch.take(pa.array(at, pa.int64()))
            u = rng.random(len(at)) * high
            yield pa.RecordBatch.from_arrays([*rows.columns, pa.array(u, pa.float64()), pa.array(rng.integers(0, 1 << 62, len(at)), pa.int64())], names=names)

    survivors = io.write_once(inner.mapInArrow(run, schema), "skip")
    accepted = survivors.filter(F.col("u") < low).count()
    if accepted > k or survivors.count() < k:
        return sample_skip(df, k, n, risk, seed + 1)
    fill = k_smallest(survivors.filter(F.col("u") >= low), k - accepted)
    return survivors.filter(F.col("u") < low).unionByName(fill).drop("u", "tie").toDF(*df.columns)
