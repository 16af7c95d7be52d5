"""The samplers to compare with: one row at a time, or all rows sorted."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from bandsample.functions import keys
from bandsample.operators import sizes
from bandsample.operators.select import k_smallest, k_smallest_by, top_k


def positions(df: DataFrame, order: list[str] | None = None, name: str = "position") -> DataFrame:
    """Dense 1-based positions: by the order given, else by task and place.

    In order: a global sort's tasks are counted and numbered on from each other, so no task
    holds the table.
    """
    placed = df.repartitionByRange(*order).sortWithinPartitions(*order) if order else df
    marked = placed.withColumn("_task", F.spark_partition_id()).withColumn("_own", F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1)) + 1)
    from bandsample.sources import io

    marked = io.write_once(marked, "positions")
    counts = marked.groupBy("_task").agg(F.count("*").alias("_n"))  # a row per task
    before = F.coalesce(F.sum("_n").over(Window.orderBy("_task").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    starts = counts.select("_task", before.alias("_base"))
    return marked.join(F.broadcast(starts), "_task").withColumn(name, F.col("_own") + F.col("_base")).drop("_task", "_own", "_base")


def virtual_draws(n: int, k: int, seed: int = keys.SEED) -> list[int]:
    """k distinct positions of 1..n, drawn one by one as from a shuffled list that is never made."""
    rng, moved, out = np.random.default_rng(seed), {}, []
    for left in range(n, n - k, -1):
        at = int(rng.integers(1, left + 1))
        out.append(moved.get(at, at))
        moved[at] = moved.pop(left, left)
    return out


def draw_by_draw(df: DataFrame, k: int, order: list[str], seed: int = keys.SEED) -> DataFrame:
    """Pick one remaining row at a time. k driver draws: for small k only, as the method is."""
    n = sizes.count(df)
    sizes.target(n, k)
    drawn = df.sparkSession.createDataFrame([(x,) for x in virtual_draws(n, k, seed)], "position long")
    return positions(df, order).join(F.broadcast(drawn), "position", "left_semi").drop("position")


def draw_and_remove(df: DataFrame, k: int, ids: list[str], seed: int = keys.SEED) -> DataFrame:
    """The literal form: k rounds, each takes the smallest new key of what remains and removes it."""
    left, taken = df, None
    for turn in range(k):
        one = keys.portable(left, ids, seed + turn).orderBy("u", "tie").limit(1).drop("u", "tie")
        one = df.sparkSession.createDataFrame(one.collect(), df.schema)  # one row
        taken = one if taken is None else taken.unionByName(one)
        left = left.join(F.broadcast(one.select(*ids)), ids, "left_anti")
    return df.limit(0) if taken is None else taken


def sequential_select(df: DataFrame, k: int, order: list[str], ids: list, n: int | None = None, seed: int = keys.SEED, keyer: str = "portable") -> DataFrame:
    """Row by row in order: take with chance (still needed) / (still to come). One task.

    Inherently sequential: each decision changes all later ones.
    """
    n = sizes.count(df) if n is None else n
    sizes.target(n, k)
    keyed = keys.draw(df, ids, seed, keyer)
    columns = df.columns

    def run(batches):
        taken, passed = 0, 0
        for batch in batches:
            # still needed only falls, so rows at or above it when the batch begins are out
            x = batch.column(batch.schema.names.index("u")).to_numpy() * (n - passed - np.arange(batch.num_rows))
            near = np.flatnonzero(x < k - taken)
            keep = np.zeros(batch.num_rows, bool)
            for i, y in zip(near.tolist(), x[near].tolist()):
                if y < k - taken:
                    taken += 1
                    keep[i] = True
            passed += batch.num_rows
            yield batch.select(columns).filter(pa.array(keep))

    return keyed.repartition(1).sortWithinPartitions(*order).mapInArrow(run, df.schema)


def sequential_skip(df: DataFrame, k: int, order: list[str], n: int | None = None, seed: int = keys.SEED) -> DataFrame:
    """As sequential_select, but the gap to the next taken row is drawn at once."""
    n = sizes.count(df) if n is None else n
    sizes.target(n, k)
    columns = df.columns

    def gaps():
        rng, left, need, at = np.random.default_rng(seed), n, k, 0
        while need:
            u, gap, quot = rng.random(), 0, (left - need) / left
            while quot > u:
                gap += 1
                quot *= (left - need - gap) / (left - gap)
            at += gap
            yield at
            at, left, need = at + 1, left - gap - 1, need - 1

    def run(batches):
        coming, base = gaps(), 0
        nxt = next(coming, None)
        for batch in batches:
            rows = []
            while nxt is not None and nxt < base + batch.num_rows:
                rows.append(nxt - base)
                nxt = next(coming, None)
            base += batch.num_rows
            yield batch.select(columns).take(pa.array(rows, pa.int64()))

    return df.repartition(1).sortWithinPartitions(*order).mapInArrow(run, df.schema)


def reservoir_one_task(df: DataFrame, k: int, order: list[str], ids: list, seed: int = keys.SEED, keyer: str = "portable") -> DataFrame:
    """A reservoir of k slots in one task: row j > k replaces slot floor(u j) when that is below k."""
    keyed, columns = keys.draw(df, ids, seed, keyer), df.columns

    def run(batches):
        # aimed: rows that went to a slot, in pieces; at: which of them each slot has, later rows having higher numbers
        aimed, at, total, seen = [], np.full(k, -1, np.int64), 0, 0

        def alive():
            has = np.zeros(total, bool)
            has[at[: min(seen, k)]] = True
            ends = np.cumsum([p.num_rows for p in aimed])
            return has, [p.filter(pa.array(has[e - p.num_rows : e])) for p, e in zip(aimed, ends.tolist())]

        for batch in batches if k else ():
            j = np.arange(seen + 1, seen + batch.num_rows + 1)
            slot = np.where(j <= k, j - 1, (batch.column(batch.schema.names.index("u")).to_numpy() * j).astype(np.int64))
            hits = np.flatnonzero(slot < k)
            np.maximum.at(at, slot[hits], np.arange(total, total + len(hits)))
            aimed.append(batch.select(columns).take(pa.array(hits)))
            total, seen = total + len(hits), seen + batch.num_rows
            if total > min(seen, k) * 1.5 + 65536:  # rows that were replaced go
                has, aimed = alive()
                at[: min(seen, k)] = (np.cumsum(has) - 1)[at[: min(seen, k)]]
                aimed, total = [p for p in aimed if p.num_rows], min(seen, k)
        yield from alive()[1]

    return keyed.repartition(1).sortWithinPartitions(*order).mapInArrow(run, df.schema)


def reservoir(df: DataFrame, k: int, order: list[str], ids: list, seed: int = keys.SEED) -> DataFrame:
    """The same final reservoir without a loop: the last row aimed at each slot stays.

    With dense positions, row j aims at slot j (j <= k) or floor(u j) + 1 (if at most k), so one
    aggregate by slot replaces the sequential pass.
    """
    placed = positions(keys.portable(df, ids, seed), order)
    j = F.col("position")
    slot = F.when(j <= k, j).otherwise(F.floor(F.col("u") * j) + 1)
    aimed = placed.withColumn("slot", slot).filter(F.col("slot") <= k)
    last = aimed.groupBy("slot").agg(F.max_by(F.struct(*df.columns), "position").alias("row"))
    return last.select("row.*")


def full_sort(df: DataFrame, k: int | None = None, ids: list | None = None, p: float | None = None, seed: int = keys.SEED, keyer: str = "portable", plan: str = "topk") -> DataFrame:
    """All rows ordered by key, the first k kept. naive: a total sort that moves every row."""
    n = sizes.count(df)
    k = sizes.target(n, k, p)
    keyed = keys.draw(df, ids, seed, keyer)
    if plan == "topk":
        return top_k(keyed, k).select(*df.columns)
    if plan == "select":
        return k_smallest(keyed, k, heap=0).select(*df.columns)
    return positions(keyed, ["u", "tie"]).filter(F.col("position") <= k).select(*df.columns)


def full_sort_strata(df: DataFrame, by: list[str], k_i, ids: list, seed: int = keys.SEED) -> DataFrame:
    """All rows ranked inside their strata: what the stratified samplers must equal."""
    return k_smallest_by(keys.portable(df, ids, seed), by, k_i).select(*df.columns)


def bernoulli(df: DataFrame, p: float, seed: int = keys.SEED) -> DataFrame:
    """Spark's sampler: each row by itself, so the size is right only on average."""
    return df.sample(False, p, seed)


def bernoulli_keyed(df: DataFrame, p: float, ids: list, seed: int = keys.SEED, keyer: str = "portable") -> DataFrame:
    """As `bernoulli`, by draw keys: nested for rising p, and the same in any engine."""
    sealed = keys.seal(df, ids, seed, keyer)
    return sealed.df.filter(F.col("u") < p).select(*sealed.back())


def take_sample(df: DataFrame, k: int, seed: int = keys.SEED) -> DataFrame:
    """Spark's exact-size sampler: it brings the sample to the driver, so for small k only."""
    return df.sparkSession.createDataFrame(df.rdd.takeSample(False, k, seed), df.schema)


def bernoulli_by(df: DataFrame, by: str, rates: dict, seed: int = keys.SEED) -> DataFrame:
    return df.sampleBy(by, rates, seed)
