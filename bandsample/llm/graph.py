"""Connected components: in one task of a few edges, or by iterated joins for lists that fit no machine."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bandsample.llm.common import BROADCAST_BYTES, Staged, by_batches, keyed_join, tidy

ROW_BYTES = 32
#: Edges that one task takes, at some hundred bytes each.
FEW_EDGES = 1_000_000


def _by_node(edges: DataFrame, table: DataFrame, n: int) -> DataFrame:
    """Edges with the row of their node u; `table` has u, m and n_of_key, of n rows at most."""
    if n * ROW_BYTES <= BROADCAST_BYTES:
        return edges.join(F.broadcast(table.drop("n_of_key")), "u")
    table = Staged(table, "nodes").df
    return keyed_join(edges, table, ["u"], table.count(), ROW_BYTES, n)


def smallest_linked(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(nodes, smallest node of the component of each)."""
    nodes, index = np.unique(np.concatenate([u, v]), return_inverse=True)
    a, b = index[: len(u)], index[len(u) :]
    root = np.arange(len(nodes))
    while True:
        low = np.minimum(root[a], root[b])
        if (root[a] == root[b]).all():
            return nodes, nodes[root]
        np.minimum.at(root, root[a], low)
        np.minimum.at(root, root[b], low)
        while (root[root] != root).any():
            root = root[root]


def _in_one_task(batches):
    edges = [(b.column("u").to_numpy(), b.column("v").to_numpy()) for b in batches]
    if edges:
        nodes, roots = smallest_linked(*(np.concatenate(x) for x in zip(*edges)))
        edges.clear()
        yield pa.RecordBatch.from_arrays([pa.array(nodes), pa.array(roots)], names=["node", "root"])
    tidy()


def components(edges: DataFrame) -> DataFrame:
    """(node, root): root is the smallest node of the component; nodes are longs.

    `edges` has columns a and b in any order, repeated or not. Up to FEW_EDGES different ones
    are one task's. Beyond, each round links every node's larger neighbours to its smallest
    one, then its smaller neighbours likewise, until the edges are stars around the roots and a
    round changes nothing. A hub's edges meet only in sums and in joins whose other side has
    one row for a node, the hub's by broadcast. Each round ends in a written table.
    """
    now = Staged(edges.filter("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), "edges")
    n, mark = now.df.count(), None
    if n <= FEW_EDGES:
        return by_batches(now.df.coalesce(1), _in_one_task, "node long, root long")
    smallest = lambda df: df.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("n_of_key"))
    while n:
        both = now.df.select("u", "v").unionByName(now.df.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = smallest(both).withColumn("m", F.least("u", "m"))
        large = _by_node(both.filter("v > u"), low, 2 * n).select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v").distinct()
        if 2 * n * ROW_BYTES > BROADCAST_BYTES:
            large = Staged(large, "large").df
        least = smallest(large)
        small = _by_node(large, least, n).select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v").unionByName(least.select("u", F.col("m").alias("v")))
        after = Staged(small.distinct(), "edges")
        now.drop()
        now = after
        seen = now.df.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if tuple(seen) == mark:
            break
        n, mark = seen[0], tuple(seen)
    stars = now.df
    return stars.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(stars.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())
