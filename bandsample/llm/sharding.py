"""Sharding by balanced label propagation.

Documents start in shards by the dense rank of a hash, so counts are at most one apart. Then, in
rounds, linked documents take the label that most of their neighbours have, under quotas that
keep the counts as they are, until a round moves nothing.

`shards` is for links that form groups, here of equal text. A group's documents all see the same
labels, so groups move whole, largest first, into places of documents that move too or have no
links; a group whose label is full takes that of the emptiest shard, and if none has room for
it, groups of other sizes change shards to make room. Groups are split only if they are larger
than a shard or no such change makes room for them, and never more groups than there are
shards. Documents without links fill what is left, so the law `rows` (counts at most one apart)
holds exactly. Labels are counted per (group, shard), never as pairs, and places per group size;
ranks are taken inside hash buckets with offsets, so a group that holds a third of all rows is
never in one task.

`propagate` is for any table of links: votes are counted by joining links with labels, and as
many documents go from shard i to j as come from j to i, those of most gain first.

Defined cases: a null text is the empty text and linked to other empty texts; repeated rows are
linked documents like any others; fewer documents than shards leave shards empty; an empty table
gives an empty result; other columns are not read.
"""

from __future__ import annotations

from bisect import bisect_left
from functools import reduce
from typing import NamedTuple

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from bandsample.llm.common import Staged, kept, keyed_join, maybe_broadcast, parquet, scope

SHARDS = 40
RANK_BUCKETS = 8192


def dense_position(df: DataFrame, name: str, key: str, ties: list[str], within: str | None = None, buckets: int = RANK_BUCKETS, kinds: int = 1) -> DataFrame:
    """Adds 0-based gapless positions in the order of the long `key` (of each `within`, of `kinds` values at most).

    Ranks are taken inside buckets of the key's upper bits and shifted by the counts of the
    buckets before; only those counts are in one place.
    """
    group = [within] if within else []
    df = df.withColumn("_bucket", F.floor(F.pmod(F.shiftrightunsigned(key, 20), F.lit(1 << 44)) / F.lit((1 << 44) // buckets)).cast("int"))
    counts = df.groupBy(*group, "_bucket").agg(F.count("*").alias("_n"))
    before = F.sum("_n").over(Window.partitionBy(*group).orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1))
    starts = counts.select(*group, "_bucket", F.coalesce(before, F.lit(0)).alias("_start"))
    order = [F.shiftrightunsigned(key, 20), F.col(key), *ties]
    rank = F.row_number().over(Window.partitionBy(*group, "_bucket").orderBy(*order))
    return df.withColumn("_rank", rank).join(maybe_broadcast(starts, kinds * buckets, 24), [*group, "_bucket"]).withColumn(name, F.col("_start") + F.col("_rank") - 1).drop(
        "_bucket",
        "_rank",
        "_start",
    )


def pick_by_bounds(position: Column, sizes: list[tuple[int, int]]) -> Column:
    """The label whose range holds `position`, for labels with these numbers of places in a row."""
    upto, ends = 0, []
    for _, n in sizes:
        upto += n
        ends.append(upto)
    passed = sum(((position >= e).cast("int") for e in ends), F.lit(0))
    return F.element_at(F.array(*[F.lit(label) for label, _ in sizes]), passed + 1)


def homes(seen: DataFrame) -> DataFrame:
    """g1, g2, copies and home of every group, from its rows (n) by shard: home is the shard that most of them are in."""
    most = F.max(F.struct("n", F.xxhash64("g1", "g2", "shard"), "shard"))["shard"]
    return seen.groupBy("g1", "g2").agg(F.sum("n").alias("copies"), most.alias("home"))


class Plan(NamedTuple):
    whole: dict[tuple[int, int], list[tuple[int, int]]]  # of each (copies, home): (label, groups) in a row
    split: list[list[tuple[int, int]]]  # (shard, places) of the groups labelled -1, -2, ...
    room: dict[int, int]  # places left


def plan(classes: dict[tuple[int, int], int], capacity: dict[int, int]) -> Plan:
    """Where the groups of each (copies, home) go, largest first.

    A group stays at home if it fits, or else moves whole to the emptiest shard. If no shard
    has that many places, groups of other sizes change shards until one has. Where that fails
    too the group is split over the emptiest shards, which fills one at least for good, so no
    more groups are split than there are shards. Works on numbers of groups, not on groups.
    """
    room = dict(capacity)
    held: dict[int, dict[int, dict[int, int]]] = {s: {} for s in room}  # groups by shard, copies and home
    split, labels = [], {c: [] for c in classes}
    emptiest = lambda: sorted((s for s in room if room[s]), key=lambda s: (-room[s], s))

    def put(copies: int, home: int, shard: int, n: int) -> None:
        by_home = held[shard].setdefault(copies, {})
        by_home[home] = by_home.get(home, 0) + n
        room[shard] -= n * copies
        if not by_home[home]:
            del by_home[home]
        if not by_home:
            del held[shard][copies]

    def take(copies: int, home: int, shard: int, most: int) -> int:
        n = min(most, room[shard] // copies)
        if n:
            put(copies, home, shard, n)
        return most - n

    def swap(shard: int, other: int, most: int) -> bool:
        """Up to `most` places of another shard come here: a group goes there, a smaller one or none comes back."""
        sizes, best = [0, *sorted(held[other])], None
        for x in held[shard]:
            y = sizes[bisect_left(sizes, x - most)] if sizes[-1] >= x - most else x
            if x > y and (best is None or x - y > best[0] - best[1]):
                best = x, y
        for copies, a, b in ((best[0], shard, other), (best[1], other, shard)) if best else ():
            if copies:
                home = min(held[a][copies])
                put(copies, home, a, -1)
                put(copies, home, b, 1)
        return best is not None

    def gathered(copies: int) -> int | None:
        """A shard with room for `copies`, after swaps with the others if need be."""
        for shard in emptiest():
            for other in emptiest():
                while other != shard and room[other] and room[shard] < copies:
                    if not swap(shard, other, min(room[other], copies - room[shard])):
                        break
            if room[shard] >= copies:
                return shard
        return None

    by_size: dict[int, list[tuple[int, int]]] = {}
    for (copies, home), groups in sorted(classes.items()):
        by_size.setdefault(copies, []).append((home, groups))
    for copies in sorted(by_size, reverse=True):
        left = [(home, take(copies, home, home, groups)) for home, groups in by_size[copies]]
        for home, groups in left:
            for shard in emptiest() if groups else []:
                groups = take(copies, home, shard, groups)
            for _ in range(groups):
                shard = gathered(copies) if copies <= max(capacity.values()) else None
                if shard is not None:
                    take(copies, home, shard, 1)
                    continue
                parts, rest = [], copies
                for shard in emptiest():
                    n = min(rest, room[shard])
                    if n:
                        parts.append((shard, n))
                        room[shard] -= n
                        rest -= n
                split.append(parts)
                labels[copies, home].append((-len(split), 1))
    for shard, sizes in held.items():
        for copies, by_home in sizes.items():
            for home, n in by_home.items():
                labels[copies, home].append((shard, n))
    return Plan(labels, split, room)


def labelled(groups: DataFrame, whole: dict[tuple[int, int], list[tuple[int, int]]], n: int, split: int = 0) -> DataFrame:
    """g1, g2, copies, label of every group: the groups of a class take its labels in the order of a hash.

    Labels of split groups count on from the `split` of earlier rounds.
    """
    rows = []
    for (copies, home), labels in whole.items():
        ends = [int(e) for e in np.cumsum([m for _, m in labels])]
        rows.append((copies * n + home, ends, [label if label >= 0 else label - split for label, _ in labels]))
    table = groups.sparkSession.createDataFrame(rows, "class long, ends array<long>, labels array<int>")
    placed = dense_position(groups.withColumn("class", F.col("copies") * n + F.col("home")), "position", "g1", ["g2"], within="class", buckets=64, kinds=len(rows))
    passed = F.size(F.filter("ends", lambda e: e <= F.col("position")))
    return placed.join(maybe_broadcast(table, sum(len(r[1]) for r in rows), 40), "class").select("g1", "g2", "copies", F.element_at("labels", passed + 1).alias("label"))


def shards(docs: DataFrame, n: int = SHARDS) -> DataFrame:
    """doc_id, size, text_crc32, shard, slot of every document; equal texts end together."""
    raw = F.coalesce(docs["text"], F.lit("")).cast("binary")
    base = docs.select(
        docs["doc_id"].cast("long").alias("doc_id"),
        (F.octet_length(raw) + 16).cast("long").alias("size"),
        F.crc32(raw).alias("text_crc32"),
        F.xxhash64(raw).alias("g1"),
        F.xxhash64(F.lit("second"), raw).alias("g2"),
    ).withColumn("row_hash", F.xxhash64("doc_id", "g1", "g2"))
    with scope() as keep:
        base = Staged(base, "base").df
        total = base.count()
        capacity = {s: total // n + (s < total % n) for s in range(n)}
        dealt = dense_position(base, "position", "row_hash", ["doc_id"]).withColumn("shard", (F.col("position") % n).cast("int"))
        linked = dealt.groupBy("g1", "g2").agg(F.count("*").alias("copies")).filter("copies > 1")
        seen = dealt.groupBy("g1", "g2", "shard").agg(F.count("*").alias("n")).join(linked.select("g1", "g2"), ["g1", "g2"], "left_semi")
        seen, quota, settled, split = Staged(seen, "votes").df, dict(capacity), [], []
        while True:
            groups = Staged(homes(seen), "groups").df
            classes = {(r["copies"], r["home"]): r["n"] for r in groups.groupBy("copies", "home").agg(F.count("*").alias("n")).collect()}  # a row per size and shard
            goal = plan(classes, quota)
            labels = Staged(labelled(groups, goal.whole, n, len(split)), "labels").df
            split += goal.split
            for shard, places in (x for parts in goal.split for x in parts):
                quota[shard] -= places
            settled.append(labels.filter("label < 0"))
            whole = labels.filter("label >= 0")
            moved = seen.join(whole, ["g1", "g2"]).filter("shard <> label").agg(F.sum("n").alias("n")).first()["n"]
            if not moved and not goal.split:
                break
            seen = Staged(whole.select("g1", "g2", F.col("label").alias("shard"), F.col("copies").alias("n")), "votes").df
        labels = Staged(reduce(DataFrame.unionByName, settled, whole), "labels").df
        placed = Staged(keyed_join(base, labels, ["g1", "g2"], labels.count(), 48, total, "copies", "left").drop("g1", "g2"), "placed").df
        columns = ["doc_id", "size", "text_crc32", "row_hash"]
        every = placed.filter("label >= 0").select(*columns, F.col("label").alias("shard"))
        if split:
            parts = F.lit(None).cast("int")
            for i, places in enumerate(split):
                parts = F.when(F.col("label") == -1 - i, pick_by_bounds(F.col("position"), places)).otherwise(parts)
            apart = dense_position(placed.filter("label < 0"), "position", "row_hash", ["doc_id"], within="label", buckets=512, kinds=n)
            every = every.unionByName(apart.select(*columns, parts.cast("int").alias("shard")))
        single = dense_position(placed.filter("label is null"), "position", "row_hash", ["doc_id"])
        fill = pick_by_bounds(F.col("position"), list(goal.room.items()))
        every = kept(keep, every.unionByName(single.select(*columns, fill.cast("int").alias("shard"))), "shards")
    return dense_position(every, "slot", "row_hash", ["doc_id"], within="shard", buckets=512, kinds=n).select("doc_id", "size", "text_crc32", "shard", "slot")


def propagate(nodes: DataFrame, links: DataFrame, n: int = SHARDS, patience: int = 3) -> DataFrame:
    """node, shard: any links (a, b), of which few are cut, and counts at most one apart.

    Each round a half of the nodes, chosen by a hash, asks its neighbours; those who would have
    more neighbours in the shard that most vote for want to go there. As many go from i to j as
    from j to i, those of most gain first. Ends when `patience` rounds in a row have not
    lowered the cut; the labels of the lowest cut are returned.
    """
    named = Staged(nodes.select("node").distinct().withColumn("row_hash", F.xxhash64(F.lit("shard"), "node")), "nodes").df
    both = links.filter("a <> b").select("a", "b").unionByName(links.filter("a <> b").select(F.col("b").alias("a"), F.col("a").alias("b")))
    both = Staged(both.distinct().join(named.select(F.col("node").alias("a")), "a", "left_semi").join(named.select(F.col("node").alias("b")), "b", "left_semi"), "links").df
    now = dense_position(named, "position", "row_hash", ["node"]).select("node", (F.col("position") % n).cast("int").alias("shard"))
    now, best, lowest, since, turn = Staged(now, "labels").df, None, None, 0, 0
    while since < patience:
        votes = Staged(both.join(now.select(F.col("node").alias("b"), "shard"), "b").groupBy("a", "shard").agg(F.count("*").alias("votes")), "votes").df
        held = votes.join(now.select(F.col("node").alias("a"), F.col("shard").alias("own")), "a")
        asked = held.groupBy("a", "own").agg(F.max(F.struct("votes", F.xxhash64("a", "shard").alias("tie"), "shard")).alias("most"), F.sum("votes").alias("all"), F.coalesce(F.max(F.when(F.col("shard") == F.col("own"), F.col("votes"))), F.lit(0)).alias("here"))
        asked = Staged(asked, "asked").df
        cut = asked.agg(F.sum(F.col("all") - F.col("here"))).first()[0] or 0
        best, lowest, since = (now, cut, 0) if lowest is None or cut < lowest else (best, lowest, since + 1)
        awake = F.pmod(F.xxhash64(F.lit(turn), "a"), F.lit(2)) == 0
        movers = asked.filter(awake & (F.col("most.votes") > F.col("here"))).select("a", "own", F.col("most.shard").alias("to"), (F.col("most.votes") - F.col("here")).alias("gain"))
        # most gain first: the key's upper bits are the gain (63 and more alike), the lower ones a hash
        key = F.shiftleft(F.lit(63) - F.least("gain", F.lit(63)), 57) + F.pmod(F.xxhash64("a"), F.lit(1 << 57))
        movers = Staged(movers.withColumn("key", key).withColumn("way", F.col("own") * n + F.col("to")), "movers").df
        flows = movers.groupBy("own", "to").agg(F.count("*").alias("n"))  # n * n rows at most
        allowed = flows.alias("x").join(flows.alias("y"), (F.col("x.own") == F.col("y.to")) & (F.col("x.to") == F.col("y.own"))).select((F.col("x.own") * n + F.col("x.to")).alias("way"), F.least("x.n", "y.n").alias("quota"))
        ranked = dense_position(movers, "position", "key", ["a"], within="way", buckets=4096, kinds=n * n)
        gone = ranked.join(F.broadcast(allowed), "way").filter("position < quota").select(F.col("a").alias("node"), "to")
        now = Staged(now.join(gone, "node", "left").select("node", F.coalesce("to", "shard").alias("shard")), "labels").df
        turn += 1
    return best


def cut_edges(labels: DataFrame, group: list[str]) -> DataFrame:
    """cut, edges: pairs of linked documents in different shards, and all pairs, from counts."""
    by = labels.groupBy(*group, "shard").agg(F.count("*").cast("decimal(19,0)").alias("n"))
    whole = by.groupBy(*group).agg(F.sum("n").alias("n"), F.sum(F.col("n") * F.col("n")).alias("n2"))
    return whole.agg(F.sum((F.col("n") * F.col("n") - F.col("n2")) / 2).alias("cut"), F.sum(F.col("n") * (F.col("n") - 1) / 2).alias("edges"))


def op5(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = shards(parquet(spark, sf_dir, "documents"))
    return out.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
