"""N-gram Jaccard join by a MinHash LSH forest with exact verification.

A text is the set of its word n-grams (one gram of all words if it has fewer than n). Texts of
equal sets form a class; classes take part once, with their number of documents. Every class
has a label in each of `TREES` trees: `DEPTH` min-hashes, packed so that the order of the labels
is that of a prefix trie. Labels are sorted once per tree; the prefix that neighbours in this
order share is the deepest trie node that holds both, so the sorted list gives the trie's
links for every prefix length.

Candidates are taken from the longest prefixes first. Shortening the prefixes by one level joins
some components of candidates; only these are compared again, the others keep their links. The
prefix is shortened at least until 1 - (1 - s^d)^TREES reaches the target recall for pairs of
similarity s = threshold, and on while a level still finds more than 1 - target of its links
that the level before did not have.

The classes of a component are compared exactly, in blocks of bounded size cut in the order of
the trie. Two blocks are compared only if a trie node has classes of both, so components that
hang together by chains are not compared as a whole. Of a comparison only sums per class and one
edge per class leave the task.

Defined cases: null and empty texts have no grams and link to nothing (class_id is their own
doc_id, no links); a null doc_id has a null class_id and no links; rows that repeat a doc_id
have the links of their own text each and share one class_id; n_links counts a document once
for each of its different sets that is linked; an empty table gives an empty result; other
columns are not read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from bandsample.llm.common import by_batches, kept, keyed_join, maybe_broadcast, mix, parquet, pieces, scope, signed, Staged, tidy, windows, Words
from bandsample.llm.graph import components

N = 5
THRESHOLD = 0.8
RECALL = 0.9995
TREES, DEPTH, BITS = 20, 6, 10
#: Grams and classes of a block (about: a component is cut into equal numbers of classes).
BLOCK_GRAMS, BLOCK_ROWS = 1 << 20, 400
_RNG = np.random.default_rng(20240131)
_MUL = _RNG.integers(1, 1 << 31, TREES * DEPTH, dtype=np.uint32) * np.uint32(2) + np.uint32(1)
_XOR = _RNG.integers(0, 1 << 32, TREES * DEPTH, dtype=np.uint32)


def recall(s: float, depth: int, trees: int) -> float:
    """Chance that two sets of similarity s share a prefix of this length in some tree."""
    return 1 - (1 - s**depth) ** trees


def prefix_length(threshold: float, target: float, trees: int = TREES) -> int:
    """The longest prefix that reaches the target recall at the threshold."""
    if recall(threshold, 1, trees) < target:
        raise ValueError(f"{trees} trees miss the recall {target} at the threshold {threshold} with any prefix")
    depth = DEPTH
    while depth > 1 and recall(threshold, depth, trees) < target:
        depth -= 1
    return depth


def gram_sets(words: Words, n: int) -> tuple[np.ndarray, np.ndarray]:
    """(sorted distinct grams of all texts one after the other, bounds of each text)."""
    h, count = words.hashes(), words.n_words
    begin = np.arange(len(h))
    whole = np.repeat(words.first[1:], count) - begin >= n
    grams, doc = windows(h, n)[np.flatnonzero(whole)] if len(h) >= n else h[:0], np.flatnonzero(whole)
    doc = np.searchsorted(words.first, doc, "right") - 1
    for size in range(1, n):  # texts of fewer than n words: one gram of all their words
        few = np.flatnonzero(count == size)
        if len(few):
            grams = np.concatenate([grams, windows(h, size)[words.first[few]]])
            doc = np.concatenate([doc, few])
    order = np.lexsort((grams, doc))
    grams, doc = grams[order], doc[order]
    new = np.ones(len(grams), bool)
    new[1:] = (grams[1:] != grams[:-1]) | (doc[1:] != doc[:-1])
    grams, doc = grams[new], doc[new]
    return grams, np.searchsorted(doc, np.arange(len(count) + 1))


def forest_labels(grams: np.ndarray, bounds: np.ndarray, trees: int = TREES) -> np.ndarray:
    """A row of labels for each set (0 for empty sets): DEPTH min-hashes of BITS bits each."""
    folded = (grams ^ (grams >> np.uint64(32))).astype(np.uint32)
    full = np.flatnonzero(np.diff(bounds))
    out = np.zeros((len(bounds) - 1, trees), np.uint64)
    if not len(full):
        return out
    starts = bounds[full]
    for i in range(trees * DEPTH):
        least = np.minimum.reduceat((folded ^ _XOR[i]) * _MUL[i], starts)
        level = mix(least.astype(np.uint64) + np.uint64(i << 32)) & np.uint64((1 << BITS) - 1)
        out[full, i // DEPTH] = out[full, i // DEPTH] << np.uint64(BITS) | level
    return out


def _digests(grams: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two sums over each set's grams: equal sets, equal sums."""
    sums = np.zeros((2, len(grams) + 1), np.uint64)
    np.cumsum(grams, out=sums[0][1:])
    np.cumsum(mix(grams ^ np.uint64(0x5851F42D4C957F2D)), out=sums[1][1:])
    return tuple(signed(s[bounds[1:]] - s[bounds[:-1]]) for s in sums)


def _signatures(n: int, trees: int):
    def run(batches):
        for whole in batches:
            for batch in pieces(whole, "text"):
                words = Words(batch.column("text"))
                grams, bounds = gram_sets(words, n)
                labels = forest_labels(grams, bounds, trees)
                d1, d2 = _digests(grams, bounds)
                tree = pa.ListArray.from_arrays(pa.array(np.arange(len(bounds), dtype=np.int32) * trees), pa.array(signed(labels.ravel())))
                yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(d1), pa.array(d2), pa.array(np.diff(bounds)), tree], names=["doc_id", "d1", "d2", "grams", "labels"])
        tidy()

    return run


def _sets(n: int):
    def run(batches):
        for whole in batches:
            for batch in pieces(whole, "text"):
                grams, bounds = gram_sets(Words(batch.column("text")), n)
                sets = pa.ListArray.from_arrays(pa.array(bounds.astype(np.int32)), pa.array(signed(grams)))
                yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *map(pa.array, _digests(grams, bounds)), sets], names=["rep", "d1", "d2", "set"])
        tidy()

    return run


def overlaps(grams: np.ndarray, owner: np.ndarray, m: int) -> np.ndarray:
    """m x m sizes of intersections, from grams and the set that each belongs to."""
    if m == 2:
        both = np.sort(grams)
        shared = int((both[1:] == both[:-1]).sum())
        own = np.bincount(owner, minlength=2)
        return np.array([[own[0], shared], [shared, own[1]]])
    order = np.argsort(grams, kind="stable")
    g, o = grams[order], owner[order]
    first = np.ones(len(g), bool)
    first[1:] = g[1:] != g[:-1]
    column = np.cumsum(first) - 1
    df = np.bincount(column)
    common = df[column] > 1
    column, o = column[common], o[common]
    slot = np.cumsum(df > 1) - 1
    column = slot[column]
    out = np.zeros((m, m), np.float32 if len(grams) < 1 << 24 else np.float64)
    total = int((df > 1).sum())
    width = max(1, (1 << 22) // m)
    for lo in range(0, total, width):
        a, b = np.searchsorted(column, [lo, lo + width])
        block = np.zeros((m, min(width, total - lo)), out.dtype)
        block[o[a:b], column[a:b] - lo] = 1
        out += block @ block.T
    out = np.rint(out).astype(np.int64)
    out[np.arange(m), np.arange(m)] = np.bincount(owner, minlength=m)
    return out


def _compare(threshold: float):
    """Rows sorted by (x, y): compares the classes of block x with those of block y."""

    def links(node, docs, block, x, y, sets):
        m = len(node)
        sizes = np.array([len(s) for s in sets])
        inter = overlaps(np.concatenate(sets), np.repeat(np.arange(m), sizes), m)
        union = sizes[:, None] + sizes[None, :] - inter
        # exact in whole numbers for a threshold of three decimals
        linked = inter * 1000 >= np.int64(round(threshold * 1000)) * union
        np.fill_diagonal(linked, False)
        if x != y:
            linked &= block[:, None] != block[None, :]
        root = np.arange(m)
        while True:  # smallest member that a link reaches
            via = np.where(linked, root[None, :], m).min(1)
            after = np.minimum(root, via)
            after = after[after]
            if (after == root).all():
                break
            root = after
        partners = (linked * docs[None, :]).sum(1)
        hit = np.flatnonzero(linked.any(1))
        return node[hit], partners[hit], node[root[hit]], linked[hit].sum(1)

    def run(batches):
        held, name = [], None
        out = []

        def flush():
            rows = pa.Table.from_batches(held).combine_chunks().to_batches()[0]
            lists = rows.column("set")
            flat, off = lists.flatten().to_numpy().view(np.uint64), lists.offsets.to_numpy()
            off = off - off[0]
            node, order = np.unique(rows.column("node").to_numpy(), return_index=True)
            sets = [flat[off[i] : off[i + 1]] for i in order]
            out.append(links(node, rows.column("docs").to_numpy()[order], rows.column("block").to_numpy()[order], *name, sets))

        def emit():
            parts = [np.concatenate(p) for p in zip(*out)]
            out.clear()
            return pa.RecordBatch.from_arrays([pa.array(p) for p in parts], names=["node", "partners", "low", "classes"])

        for batch in batches:
            if not batch.num_rows:
                continue
            ids = [batch.column(c).to_numpy() for c in ("x", "y")]
            new = np.ones(batch.num_rows, bool)
            new[1:] = np.logical_or.reduce([v[1:] != v[:-1] for v in ids])
            cuts = [*np.flatnonzero(new), batch.num_rows]
            for a, b in zip(cuts[:-1], cuts[1:]):
                key = tuple(int(v[a]) for v in ids)
                if held and key != name:
                    flush()
                    held.clear()
                name = key
                held.append(batch.slice(a, b - a))
            if len(out) > 2000:
                yield emit()
        if held:
            flush()
        if out:
            yield emit()
        held.clear()
        tidy()

    return run


def _trie_links(floor: int):
    """Entries sorted by (tree, label, node): links each to the head of the trie node that it shares with the one before.

    Rows out: a, b and the depth of the node, `floor` at least; and the first and last entry of
    the task (with tree and label), by which the ends of tasks are linked.
    """
    levels = range(floor, DEPTH + 1)

    def run(batches):
        heads, last = {}, None
        for batch in batches:
            if not batch.num_rows:
                continue
            tree, label, node = (batch.column(c).to_numpy() for c in ("tree", "label", "node"))
            if last is None:
                yield _end_row(tree[0], label[0], node[0])
                last = (-1, 0)
            before_tree, before = np.append(last[0], tree[:-1]), np.append(last[1], label[:-1])
            depth = np.zeros(len(tree), np.int32)
            for d in range(1, DEPTH + 1):
                depth += (tree == before_tree) & ((label ^ before) >> BITS * (DEPTH - d) == 0)
            a, b, shared = [], [], []
            for d in levels:
                head = np.maximum.accumulate(np.where(depth < d, np.arange(len(tree)), -1))
                head = np.where(head >= 0, node[head], heads.get(d, -1))
                here = np.flatnonzero(depth == d)
                a.append(node[here]), b.append(head[here]), shared.append(depth[here])
                heads[d] = head[-1]
            n = sum(map(len, a))
            none = pa.nulls(n, pa.int32()), pa.nulls(n, pa.int64())
            yield pa.RecordBatch.from_arrays([*(pa.array(np.concatenate(x)) for x in (a, b, shared)), *none], names=["a", "b", "depth", "tree", "label"])
            last, end = (tree[-1], label[-1]), node[-1]
        if last is not None:
            yield _end_row(*last, end)
        tidy()

    return run


def _end_row(tree: int, label: int, node: int) -> pa.RecordBatch:
    none = pa.nulls(1, pa.int64()), pa.nulls(1, pa.int32())
    return pa.RecordBatch.from_arrays([pa.array([node], pa.int64()), *none, pa.array([tree], pa.int32()), pa.array([label], pa.int64())], names=["a", "b", "depth", "tree", "label"])


def trie_links(classes: DataFrame, floor: int) -> DataFrame:
    """a, b, depth: classes that share a trie node of this depth, by which all of the node's hang together."""
    entries = classes.select("node", F.posexplode("labels").alias("tree", "label"))
    ordered = entries.repartitionByRange("tree", "label", "node").sortWithinPartitions("tree", "label", "node")
    found = Staged(by_batches(ordered, _trie_links(floor), "a long, b long, depth int, tree int, label long"), "trie").df
    ends = found.filter("tree is not null").select("a", "tree", "label")  # two rows per task
    before = Window.partitionBy("tree").orderBy("label", "a")
    pairs = ends.select("a", F.lag("a").over(before).alias("b"), F.col("label").bitwiseXOR(F.lag("label").over(before)).alias("x"))
    depth = sum(((F.shiftrightunsigned("x", BITS * (DEPTH - d)) == 0).cast("int") for d in range(1, DEPTH + 1)), F.lit(0))
    seams = pairs.filter("b is not null").select("a", "b", depth.alias("depth")).filter(F.col("depth") >= floor)
    return found.filter("b is not null").select("a", "b", "depth").unionByName(seams)


def _places(batches):
    """Rows sorted by (root, label, node): numbers the rows of each component that are in this task."""
    from pyspark import TaskContext

    task, last, next_at = TaskContext.get().partitionId(), None, 0
    for batch in batches:
        if not batch.num_rows:
            continue
        root = batch.column("root").to_numpy()
        new = np.append(root[0] != last, root[1:] != root[:-1])
        at = np.arange(len(root)) - np.maximum.accumulate(np.where(new, np.arange(len(root)), 0))
        at[: int(new.argmax()) if new.any() else len(root)] += next_at
        last, next_at = root[-1], at[-1] + 1
        yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(at), pa.array(np.full(len(root), task, np.int32))], names=[*batch.schema.names, "at", "task"])


def in_blocks(sized: DataFrame) -> DataFrame:
    """Adds `block`: runs of a component in the order of the trie, as few as their bounds allow, wherever tasks end."""
    ordered = sized.repartitionByRange("root", "label", "node").sortWithinPartitions("root", "label", "node")
    schema = ", ".join(f"{c} {t}" for c, t in sized.dtypes) + ", at long, task int"
    placed = Staged(by_batches(ordered, _places, schema), "placed").df
    whole, before = Window.partitionBy("root"), Window.partitionBy("root").orderBy("task").rowsBetween(Window.unboundedPreceding, -1)
    runs = placed.groupBy("root", "task").agg(F.count("*").alias("rows"), F.sum("grams").alias("mass"))  # a row per component and task
    runs = runs.withColumns({"start": F.coalesce(F.sum("rows").over(before), F.lit(0)), "size": F.sum("rows").over(whole), "mass": F.sum("mass").over(whole)})
    blocks = F.greatest(F.ceil(F.col("size") / BLOCK_ROWS), F.ceil(F.col("mass") / BLOCK_GRAMS))
    runs = Staged(runs.select("root", "task", "start", "size", blocks.alias("blocks")), "runs").df
    number = F.floor((F.col("start") + F.col("at")) * F.col("blocks") / F.col("size"))
    out = placed.join(maybe_broadcast(runs, runs.count(), 120), ["root", "task"])
    return out.withColumn("block", F.xxhash64("root", number)).drop("at", "task", "start", "size", "blocks")


def block_pairs(cand: DataFrame, classes: DataFrame, depth: int) -> DataFrame:
    """block, others: of every block whose component has several, those that share a trie node with it."""
    split = cand.groupBy("root").agg(F.min("block").alias("lo"), F.max("block").alias("hi")).filter("lo < hi").select("root")
    mine = cand.join(split, "root", "left_semi").select("node", "block")
    shift = BITS * (DEPTH - depth)
    held = mine.join(classes.select("node", "labels"), "node").select("block", F.posexplode("labels").alias("tree", "label"))
    held = held.select("tree", F.shiftrightunsigned("label", shift).alias("prefix"), "block").distinct()
    pairs = held.join(held.withColumnRenamed("block", "other"), ["tree", "prefix"]).filter("block <> other")
    return pairs.groupBy("block").agg(F.collect_set("other").alias("others"))


def _verified(docs: DataFrame, classes: DataFrame, part: DataFrame, depth: int, n: int, threshold: float, repeats: bool) -> DataFrame:
    """node, partners, low, classes: links inside the components `part` (node, root) of candidates."""
    sized = part.join(classes.select("node", "rep", "d1", "d2", "grams", "docs", F.col("labels")[0].alias("label")), "node")
    cand = Staged(in_blocks(sized), "candidates").df
    n_cand = cand.count()
    others = Staged(block_pairs(cand, classes, depth), "pairs").df
    wanted = cand.join(maybe_broadcast(others, others.count(), 1 << 12), "block", "left").select(
        "node",
        "rep",
        "d1",
        "d2",
        "docs",
        "block",
        F.concat(F.array("block"), F.coalesce("others", F.array().cast("array<long>"))).alias("others"),
    )
    ids = maybe_broadcast(cand.select(F.col("rep").alias("doc_id")).distinct(), n_cand, 32)
    texts = docs.join(ids, "doc_id", "left_semi").select("doc_id", "text")
    sets = by_batches(texts.dropDuplicates() if repeats else texts, _sets(n), "rep long, d1 long, d2 long, set array<long>")
    sets = sets.join(maybe_broadcast(wanted, n_cand, 256), ["rep", "d1", "d2"])
    paired = sets.select("node", "docs", "block", "set", F.explode("others").alias("other")).select(
        "node",
        "docs",
        "block",
        "set",
        F.least("block", "other").alias("x"),
        F.greatest("block", "other").alias("y"),
    )
    ordered = paired.repartition("x", "y").sortWithinPartitions("x", "y", "node")
    return by_batches(ordered, _compare(threshold), "node long, partners long, low long, classes long")


def forest_links(docs: DataFrame, classes: DataFrame, n: int, threshold: float, target: float, trees: int, repeats: bool = False) -> DataFrame:
    """node, partners, low, classes: links of the classes, from the longest prefixes to ever shorter ones.

    `classes`: node, rep (a document that has the set), d1, d2, grams, docs, labels.
    """
    sure = prefix_length(threshold, target, trees)
    floor = max(1, sure - 2)
    edges, stars, links, before = trie_links(classes, floor), None, None, None
    for depth in range(DEPTH, 0, -1):
        if depth < floor:
            floor = 1
            edges = trie_links(classes, floor)
        joined = edges.filter(F.col("depth") == depth).select("a", "b")
        known = stars
        stars = Staged(components(joined if known is None else joined.unionByName(known.select(F.col("node").alias("a"), F.col("root").alias("b")))), "stars").df
        size = stars.groupBy("root").agg(F.count("*").alias("size"))
        if known is not None:  # a component that has not grown has been compared
            size = size.join(known.groupBy("root").agg(F.count("*").alias("size")), ["root", "size"], "left_anti")
        grown = size.select("root")
        part = Staged(stars.join(grown, "root", "left_semi"), "grown").df
        found = _verified(docs, classes, part, depth, n, threshold, repeats)
        if links is not None:
            found = found.unionByName(links.join(part.select("node"), "node", "left_anti"))
        links = Staged(found, "links").df
        now = links.agg(F.sum("classes").alias("found")).first()["found"] or 0
        if depth <= sure and before is not None and before >= target * now:
            break
        before = now
    return links


def near_join(docs: DataFrame, key: str = "doc_id", text: str = "text", n: int = N, threshold: float = THRESHOLD, target: float = RECALL, trees: int = TREES) -> DataFrame:
    """doc_id, class_id (smallest doc_id linked through any chain), copy_of (smallest of equal sets),
    n_links (other documents of similarity >= threshold) for every row of `docs`."""
    with scope() as keep:
        own = docs.select(docs[key].cast("long").alias("doc_id"), F.coalesce(docs[text], F.lit("")).alias("text"))
        signed_docs = kept(keep, by_batches(own, _signatures(n, trees), "doc_id long, d1 long, d2 long, grams long, labels array<long>"), "signatures")
        linkable = signed_docs.filter("doc_id is not null and grams > 0")
        again = Staged(linkable.groupBy("doc_id").agg(F.count("*").alias("rows"), F.min(F.struct("d1", "d2")).alias("lo"), F.max(F.struct("d1", "d2")).alias("hi")).filter("rows > 1"), "again").df
        repeats = again.count() > 0
        plain = linkable.groupBy("d1", "d2").agg(F.min("doc_id").alias("rep"), F.count("*").alias("docs"), F.first("grams").alias("grams"), F.first("labels").alias("labels"))
        plain = plain.withColumn("n_of_key", F.col("docs"))
        if repeats:  # a document counts once in a class
            ids = linkable.select("d1", "d2", "doc_id").distinct().groupBy("d1", "d2").agg(F.count("*").alias("docs"))
            plain = plain.drop("docs").join(ids, ["d1", "d2"])
        classes = Staged(plain.withColumn("node", F.monotonically_increasing_id()), "classes").df  # numbered once, as written
        links = forest_links(own.filter("doc_id is not null"), classes, n, threshold, target, trees, repeats)
        total = links.groupBy("node").agg(F.sum("partners").alias("partners"))
        ties = links.select(F.col("node").alias("a"), F.col("low").alias("b"))
        if repeats:
            several = again.filter("lo <> hi").select("doc_id")
            held = linkable.join(several, "doc_id", "left_semi").select("doc_id", "d1", "d2").distinct().join(classes.select("node", "d1", "d2"), ["d1", "d2"])
            first = held.groupBy("doc_id").agg(F.min("node").alias("b"))
            ties = ties.unionByName(held.join(first, "doc_id").select(F.col("node").alias("a"), "b"))
        roots = Staged(components(ties), "roots").df
        named = roots.join(classes.select("node", "rep"), "node")
        lowest = Staged(named.groupBy("root").agg(F.min("rep").alias("class_id"), F.count("*").alias("n_of_key")), "lowest").df
        named = keyed_join(roots, lowest, ["root"], lowest.count(), 48, roots.count()).select("node", "class_id")
        info = classes.join(named, "node", "left").join(total, "node", "left")
        info = info.select(
            "d1",
            "d2",
            F.coalesce("class_id", "rep").alias("class_id"),
            F.col("rep").alias("copy_of"),
            (F.col("docs") - 1 + F.coalesce("partners", F.lit(0))).alias("n_links"),
            "n_of_key",
        )
        info = kept(keep, info, "info")
        rows = linkable.select("doc_id", "d1", "d2")
        out = keyed_join(rows, info, ["d1", "d2"], info.count(), 200, rows.count()).select("doc_id", "class_id", "copy_of", "n_links")
        alone = signed_docs.filter("doc_id is null or grams = 0")
        return out.unionByName(alone.select("doc_id", F.col("doc_id").alias("class_id"), F.col("doc_id").alias("copy_of"), F.lit(0).cast("long").alias("n_links")))


def distinct_documents(docs: DataFrame, key: str = "doc_id", text: str = "text", n: int = N, threshold: float = THRESHOLD) -> DataFrame:
    """`docs` with one document of each class, the smallest doc_id.

    Rows that repeat a doc_id are documents of their own here, in the order of a hash of the
    text. Rows without a doc_id or a word link to nothing and stay.
    """
    with scope() as keep:
        own = docs.select(docs[key].cast("long").alias("doc_id"), docs[text].alias("text"), F.struct(*[docs[c] for c in docs.columns]).alias("row"))
        again = own.filter("doc_id is not null").groupBy("doc_id").agg(F.count("*").alias("rows")).filter("rows > 1").select("doc_id", F.lit(True).alias("again"))
        again = kept(keep, again, "again")
        n_again = again.count()
        own = own.withColumn("key", F.col("doc_id"))
        if n_again:
            own = own.drop("key").join(maybe_broadcast(again, n_again, 24), "doc_id", "left")
            own = own.withColumn("key", F.when(F.col("again"), F.xxhash64("doc_id", "text")).otherwise(F.col("doc_id")))
        joined = Staged(near_join(own, "key", "text", n, threshold).filter("doc_id is not null").select(F.col("doc_id").alias("key"), "class_id"), "classes").df
        gone = joined.filter("class_id <> key").select("key").distinct()
        if n_again:
            ranked = joined.join(own.select("key", "doc_id").distinct(), "key")
            first = ranked.groupBy("class_id").agg(F.min(F.struct("doc_id", "key"))["key"].alias("first"))
            gone = joined.join(first, "class_id").filter("key <> first").select("key").distinct()
        gone = kept(keep, gone, "gone")
        out = own.join(maybe_broadcast(gone, gone.count(), 24), "key", "left_anti")
        if n_again:
            alike = F.col("again").isNotNull() & F.coalesce(F.trim(F.translate("text", "\t\n\x0b\x0c\r", "     ")) != "", F.lit(False))
            one = out.filter(alike).groupBy("key").agg(F.min_by("row", F.xxhash64(F.to_json("row"))).alias("row"))
            out = out.filter(~alike).select("row").unionByName(one.select("row"))
        return out.select("row.*")


def op2(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_join(parquet(spark, sf_dir, "documents"))


def oracle(documents: str = "documents", n: int = N) -> str:
    """DuckDB SQL of op2: all pairs that share a gram, counted and compared exactly."""
    return f"""
WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS w FROM {documents}),
g AS (SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) >= {n} THEN [array_to_string(w[i:i + {n - 1}], ' ') FOR i IN range(1, len(w) - {n - 2})]
                                     WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END) AS gram FROM d),
k AS (SELECT doc_id, count(*) AS n FROM g GROUP BY doc_id),
p AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM g a JOIN g b ON a.gram = b.gram AND a.doc_id <> b.doc_id GROUP BY 1, 2),
link AS (SELECT a, b, c, ka.n AS na, kb.n AS nb FROM p JOIN k ka ON ka.doc_id = a JOIN k kb ON kb.doc_id = b
         WHERE c * 10 >= 8 * (ka.n + kb.n - c)),
reach(doc_id, root) AS (SELECT doc_id, doc_id FROM d UNION SELECT link.b, reach.root FROM reach JOIN link ON link.a = reach.doc_id),
root AS (SELECT doc_id, min(root) AS class_id FROM reach GROUP BY doc_id),
cnt AS (SELECT a AS doc_id, count(*) AS n_links, min(CASE WHEN c = na AND c = nb THEN b END) AS twin FROM link GROUP BY a)
SELECT d.doc_id, class_id, least(d.doc_id, coalesce(twin, d.doc_id)) AS copy_of, coalesce(n_links, 0) AS n_links
FROM d JOIN root USING (doc_id) LEFT JOIN cnt USING (doc_id)"""
