"""Substring dedup by level-wise doubling of repeated word windows.

Level 1 hashes windows of half the target length. Of these only anchors enter the shuffle: the
smallest hash among the half-windows inside each full window. A full window that repeats
carries its anchor with it, so a full window whose anchor is in one document only cannot
repeat and is not extended. Level 2 hashes the full windows over surviving anchors and keeps,
for each, the smallest doc_id that has it. Words are removed where a window's content also
starts in a smaller doc_id, judged on the input; removal needs no longer windows, because they
are covered by those of the target length. `longest_repeats` goes on: windows that survive are
joined with their neighbours to windows of twice the length, until none survives. Documents of
equal words are folded to the one of smallest doc_id first.

Window identity is a pair of 64-bit hashes of the words' bytes. A hash that many rows have is
joined by broadcast, as are all hashes where they are few.

Defined cases: a null or empty text has no words; texts shorter than a window lose nothing;
rows that repeat a doc_id never remove each other's words; a null doc_id counts as larger than
all others; an empty table gives an empty result; other columns are kept aside unread.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bandsample.llm.common import by_batches, kept, keyed_join, MAX_LONG, maybe_broadcast, parquet, pieces, scope, signed, Staged, tidy, windows, Words

WINDOW = 50
EMPTY = hashlib.sha256(b"").digest()


def sliding_argmin(values: np.ndarray, width: int) -> np.ndarray:
    """For each run of `width` entries, the index of its first smallest entry."""
    n = len(values) - width + 1
    if n <= 0:
        return np.zeros(0, np.int64)
    best, span = np.arange(len(values)), 1
    while span < width:
        step = min(span, width - span)
        a, b = best[: len(best) - step], best[step:]
        best = np.where(values[b] < values[a], b, a)
        span += step
    return best


def _inside(words: Words, k: int) -> np.ndarray:
    """Whether the window that starts at each word stays in its text."""
    left = np.repeat(words.first[1:], words.n_words) - np.arange(len(words.starts))
    return left >= k


def anchors(words: Words, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(hash of the anchor, its word position) and, for each full window's start, its anchor."""
    h = words.hashes()
    half = k // 2
    short = windows(h, half)
    at = sliding_argmin(short, k - half + 1)
    at = at[_inside(words, k)[: len(at)]] if len(at) else at
    chosen = np.unique(at)
    return short[chosen], chosen, at


def full_windows(words: Words, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Two hashes of every full window, and the word where it starts."""
    h = words.hashes()
    start = np.flatnonzero(_inside(words, k))
    return windows(h, k)[start], windows(h, k, base=0xC2B2AE3D27D4EB4F)[start], start


def _identify(docs: DataFrame, key: str, text: str) -> DataFrame:
    doc = docs[key].cast("long")
    return docs.select(doc.alias("doc_id"), F.coalesce(doc, F.lit(MAX_LONG)).alias("ord"), F.xxhash64(doc, docs[text]).alias("row_key"), F.coalesce(docs[text], F.lit("")).alias("text"))


def _digest(batches):
    """Number of words, and SHA-256 of the words joined by one space."""
    for batch in batches:
        n, sha = [], []
        for t in batch.column("text"):
            words = t.as_py().encode().split()
            n.append(len(words))
            sha.append(hashlib.sha256(b" ".join(words)).digest())
        yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("doc_id", "ord", "row_key")), pa.array(n, pa.int64()), pa.array(sha, pa.binary())], names=["doc_id", "ord", "row_key", "n_words", "sha"])


def _anchor_rows(k: int):
    def run(batches):
        for whole in batches:
            for batch in pieces(whole, "text"):
                words = Words(batch.column("text"))
                h, at, _ = anchors(words, k)
                d = np.searchsorted(words.first, at, "right") - 1
                key, order = (batch.column(c).to_numpy()[d] for c in ("row_key", "ord"))
                yield pa.RecordBatch.from_arrays([pa.array(signed(h)), pa.array(order), pa.array(key), pa.array((at - words.first[d]).astype(np.int32))], names=["h", "ord", "row_key", "at"])
        tidy()

    return run


def _window_rows(k: int):
    def run(batches):
        for whole in batches:
            for batch in pieces(whole, "text"):
                words = Words(batch.column("text"))
                _, _, anchor_of = anchors(words, k)
                h1, h2, start = full_windows(words, k)
                keep = np.zeros(len(words.starts), bool)
                lists = batch.column("at")
                n = np.diff(lists.offsets.to_numpy())
                keep[lists.flatten().to_numpy() + np.repeat(words.first[:-1], n)] = True
                live = keep[anchor_of]
                h1, h2, start = h1[live], h2[live], start[live]
                d = np.searchsorted(words.first, start, "right") - 1
                key, order = (batch.column(c).to_numpy()[d] for c in ("row_key", "ord"))
                yield pa.RecordBatch.from_arrays([pa.array(signed(h1)), pa.array(signed(h2)), pa.array(order), pa.array(key), pa.array((start - words.first[d]).astype(np.int32))], names=["h1", "h2", "ord", "row_key", "at"])
        tidy()

    return run


def _cut(k: int):
    """Per row: words covered by the windows that start at `at`, the rest hashed and kept as text."""

    def run(batches):
        for whole in batches:
            for batch in pieces(whole, "text"):
                words = Words(batch.column("text"))
                lists = batch.column("at")
                n = np.diff(lists.offsets.to_numpy())
                begin = lists.flatten().to_numpy() + np.repeat(words.first[:-1], n)
                turn = np.zeros(len(words.starts) + k + 1, np.int64)
                np.add.at(turn, begin, 1)
                np.add.at(turn, begin + k, -1)
                gone = np.cumsum(turn)[: len(words.starts)] > 0
                raw, n_removed, sha, kept = words.bytes.tobytes(), [], [], []
                for i in range(len(words.n_words)):
                    a, b = words.first[i], words.first[i + 1]
                    out = gone[a:b]
                    stay = np.flatnonzero(~out) + a
                    n_removed.append(int(out.sum()))
                    sha.append(hashlib.sha256(b" ".join(raw[words.starts[j] : words.ends[j]] for j in stay)).digest())
                    # kept text: each run of kept words as it stands, up to the next word's start
                    edges = np.flatnonzero(np.diff(np.concatenate(([True], out, [True])).astype(np.int8)))
                    parts = []
                    for x, y in zip(edges[::2] + a, edges[1::2] + a):
                        stop = words.starts[y] if y < b else words.offsets[i + 1]
                        begin_at = words.starts[x] if x > a else words.offsets[i]
                        parts.append(raw[begin_at:stop])
                    kept.append(b"".join(parts).decode())
                yield pa.RecordBatch.from_arrays([batch.column("ord"), batch.column("row_key"), pa.array(n_removed, pa.int64()), pa.array(sha, pa.binary()), pa.array(kept, pa.string())], names=["ord", "row_key", "n_removed", "sha", "kept"])
        tidy()

    return run


def _with_places(docs: DataFrame, places: DataFrame, rows: int) -> DataFrame:
    """The texts that have places, with their places; ids go ahead in a checked broadcast.

    Texts are shuffled only if they have places. When the ids are too many to broadcast the
    join shuffles both sides.
    """
    ids = maybe_broadcast(places.select("ord", "row_key"), rows, 48)
    return docs.join(ids, ["ord", "row_key"], "left_semi").dropDuplicates(["ord", "row_key"]).join(places, ["ord", "row_key"])


def repeating(rows: DataFrame, by: list[str]) -> DataFrame:
    """by, low, n_of_key of the hashes that more than one document has, staged."""
    seen = rows.groupBy(*by).agg(F.min("ord").alias("low"), F.max("ord").alias("high"), F.count("*").alias("n_of_key"))
    return Staged(seen.filter("low < high").drop("high"), "repeating").df


def surviving(rows: DataFrame, by: list[str]) -> DataFrame:
    """The rows whose hash repeats, with the smallest document that has it (`low`)."""
    again = repeating(rows, by)
    return keyed_join(rows, again, by, again.count(), 64, rows.count())


def repeated(docs: DataFrame, k: int = WINDOW) -> tuple[DataFrame, DataFrame]:
    """(per document: words, digest, whether its words are a copy's), (h1, h2, ord, row_key, at, low: repeated windows).

    `docs` has the columns of `_identify`.
    """
    digest = Staged(by_batches(docs, _digest, "doc_id long, ord long, row_key long, n_words long, sha binary"), "digest").df
    same = repeating(digest.filter(F.col("n_words") >= k), ["sha"])
    copies = keyed_join(digest.filter(F.col("n_words") >= k), same, ["sha"], same.count(), 80, digest.count())
    copies = Staged(copies.filter("ord > low").select("ord", "row_key").distinct(), "copies").df
    n_copies = copies.count()
    found = by_batches(docs.select("ord", "row_key", "text"), _anchor_rows(k), "h long, ord long, row_key long, at int")
    found = found.join(maybe_broadcast(copies, n_copies, 48), ["ord", "row_key"], "left_anti")
    found = Staged(found, "anchors")
    places = surviving(found.df, ["h"]).groupBy("ord", "row_key").agg(F.collect_set("at").alias("at"))
    places = Staged(places, "places")
    found.drop()
    n_places = places.df.count()
    level = by_batches(_with_places(docs.select("ord", "row_key", "text"), places.df, n_places), _window_rows(k), "h1 long, h2 long, ord long, row_key long, at int")
    level = Staged(level, "windows").df
    marked = digest.join(maybe_broadcast(copies.withColumn("copy", F.lit(True)), n_copies, 48), ["ord", "row_key"], "left")
    return marked, surviving(level, ["h1", "h2"])


def doubled(survivors: DataFrame, k: int) -> DataFrame:
    """The repeated windows of 2k words: two survivors of k words in a row, whose pair repeats.

    Reads survivors alone. A window's hashes are those of its halves hashed together.
    """
    left = survivors.select("h1", "h2", "ord", "row_key", "at")
    right = survivors.select(F.col("h1").alias("r1"), F.col("h2").alias("r2"), "ord", "row_key", (F.col("at") - k).alias("at"))
    both = left.join(right, ["ord", "row_key", "at"])
    pairs = both.select(F.xxhash64(F.lit(1), "h1", "r1").alias("h1"), F.xxhash64(F.lit(2), "h2", "r2").alias("h2"), "ord", "row_key", "at")
    pairs = Staged(pairs, "pairs").df
    return surviving(pairs, ["h1", "h2"])


def dedup(docs: DataFrame, key: str = "doc_id", text: str = "text", k: int = WINDOW) -> DataFrame:
    """doc_id, ord, row_key, n_words, n_removed, sha (of the kept words), kept (null: text unchanged)."""
    own = _identify(docs, key, text)
    with scope() as keep:
        marked, survivors = repeated(own, k)
        bad = kept(keep, survivors.filter("ord > low").groupBy("ord", "row_key").agg(F.collect_set("at").alias("at")), "bad")
        marked = kept(keep, marked, "marked")
    n_bad = bad.count()
    cut = by_batches(_with_places(own.select("ord", "row_key", "text"), bad, n_bad), _cut(k), "ord long, row_key long, n_removed long, sha binary, kept string")
    cut = cut.select("ord", "row_key", F.col("n_removed").alias("cut_words"), F.col("sha").alias("cut_sha"), "kept")
    out = marked.join(cut, ["ord", "row_key"], "left")
    copy = F.col("copy").isNotNull()
    return out.select(
        "doc_id",
        "ord",
        "row_key",
        "n_words",
        F.when(copy, F.col("n_words")).otherwise(F.coalesce("cut_words", F.lit(0))).alias("n_removed"),
        F.when(copy, F.lit(EMPTY)).otherwise(F.coalesce("cut_sha", "sha")).alias("sha"),
        F.when(copy, F.lit("")).otherwise(F.col("kept")).alias("kept"),
    )


def deduped_text(docs: DataFrame, key: str = "doc_id", text: str = "text", k: int = WINDOW, count: str = "n_removed") -> DataFrame:
    """`docs` with the repeated passages cut from `text`, other columns as they are, and the words cut as `count`.

    A column of `docs` that is called as `count` gives way to it.
    """
    with scope() as keep:
        cut = dedup(docs, key, text, k).filter("n_removed > 0").select("ord", "row_key", "kept", "n_removed")
        cut = kept(keep, cut.dropDuplicates(["ord", "row_key"]), "cut")
    doc = docs[key].cast("long")
    rows = docs.select(F.coalesce(doc, F.lit(MAX_LONG)).alias("ord"), F.xxhash64(doc, docs[text]).alias("row_key"), F.struct(*[docs[c] for c in docs.columns]).alias("row"))
    joined = rows.join(cut, ["ord", "row_key"], "left")
    own = [F.coalesce("kept", F.col(f"row.`{c}`")).alias(c) if c == text else F.col(f"row.`{c}`") for c in docs.columns if c.lower() != count.lower()]
    return joined.select(*own, F.coalesce("n_removed", F.lit(0)).alias(count))


def longest_repeats(docs: DataFrame, key: str = "doc_id", text: str = "text", k: int = WINDOW) -> DataFrame:
    """doc_id, ord, row_key, longest: the greatest of k, 2k, 4k ... at which a window of the row's text
    repeats in another document, 0 if none does. Doubles until no window survives.

    Documents of equal words, which `repeated` folds, have windows of all lengths up to their own.
    """
    own = _identify(docs, key, text)
    marked, survivors = repeated(own, k)
    marked = Staged(marked, "marked").df
    survivors, length, levels = Staged(survivors, "survivors"), k, None
    while survivors.df.count():
        here = survivors.df.select("ord", "row_key", F.lit(length).cast("long").alias("longest")).distinct()
        here = Staged(here, "level").df
        levels = here if levels is None else levels.unionByName(here)
        after = Staged(doubled(survivors.df, length), "survivors")
        survivors.drop()
        survivors, length = after, 2 * length
    same = repeating(marked.filter(F.col("n_words") >= k), ["sha"]).select("sha", F.lit(True).alias("whole"))
    out = marked.join(same, "sha", "left")
    if levels is not None:
        out = out.join(levels.groupBy("ord", "row_key").agg(F.max("longest").alias("longest")), ["ord", "row_key"], "left")
    else:
        out = out.withColumn("longest", F.lit(0).cast("long"))
    whole = F.lit(k) * F.pow(F.lit(2.0), F.floor(F.log2(F.col("n_words") / k) + F.lit(1e-9)))
    longest = F.when(F.col("whole"), whole.cast("long")).otherwise(F.coalesce("longest", F.lit(0)))
    return out.select("doc_id", "ord", "row_key", longest.alias("longest"))


def op6(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = dedup(parquet(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_words", "n_removed", F.lower(F.hex("sha")).alias("kept_sha256"))


def oracle(documents: str = "documents", k: int = WINDOW) -> str:
    """DuckDB SQL of op6: every window of every document, grouped by its words."""
    return f"""
WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS w FROM {documents}),
p AS (SELECT doc_id, w, unnest(range(1, len(w) - {k - 2})) AS i FROM d WHERE len(w) >= {k}),
x AS (SELECT doc_id, i, md5(array_to_string(w[i:i + {k - 1}], ' ')) AS h FROM p),
m AS (SELECT *, min(doc_id) OVER (PARTITION BY h) AS low FROM x),
bad AS (SELECT doc_id, i FROM m WHERE low < doc_id),
gone AS (SELECT DISTINCT doc_id, unnest(range(i, i + {k})) AS j FROM bad),
g AS (SELECT doc_id, list(j) AS js FROM gone GROUP BY doc_id),
z AS (SELECT d.doc_id, w, coalesce(js, []) AS js FROM d LEFT JOIN g USING (doc_id)),
u AS (SELECT doc_id, unnest(w) AS word, generate_subscripts(w, 1) AS j FROM z),
kept AS (SELECT u.doc_id, string_agg(word, ' ' ORDER BY u.j) AS s FROM u LEFT JOIN gone ON gone.doc_id = u.doc_id AND gone.j = u.j
         WHERE gone.j IS NULL GROUP BY u.doc_id)
SELECT z.doc_id, len(w)::BIGINT AS n_words, len(js)::BIGINT AS n_removed, sha256(coalesce(s, '')) AS kept_sha256
FROM z LEFT JOIN kept USING (doc_id)"""
