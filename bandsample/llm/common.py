"""What the operators share: word scanning, hashing, staged tables, checked broadcasts.

Words are maximal runs of bytes other than 0x20 and 0x09-0x0D of the UTF-8 text. All
scanning is done on the Arrow buffers of a batch, so no Python object is made per word.
"""

from __future__ import annotations

import contextlib
import ctypes
import gc
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Largest estimated size of a side that is broadcast; above it the join is shuffled.
BROADCAST_BYTES = 32 << 20
#: Bytes of an Arrow batch between Spark and Python.
BATCH_BYTES = 4 << 20
MAX_LONG = (1 << 63) - 1


# -- staged tables ------------------------------------------------------------------


def shared_dir(spark: SparkSession) -> str:
    """The folder named in spark.checkpoint.dir; a fresh local one where it is unset and all is one process."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named
    context = spark.sparkContext
    known = context._jsc.sc().getCheckpointDir()
    if known.isDefined():
        return known.get()
    if not context._jsc.sc().isLocal():
        raise RuntimeError("set spark.checkpoint.dir: executors of a cluster share no local folder")
    own = _OWN.get(context.applicationId)
    if own is None:
        own = _OWN[context.applicationId] = "file://" + tempfile.mkdtemp(prefix="bandsample-")
    return own


_OWN: dict[str, str] = {}


def _staged_root(spark: SparkSession) -> str:
    return f"{shared_dir(spark)}/staged/{spark.sparkContext.applicationId}"


def _delete(spark: SparkSession, name: str) -> None:
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(name)
    path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


class Staged:
    """A table written to the shared folder: lineage ends here and any executor can reread it."""

    scopes: list[list[Staged]] = []

    def __init__(self, df: DataFrame, name: str = "t"):
        spark = df.sparkSession
        self.path = f"{_staged_root(spark)}/{name}-{uuid.uuid4().hex}"
        df.write.parquet(self.path)
        self.df = spark.read.schema(df.schema).parquet(self.path)
        if Staged.scopes:
            Staged.scopes[-1].append(self)

    def drop(self) -> None:
        _delete(self.df.sparkSession, self.path)


@contextlib.contextmanager
def scope():
    """Drops at its end every table staged inside but those put into the list that it yields."""
    keep: list[Staged] = []
    Staged.scopes.append([])
    try:
        yield keep
    finally:
        for table in Staged.scopes.pop():
            if table not in keep:
                table.drop()
        if Staged.scopes:  # what is kept is the outer scope's now
            Staged.scopes[-1].extend(keep)


def kept(keep: list[Staged], df: DataFrame, name: str) -> DataFrame:
    """A staged table that outlives its scope."""
    keep.append(Staged(df, name))
    return keep[-1].df


def clear_staged(spark: SparkSession) -> None:
    """Delete this application's staged tables, when results made from them are written."""
    _delete(spark, _staged_root(spark))


def maybe_broadcast(df: DataFrame, rows: int, row_bytes: int) -> DataFrame:
    """Mark `df` for broadcast only if rows * row_bytes is within BROADCAST_BYTES."""
    return F.broadcast(df) if rows * row_bytes <= BROADCAST_BYTES else df


def keyed_join(big: DataFrame, small: DataFrame, on: list[str], rows: int, row_bytes: int, total: int, count: str = "n_of_key", how: str = "inner") -> DataFrame:
    """Inner or left join of many rows with a few per key (mostly one), whatever share of them one key has.

    `small` has `rows` rows and in the column `count` the number of big rows of its key, of
    `total` in all. It is broadcast if it is small. Else the keys of over 1/1000 of the rows,
    which are fewer than 1000, are joined by broadcast, and the others, of which none is hot, by
    shuffle.
    """
    if rows * row_bytes <= BROADCAST_BYTES:
        return big.join(F.broadcast(small.drop(count)), on, how)
    hot = F.col(count) > total / 1000
    hottest, others = small.filter(hot).drop(count), small.filter(~hot).drop(count)
    names = F.broadcast(hottest.select(*on).distinct())
    return big.join(maybe_broadcast(hottest, hottest.count(), row_bytes), on).unionByName(big.join(names, on, "left_anti").join(others, on, how))


def parquet(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def held_out(col: str = "doc_id"):
    """True for the fold that no model may learn from (null ids belong to it)."""
    return F.coalesce(F.crc32(F.col(col).cast("string").cast("binary")) % 5 == 0, F.lit(True))


def labelled(labels: DataFrame, column: str) -> DataFrame:
    """doc_id and `column` of the labels that may be learned from: one row a document, its highest label."""
    ours = labels.filter(F.col(column).isNotNull() & F.col("doc_id").isNotNull() & ~held_out())
    return ours.groupBy("doc_id").agg(F.max(column).cast("int").alias(column))


def texts_of(docs: DataFrame, sample: DataFrame, column: str) -> DataFrame:
    """doc_id, `column` and text of a sample of labelled ids, one row for each that has a document.

    The sample is bounded by a parameter of the caller, hence the broadcast; of rows that
    repeat an id the first text in order is taken.
    """
    found = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).join(F.broadcast(sample), "doc_id")
    return found.groupBy("doc_id").agg(F.max(column).alias(column), F.min("text").alias("text"))


def by_batches(df: DataFrame, run, schema: str) -> DataFrame:
    """df.mapInArrow with batches bounded in bytes too, so that long texts do not pile up in a task."""
    df.sparkSession.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(BATCH_BYTES))
    return df.mapInArrow(run, schema)


# -- scanning -----------------------------------------------------------------------

_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: every input bit moves about half of the output bits."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


_BYTE = mix(np.arange(1, 257, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))
_BASE = 0x9E3779B97F4A7C15
_POWERS: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def _powers(base: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    """base**i and base**-i modulo 2**64 for i < n (base is odd, so it has an inverse)."""
    have = _POWERS.get(base)
    if have is None or len(have[0]) < n:
        n = max(n, 1 << 16)
        up, down = np.full(n, base, np.uint64), np.full(n, pow(base, -1, 1 << 64), np.uint64)
        up[0] = down[0] = 1
        have = _POWERS[base] = (np.cumprod(up, dtype=np.uint64), np.cumprod(down, dtype=np.uint64))
    return have


def _span_hash(values: np.ndarray, starts: np.ndarray, ends: np.ndarray, base: int) -> np.ndarray:
    """Hash of values[s:e] for each span, by one prefix sum; equal content, equal hash."""
    up, down = _powers(base, len(values) + 1)
    sums = np.zeros(len(values) + 1, np.uint64)
    np.cumsum(values * up[: len(values)], out=sums[1:])
    return mix((sums[ends] - sums[starts]) * down[starts] + (ends - starts).astype(np.uint64))


class Words:
    """The words of a run of texts: byte spans, the text each belongs to, and 64-bit hashes."""

    def __init__(self, texts: pa.Array):
        n = len(texts)
        texts = texts.cast(pa.large_string()).fill_null("")
        _, offsets, data = texts.buffers()
        off = np.frombuffer(offsets, np.int64)[texts.offset : texts.offset + n + 1] if n else np.zeros(1, np.int64)
        raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
        self.bytes = raw[off[0] : off[-1]]
        self.offsets = off = off - off[0]
        space = _SPACE[self.bytes]
        edge = np.zeros(len(space) + 1, bool)
        edge[off] = True
        before, after = np.ones(len(space), bool), np.ones(len(space), bool)
        before[1:], after[:-1] = space[:-1], space[1:]
        self.starts = np.flatnonzero(~space & (before | edge[:-1]))
        self.ends = np.flatnonzero(~space & (after | edge[1:])) + 1
        #: first[i]:first[i+1] are the words of text i
        self.first = np.searchsorted(self.starts, off)
        self.n_words = np.diff(self.first)

    def hashes(self) -> np.ndarray:
        return _span_hash(_BYTE[self.bytes], self.starts, self.ends, _BASE)

    def doc(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.n_words)), self.n_words)


def windows(hashes: np.ndarray, k: int, base: int = 0xD1342543DE82EF95) -> np.ndarray:
    """Hash of every k consecutive entries (those that cross texts are for the caller to skip)."""
    if len(hashes) < k:
        return np.zeros(0, np.uint64)
    at = np.arange(len(hashes) - k + 1)
    return _span_hash(hashes, at, at + k, base)


def tidy() -> None:
    """Give memory of a finished task back, so that the next task's worker starts small."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # where the C library has it
    if trim:
        trim(0)


def pieces(batch: pa.RecordBatch, column: str | int, limit: int = 1 << 19) -> Iterator[pa.RecordBatch]:
    """Split a batch so that each part has about `limit` bytes of text, one row at least."""
    texts = batch.column(column)
    if not len(texts):
        return
    off = np.frombuffer(texts.buffers()[1], np.int64 if pa.types.is_large_string(texts.type) else np.int32)
    off = off[texts.offset : texts.offset + len(texts) + 1].astype(np.int64)
    lo = 0
    while lo < len(texts):
        hi = max(lo + 1, int(np.searchsorted(off, off[lo] + limit, "right")) - 1)
        yield batch.slice(lo, hi - lo)
        lo = hi


def signed(x: np.ndarray) -> np.ndarray:
    return x.view(np.int64)
