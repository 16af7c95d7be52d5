"""Toxicity: a linear classifier on character n-grams scaled by naive Bayes log-count ratios.

Features are the hashed character n-grams (lengths 4, 6 and 8, with word borders) that occur in a
text at all. Each is scaled by the log ratio of its smoothed frequency in toxic and in other
training texts; a logistic regression with L2 penalty is fitted on the scaled features, and its
intercept is moved from the balanced sample to the share of toxic rows among all labels.

The fit reads about `TRAIN_ROWS` labelled rows, half of them toxic where there are as many, and of
these the first in the order of a hash whose features are `TRAIN_FEATURES` at most; it runs in
one task. Scoring reads every whole text.

Defined cases: null and empty texts get the intercept's score; labels of null doc_ids, of the
held-out fold or without a document are not used; of several labels of a document the highest
counts, of several texts the first in order; with labels of one kind only, or none, the
score is the smoothed share of toxic labels; repeated rows get equal scores; words beyond 24
letters are read in parts of 24; an empty table gives an empty result; other columns are not
read.
"""

from __future__ import annotations

from typing import NamedTuple

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bandsample.llm.common import Staged, by_batches, held_out, labelled, mix, parquet, texts_of, tidy

TRAIN_ROWS = 5000
#: Features of all rows that are learned from, half of them of toxic rows.
TRAIN_FEATURES = 12_000_000
BUCKETS = 1 << 20
LENGTHS = (4, 6, 8)
L2 = 0.02
#: Features that a step of the fit works on at once.
BLOCK = 1 << 19
#: Distinct words whose features a task keeps between batches.
MEMORY = 100_000


class Model(NamedTuple):
    weights: np.ndarray
    intercept: float


def words_of(text: str) -> list[str]:
    return regex.findall(r"[\p{L}\p{M}\p{N}]{1,24}", text.lower())


def word_features(words: list[str]) -> list[np.ndarray]:
    """Buckets of the character n-grams of each word, borders included."""
    code = np.frombuffer("".join(f"\x02{w}\x03" for w in words).encode("utf-32-le"), np.uint32).astype(np.uint64)
    owner = np.repeat(np.arange(len(words)), [len(w) + 2 for w in words])
    one = mix(code + np.uint64(7))
    buckets, owners = [], []
    for n in LENGTHS:
        m = len(code) - n + 1
        if m <= 0:
            continue
        h = one[:m].copy()
        for k in range(1, n):
            h = mix(h * np.uint64(0x100000001B3) + one[k : m + k])
        same = owner[n - 1 :] == owner[:m]
        buckets.append(((h ^ np.uint64(n << 50))[same] % np.uint64(BUCKETS)).astype(np.int32))
        owners.append(owner[:m][same])
    flat, own = np.concatenate(buckets), np.concatenate(owners)
    order = np.argsort(own, kind="stable")
    return np.split(flat[order], np.searchsorted(own[order], np.arange(1, len(words))))


class Extractor:
    """Distinct feature buckets of a text; remembers words up to MEMORY of them."""

    def __init__(self):
        self.known: dict[str, np.ndarray] = {}
        self.slot = np.zeros(BUCKETS, np.int32)

    def __call__(self, text: str) -> np.ndarray:
        words = list(dict.fromkeys(words_of(text)))
        if not words:
            return np.zeros(0, np.int32)
        new = [w for w in words if w not in self.known]
        if new:
            if len(self.known) + len(new) > MEMORY:
                self.known.clear()
                new = words
            self.known.update(zip(new, word_features(new)))
        ids = np.concatenate([self.known[w] for w in words])
        at = np.arange(len(ids), dtype=np.int32)
        self.slot[ids] = at
        return ids[self.slot[ids] == at]


def _features(batches):
    take = Extractor()
    for batch in batches:
        ids = [take(t or "") for t in batch.column("text").to_pylist()]
        off = np.concatenate(([0], np.cumsum([len(i) for i in ids]))).astype(np.int32)
        flat = np.concatenate(ids) if ids else np.zeros(0, np.int32)
        lists = pa.ListArray.from_arrays(pa.array(off), pa.array(flat))
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("toxic"), pa.array(np.diff(off)), lists], names=["doc_id", "toxic", "n", "ids"])


def minimise(value_and_slope, x: np.ndarray, steps: int = 60, memory: int = 8) -> np.ndarray:
    """Limited-memory quasi-Newton descent with halving line search."""
    f, g = value_and_slope(x)
    past: list[tuple[np.ndarray, np.ndarray, float]] = []
    for _ in range(steps):
        d = -g
        kept = []
        for s, y, rho in reversed(past):
            a = rho * (s @ d)
            kept.append(a)
            d = d - a * y
        if past:
            s, y, _ = past[-1]
            d = d * ((s @ y) / (y @ y))
        for (s, y, rho), a in zip(past, reversed(kept)):
            d = d + s * (a - rho * (y @ d))
        slope, t = g @ d, 1.0 if past else min(1.0, 1 / (np.abs(g).sum() + 1e-12))
        if slope > -1e-10:
            break
        while t > 1e-8:
            f2, g2 = value_and_slope(x + t * d)
            if f2 <= f + 1e-4 * t * slope:
                break
            t /= 2
        else:
            break
        s, y = t * d, g2 - g
        if s @ y > 1e-12:
            past = [*past[1 - memory :], (s, y, 1 / (s @ y))]
        x, done, f, g = x + t * d, f - f2 < 1e-7 * max(1.0, abs(f)), f2, g2
        if done:
            break
    return x


def fit(ids: np.ndarray, bounds: np.ndarray, y: np.ndarray, prior: float) -> Model:
    """Weights per bucket: log-count ratio times the coefficient of the scaled feature.

    Beside the features, one number each, only blocks of BLOCK features are in memory.
    """
    if not len(y) or y.min() == y.max():
        return Model(np.zeros(BUCKETS), float(np.log(prior / (1 - prior))))
    names = np.flatnonzero(np.bincount(ids, minlength=BUCKETS) >= 3)
    place = np.full(BUCKETS, len(names), np.int32)  # buckets of fewer rows go to a place of weight 0
    place[names] = np.arange(len(names), dtype=np.int32)
    column, width = place[ids], len(names) + 1
    cuts = [0]
    while cuts[-1] < len(y):
        cuts.append(max(cuts[-1] + 1, int(np.searchsorted(bounds, bounds[cuts[-1]] + BLOCK, "right")) - 1))
    blocks = [(lo, hi, column[bounds[lo] : bounds[hi]], np.diff(bounds[lo : hi + 1])) for lo, hi in zip(cuts[:-1], cuts[1:])]
    total = lambda v: sum(np.bincount(c, np.repeat(v[lo:hi], n), width) for lo, hi, c, n in blocks)
    toxic, other = total(y)[:-1] + 1, total(1 - y)[:-1] + 1
    ratio = np.log(toxic / toxic.sum()) - np.log(other / other.sum())
    sign, power = 2.0 * y - 1, L2 / len(names) ** 0.5

    def loss(w):
        scaled, z = np.append(w[:-1] * ratio, 0.0), np.empty(len(y))
        for lo, hi, c, n in blocks:
            z[lo:hi] = np.bincount(np.repeat(np.arange(hi - lo), n), scaled[c], hi - lo)
        z = sign * (z + w[-1])
        p = -sign / (1 + np.exp(np.clip(z, -500, 500)))
        slope = np.append(ratio * total(p)[:-1], p.sum()) / len(y)
        slope[:-1] += power * w[:-1]
        return np.logaddexp(0, -z).mean() + power * (w[:-1] @ w[:-1]) / 2, slope

    w = minimise(loss, np.zeros(len(names) + 1))
    weights = np.zeros(BUCKETS)
    weights[names] = w[:-1] * ratio
    share = y.mean()
    return Model(weights, float(w[-1] + np.log(prior / (1 - prior)) - np.log(share / (1 - share))))


def _fit_task(prior: float):
    """All rows of the sample in one task, its weights out: (bucket, weight), the intercept at -1."""

    def run(batches):
        parts = [(b.column("ids"), b.column("toxic").to_numpy()) for b in batches if b.num_rows]
        ids = np.concatenate([p.flatten().to_numpy() for p, _ in parts]) if parts else np.zeros(0, np.int32)
        sizes = np.concatenate([np.diff(p.offsets.to_numpy()) for p, _ in parts]) if parts else np.zeros(0, np.int64)
        y = np.concatenate([t for _, t in parts]).astype(float) if parts else np.zeros(0)
        parts.clear()
        weights, intercept = fit(ids, np.concatenate(([0], np.cumsum(sizes))), y, prior)
        used = np.flatnonzero(weights)
        yield pa.RecordBatch.from_arrays([pa.array(np.append(used, -1)), pa.array(np.append(weights[used], intercept))], names=["bucket", "weight"])
        tidy()

    return run


def within(sizes: list[tuple[int, int, int]], most: int) -> list[int]:
    """The ids of (order, id, n) rows that come first in the order and have at most `most` together."""
    sizes = sorted(sizes)
    upto = np.cumsum([n for _, _, n in sizes])
    return [i for (_, i, _), end in zip(sizes, upto) if end <= most]


def train(docs: DataFrame, labels: DataFrame, rows: int = TRAIN_ROWS, most: int = TRAIN_FEATURES) -> Model:
    """Fit on about `rows` labelled documents outside the held-out fold, with at most `most` features.

    The fit is one task over the staged features; the driver gets a number per row of the
    sample and the weights, at most BUCKETS.
    """
    ours = labelled(labels, "toxic")
    sizes = {r["toxic"]: r["n"] for r in ours.groupBy("toxic").agg(F.count("*").alias("n")).collect()}  # two rows
    n1, n0 = sizes.get(1, 0), sizes.get(0, 0)
    mark = F.pmod(F.xxhash64(F.lit("toxicity"), "doc_id"), F.lit(1 << 30))
    u = mark / F.lit(float(1 << 30))
    rate = F.when(F.col("toxic") == 1, min(1.0, rows / 2 / max(n1, 1))).otherwise(min(1.0, rows / 2 / max(n0, 1)))
    found = texts_of(docs, ours.filter(u < rate), "toxic")
    found = Staged(by_batches(found, _features, f"doc_id {dict(found.dtypes)['doc_id']}, toxic int, n int, ids array<int>"), "features")
    listed = found.df.select("toxic", mark.alias("mark"), "doc_id", "n").collect()  # a row per sampled document
    kept = found.df
    if sum(r["n"] for r in listed) > most:
        chosen = [i for label in (0, 1) for i in within([(r["mark"], r["doc_id"], r["n"]) for r in listed if r["toxic"] == label], most // 2)]
        names = docs.sparkSession.createDataFrame([(i,) for i in chosen], f"doc_id {dict(found.df.dtypes)['doc_id']}")
        kept = kept.join(F.broadcast(names), "doc_id", "left_semi")
    prior = (n1 + 0.5) / (n1 + n0 + 1)
    ordered = kept.select("doc_id", "toxic", "ids").coalesce(1).sortWithinPartitions("doc_id").select("toxic", "ids")
    fitted = by_batches(ordered, _fit_task(prior), "bucket long, weight double").toArrow()
    found.drop()
    bucket, weight = fitted.column("bucket").to_numpy(), fitted.column("weight").to_numpy()
    weights = np.zeros(BUCKETS)
    weights[bucket[bucket >= 0]] = weight[bucket >= 0]
    intercept = float(weight[bucket < 0][0]) if (bucket < 0).any() else float(np.log(prior / (1 - prior)))
    return Model(weights, intercept)


def score(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, held_out, score and predicted of every row; only the text is used."""
    weights, intercept = model
    kind = dict(docs.dtypes)["doc_id"]

    def run(batches):
        take = Extractor()
        for batch in batches:
            z = np.array([weights[take(t.as_py() or "")].sum() for t in batch.column("text")]) + intercept
            s = 1 / (1 + np.exp(-np.clip(z, -500, 500)))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("held_out"), pa.array(s, pa.float64()), pa.array((s >= 0.5).astype(np.int32))], names=["doc_id", "held_out", "score", "predicted"])
        take.known.clear()
        tidy()

    return by_batches(docs.select("doc_id", held_out().alias("held_out"), "text"), run, f"doc_id {kind}, held_out boolean, score double, predicted int")


def op7(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = parquet(spark, sf_dir, "documents")
    return score(docs, train(docs, parquet(spark, sf_dir, "labels")))
