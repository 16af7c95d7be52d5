"""Quality rules: a linear-chain conditional random field over the lines of a text.

Every line gets a label, content or boilerplate, by Viterbi decoding; the share of bytes
in content lines decides whether the text is kept. The field has a weight per label and line
feature and a weight per pair of neighbouring labels. It is trained by maximum likelihood on
lines of a bounded sample of labelled documents: lines of good documents start as content,
lines of bad ones as boilerplate, and bad documents' lines are decoded and learned again once.
All lines of a sampled document are read.

Base rules come first: a text of fewer than 10 words, or with over 20% of its words in 5-word
windows that repeat, fails whatever its lines are.

Defined cases: null and empty texts have no words, fail the base rules and have share 0; lines
without a word have no label; without labelled documents every line is content; of several
labels of a document the highest counts, of several texts the first in order; repeated rows get
equal results; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bandsample.llm.common import _BYTE, _span_hash, by_batches, labelled, parquet, pieces, texts_of, windows, Words
from bandsample.llm.toxicity import minimise

TRAIN_DOCS = 3000
PADDED = 64  # texts of up to this many lines are padded alike in training, then of up to 4, 16 ... times as many
LEAST_SHARE = 0.5
FEATURES = ("bias", "upper", "symbols", "bars", "digits", "bangs", "short", "long", "word_length", "no_end", "repeated", "first", "non_ascii", "quotes")
_CLASS = {name: np.zeros(256, bool) for name in ("upper", "lower", "symbols", "bars", "digits", "bangs", "quotes")}
for _name, _chars in (("upper", "ABCDEFGHIJKLMNOPQRSTUVWXYZ"), ("lower", "abcdefghijklmnopqrstuvwxyz"), ("symbols", "#*$%&<>"), ("bars", "|"), ("digits", "0123456789"), ("bangs", "!"), ("quotes", "\"'=_@/\\{}[]")):
    _CLASS[_name][[ord(c) for c in _chars]] = True
_SYMBOL = np.zeros(256, bool)
_SYMBOL[[ord(c) for c in "#*$%&|<>"]] = True


class Model(NamedTuple):
    state: np.ndarray  # features: score of content minus score of boilerplate
    step: np.ndarray  # 2 x 2: score of a label after another


class Lines:
    """Lines (parts between newlines) of a run of texts that hold a word, with features."""

    def __init__(self, words: Words):
        raw, off = words.bytes, words.offsets
        edge = np.zeros(len(raw) + 1, bool)
        edge[off] = True
        newline = np.flatnonzero(raw == 10)
        starts = np.unique(np.concatenate([off[:-1][np.diff(off) > 0], newline + 1]))
        starts = starts[starts < len(raw)]
        ends = np.append(starts[1:], len(raw))
        # a line ends before its newline, or where its text ends
        closed = (ends > starts) & (raw[np.maximum(ends - 1, 0)] == 10)
        ends = ends - closed
        a, b = np.searchsorted(words.starts, starts), np.searchsorted(words.starts, ends)
        keep = b > a
        self.starts, self.ends = starts[keep], ends[keep]
        self.n_words = (b - a)[keep]
        self.doc = np.searchsorted(off, self.starts, "right") - 1
        self.first = np.searchsorted(self.doc, np.arange(len(off)))
        h = _span_hash(_BYTE[raw], self.starts, self.ends, 0x9E3779B97F4A7C15)
        order = np.lexsort((self.starts, h, self.doc))
        again = np.zeros(len(h), bool)
        again[1:] = (h[order][1:] == h[order][:-1]) & (self.doc[order][1:] == self.doc[order][:-1])
        self.repeat = np.zeros(len(h), bool)
        self.repeat[order] = again
        self.raw = raw
        self.last = raw[words.ends[np.maximum(b[keep] - 1, 0)] - 1] if len(self.starts) else raw[:0]

    def count(self, flag: np.ndarray) -> np.ndarray:
        sums = np.concatenate(([0], np.cumsum(flag, dtype=np.int64)))
        return sums[self.ends] - sums[self.starts]

    def features(self, words: Words) -> np.ndarray:
        raw, n = self.raw, len(self.starts)
        x = np.zeros((n, len(FEATURES)))
        if not n:
            return x
        tail = (raw & 0xC0) == 0x80
        latin = np.zeros(len(raw), bool)
        latin[1:] = raw[:-1] == 0xC3
        upper = _CLASS["upper"][raw] | (latin & (raw >= 0x80) & (raw <= 0x9E))
        lower = _CLASS["lower"][raw] | (latin & (raw >= 0x9F))
        size = np.maximum(self.count(~tail), 1)
        up, low, n_words = self.count(upper), self.count(lower), self.n_words
        x[:, 0] = 1
        x[:, 1] = up / np.maximum(up + low, 1)
        for j, name in ((2, "symbols"), (3, "bars"), (4, "digits"), (5, "bangs"), (13, "quotes")):
            x[:, j] = np.minimum(self.count(_CLASS[name][raw]) / n_words, 1)
        x[:, 6] = n_words < 4
        x[:, 7] = np.minimum(np.log1p(n_words) / 5, 1)
        x[:, 8] = np.minimum(size / n_words / 20, 1)
        x[:, 9] = ~np.isin(self.last, [ord(c) for c in ".?!:;\")"])
        x[:, 10] = self.repeat
        x[:, 11] = self.starts == words.offsets[self.doc]
        x[:, 12] = self.count(tail) / size
        return x


def base_measures(words: Words, lines: Lines) -> dict[str, np.ndarray]:
    """word_chars, n_symbols, n_dup_lines, n_repeat_words, n_words of each text."""
    off, n = words.offsets, len(words.n_words)
    per = lambda flag: np.diff(np.concatenate(([0], np.cumsum(flag, dtype=np.int64)))[off])
    space = np.isin(words.bytes, [9, 10, 11, 12, 13, 32])
    out = {"n_words": words.n_words.astype(np.int64), "word_chars": per(~space & ((words.bytes & 0xC0) != 0x80)), "n_symbols": per(_SYMBOL[words.bytes])}
    out["n_dup_lines"] = np.bincount(lines.doc[lines.repeat], minlength=n).astype(np.int64)
    h = words.hashes()
    start = np.flatnonzero(np.repeat(words.first[1:], words.n_words) - np.arange(len(h)) >= 5)
    turn = np.zeros(len(h) + 6, np.int64)
    if len(start):
        w, doc = windows(h, 5)[start], np.searchsorted(words.first, start, "right") - 1
        order = np.lexsort((w, doc))
        same = (w[order][1:] == w[order][:-1]) & (doc[order][1:] == doc[order][:-1])
        twice = np.zeros(len(start), bool)
        twice[1:] |= same
        twice[:-1] |= same
        at = start[order[twice]]
        turn[at] += 1
        turn[at + 5] -= 1
    covered = np.cumsum(turn)[: len(h)] > 0
    out["n_repeat_words"] = np.diff(np.concatenate(([0], np.cumsum(covered, dtype=np.int64)))[words.first])
    return out


def viterbi(state: np.ndarray, step: np.ndarray) -> np.ndarray:
    """The best labels (1 content, 0 boilerplate) of a sequence of content scores."""
    (s00, s01), (s10, s11) = step.tolist()
    back, a, b = [], 0.0, float(state[0])
    for x in state[1:].tolist():
        to0, to1 = b + s10 > a + s00, b + s11 >= a + s01
        back.append((to0, to1))
        a, b = (b + s10 if to0 else a + s00), (b + s11 if to1 else a + s01) + x
    now = b >= a
    labels = [now]
    for to0, to1 in reversed(back):
        now = to1 if now else to0
        labels.append(now)
    return np.array(labels[::-1], bool)


def sequence_loss(x: np.ndarray, y: np.ndarray, mask: np.ndarray, l2: float = 0.01):
    """Penalised negative log-likelihood of padded sequences, with its slope.

    x: sequences x lines x features, y: labels, mask: lines that exist (from the left).
    """
    n, t, d = x.shape

    def value(theta):
        w, step = theta[:d], theta[d:].reshape(2, 2)
        score = np.stack([np.zeros((n, t)), x @ w], 2)
        fore = np.zeros((t, n, 2))
        fore[0] = score[:, 0]
        for i in range(1, t):
            new = np.logaddexp.reduce(fore[i - 1][:, :, None] + step[None], axis=1) + score[:, i]
            fore[i] = np.where(mask[:, i, None], new, fore[i - 1])
        back = np.zeros((t, n, 2))
        for i in range(t - 2, -1, -1):
            new = np.logaddexp.reduce(step[None] + (score[:, i + 1] + back[i + 1])[:, None, :], axis=2)
            back[i] = np.where(mask[:, i + 1, None], new, back[i + 1])
        z = np.logaddexp.reduce(fore[-1], axis=1)
        p1 = np.exp(fore[:, :, 1] + back[:, :, 1] - z[None]).T * mask
        grad_w = np.einsum("nt,ntd->d", (p1 - y) * mask, x)
        grad_step, gold = np.zeros((2, 2)), ((x @ w) * y * mask).sum()
        for i in range(1, t):
            live = mask[:, i]
            pair = np.exp(fore[i - 1][:, :, None] + step[None] + (score[:, i] + back[i])[:, None, :] - z[:, None, None])
            grad_step += pair[live].sum(0)
            np.subtract.at(grad_step, (y[live, i - 1], y[live, i]), 1)
            gold += step[y[live, i - 1], y[live, i]].sum()
        scale = mask.sum()
        grad = np.concatenate([grad_w, grad_step.ravel()]) / scale + l2 * theta
        return (z.sum() - gold) / scale + l2 * theta @ theta / 2, grad

    return value


def _line_rows(batches):
    for whole in batches:
        for batch in pieces(whole, "text"):
            words = Words(batch.column("text"))
            lines = Lines(words)
            x = lines.features(words)
            for i, q in enumerate(batch.column("quality").to_pylist()):
                a, b = lines.first[i], lines.first[i + 1]
                if b > a:
                    yield pa.RecordBatch.from_arrays([pa.array([q], pa.int32()), pa.array([x[a:b].ravel().tolist()], pa.list_(pa.float64()))], names=["quality", "x"])


def summed_loss(parts: list[tuple[np.ndarray, np.ndarray, np.ndarray]], l2: float = 0.01):
    """`sequence_loss` of all sequences, which are padded to the longest of their part only."""
    values = [sequence_loss(x, y, mask, 0.0) for x, y, mask in parts]
    share = np.array([mask.sum() for _, _, mask in parts], float)
    share /= share.sum()

    def value(theta):
        loss, grad = l2 * theta @ theta / 2, l2 * theta
        for s, f in zip(share, values):
            a, b = f(theta)
            loss, grad = loss + s * a, grad + s * b
        return loss, grad

    return value


def fit(rows: list[tuple[int, np.ndarray]]) -> Model:
    d = len(FEATURES)
    good = np.array([q == 1 for q, _ in rows])
    if not len(rows) or good.all() or not good.any():
        return Model(np.eye(d)[0] * 10, np.zeros((2, 2)))
    by_length: dict[int, list[int]] = {}
    for i, (_, v) in enumerate(rows):
        width = PADDED
        while width < len(v):
            width *= 4
        by_length.setdefault(width, []).append(i)
    parts = []
    for members in by_length.values():
        t = max(len(rows[i][1]) for i in members)
        x, mask = np.zeros((len(members), t, d)), np.zeros((len(members), t), bool)
        for j, i in enumerate(members):
            v = rows[i][1]
            x[j, : len(v)], mask[j, : len(v)] = v, True
        parts.append((x, np.repeat(good[members][:, None], t, 1).astype(np.int64), mask))
    theta = np.zeros(d + 4)
    for turn in range(2):
        theta = minimise(summed_loss(parts), theta, steps=40)
        model = Model(theta[:d], theta[d:].reshape(2, 2))
        for (x, y, mask), members in zip(parts, by_length.values()) if not turn else []:
            for i in np.flatnonzero(~good[members]):
                n = int(mask[i].sum())
                y[i, :n] = viterbi(x[i, :n] @ model.state, model.step)
                if y[i, :n].all():  # a bad document has a bad line: its least likely content
                    y[i, (x[i, :n] @ model.state).argmin()] = 0
    return model


def train(docs: DataFrame, labels: DataFrame, rows: int = TRAIN_DOCS) -> Model:
    """Fit on at most about `rows` documents labelled for quality, outside the held-out fold."""
    ours = labelled(labels, "quality")
    sizes = {r["quality"]: r["n"] for r in ours.groupBy("quality").agg(F.count("*").alias("n")).collect()}  # two rows
    u = F.pmod(F.xxhash64(F.lit("quality"), "doc_id"), F.lit(1 << 30)) / F.lit(float(1 << 30))
    rate = F.when(F.col("quality") == 1, min(1.0, rows / 2 / max(sizes.get(1, 0), 1))).otherwise(min(1.0, rows / 2 / max(sizes.get(0, 0), 1)))
    texts = texts_of(docs, ours.filter(u < rate), "quality")
    found = by_batches(texts, _line_rows, "quality int, x array<double>").toArrow()
    return fit([(q.as_py(), np.array(x.as_py()).reshape(-1, len(FEATURES))) for q, x in zip(found.column("quality"), found.column("x"))])


SCHEMA = "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, content_share double"


def judge(docs: DataFrame, model: Model, least_share: float = LEAST_SHARE) -> DataFrame:
    """doc_id, the base measures, base_failed, content_share and kept of every row."""
    kind = dict(docs.dtypes)["doc_id"]
    names = [x.split()[0] for x in SCHEMA.split(", ")]

    def run(batches):
        for whole in batches:
            for batch in pieces(whole, "text"):
                words = Words(batch.column("text"))
                lines = Lines(words)
                out = base_measures(words, lines)
                score = lines.features(words) @ model.state
                size = lines.ends - lines.starts
                share = np.zeros(len(words.n_words))
                for i in np.flatnonzero(np.diff(lines.first)):
                    a, b = lines.first[i], lines.first[i + 1]
                    share[i] = size[a:b][viterbi(score[a:b], model.step)].sum() / size[a:b].sum()
                out["base_failed"] = (out["n_words"] < 10) | (100 * out["n_repeat_words"] > 20 * out["n_words"])
                out["kept"] = ~out["base_failed"] & (share >= least_share)
                out["content_share"] = share
                yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *(pa.array(out[n]) for n in names)], names=["doc_id", *names])

    return by_batches(docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")), run, f"doc_id {kind}, {SCHEMA}")


def op9(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = parquet(spark, sf_dir, "documents")
    return judge(docs, train(docs, parquet(spark, sf_dir, "labels")))
