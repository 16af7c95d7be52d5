"""SentencePiece encoding by forward filtering and backward sampling, with lossless decoding.

The pieces of a model file span a lattice over the text (a space is U+2581, one is put in
front; characters without a piece go through byte pieces). Forward filtering sums the weights
of all segmentations up to each position; backward sampling draws the last piece, then the one
before it, and so on, so a segmentation is drawn with its probability (in steps of 2^-28). No
piece reaches over the border in front of a space mark that follows another character, nor from
a letter into certain marks, so the lattice falls apart at these borders: each distinct part is
filtered once and drawn wherever it occurs, all occurrences of a batch at a time. Long parts, as
texts without spaces are, fall apart further wherever no piece goes across.

The piece drawn before a position is hashed from seed, row key, part and position: a rerun or a
retried task draws the same.

A model made by pair merging has ranks as scores; a piece of rank r gets weight
(r + 1) ** -alpha. Scores of a unigram model are taken as log-probabilities times alpha.

Defined cases: null and empty texts have no pieces and decode to the empty text; U+2581 in a
text goes through byte pieces, so that it does not come back as a space; repeated rows are cut
alike; an empty table gives an empty result; `encode` keeps the other columns, and its own
names win over clashing ones.
"""

from __future__ import annotations

import hashlib
import math
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bandsample.llm.common import _powers, by_batches, mix, parquet, pieces, tidy

MODEL = "/opt/tokenizers/piece_bpe_32k.model"
SEED = 7
ALPHA = 1.0
MARK, LITERAL = "▁", "\ud800"  # a lone surrogate stands for U+2581 of the text
BYTE_WEIGHT = -12.0
RAW = 1 << 21
GRID = float(1 << 28)
MOST_NODES = 1 << 23
#: Parts of more characters are cut where no piece goes across; longer segments are filtered one by one.
SPLIT, LONG = 32, 128
#: Distinct parts whose lattices a task keeps between batches.
MEMORY = 80_000
#: Parts that are filtered at once.
AT_ONCE = 10_000
LETTER = r"[^\W\d_]"


class Vocabulary:
    """Pieces with log-weights, byte pieces, and the bytes that each id stands for."""

    def __init__(self, path: str = MODEL, alpha: float = ALPHA):
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        self.ids: dict[str, int] = {}
        self.weight: dict[str, float] = {}
        self.byte_id, self.raw = [-1] * 256, []
        scores = [model.get_score(i) for i in range(model.get_piece_size())]
        ranked = min(scores) < -1000  # merge ranks, not log-probabilities
        for i, s in enumerate(scores):
            piece = model.id_to_piece(i)
            if model.is_byte(i):
                self.byte_id[int(piece[1:-1], 16)] = i
                self.raw.append(bytes([int(piece[1:-1], 16)]))
            elif model.is_control(i) or model.is_unknown(i) or model.is_unused(i):
                self.raw.append(b"")
            else:
                self.ids[piece] = i
                self.weight[piece] = -alpha * float(np.log1p(max(-s, 0))) if ranked else alpha * s
                self.raw.append(piece.replace(MARK, " ").encode())
        if min(self.byte_id) < 0:
            raise ValueError("lossless coding needs a piece for every byte")
        if any(re.search("[^▁]▁", p) for p in self.ids):
            raise ValueError("a piece reaches over a space mark")
        self.longest = max(map(len, self.ids))
        # no piece goes from a letter into one of these marks, so parts may end there too
        follows = re.compile(f"{LETTER}([!-/:-@\\[-`{{-~])")
        seen = {m for p in self.ids for m in follows.findall(p)} | {"_", "\\"}
        marks = [m for m in map(chr, range(33, 127)) if not m.isalnum() and m not in seen]
        ends = "".join(map(re.escape, marks))
        stop = f"▁*+[^▁\n{ends}]++(?<={LETTER})(?=[{ends}])|" if marks else ""
        self.parts = re.compile(f"{stop}▁*[^▁\n]+|▁+|\n")


class PieceTable:
    """Finds the piece of any span of code points: an open-addressed table of span hashes."""

    BITS = 20

    def __init__(self, vocabulary: Vocabulary):
        names = list(vocabulary.ids)
        code, starts = code_points(names)
        ends = np.append(starts[1:], len(code))
        self.longest = vocabulary.longest
        self.key = Spans(code).hashes(starts, ends)
        self.id = np.array([vocabulary.ids[p] for p in names], np.int32)
        self.weight = np.array([vocabulary.weight[p] for p in names])
        self.single = np.zeros(0x110001, bool)
        self.single[[ord(p) for p in names if len(p) == 1]] = True
        self.slots = np.full(1 << self.BITS, -1, np.int32)
        for i, k in enumerate(self.key.tolist()):
            at = k & (1 << self.BITS) - 1
            while self.slots[at] >= 0:
                at = at + 1 & (1 << self.BITS) - 1
            self.slots[at] = i
        self.lengths = np.unique(ends - starts)

    def find(self, key: np.ndarray) -> np.ndarray:
        """The entry of each hash, -1 where no piece has it."""
        at = (key & np.uint64((1 << self.BITS) - 1)).astype(np.int64)
        out = self.slots[at]
        open_ = np.flatnonzero(out >= 0)
        open_ = open_[self.key[out[open_]] != key[open_]]
        while len(open_):
            at[open_] = at[open_] + 1 & (1 << self.BITS) - 1
            out[open_] = self.slots[at[open_]]
            open_ = open_[out[open_] >= 0]
            open_ = open_[self.key[out[open_]] != key[open_]]
        return out


def code_points(parts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """(code points of all parts, where each starts)."""
    code = np.frombuffer("".join(parts).encode("utf-32-le", "surrogatepass"), np.uint32)
    return code, np.concatenate(([0], np.cumsum([len(p) for p in parts])[:-1])).astype(np.int64)


class Spans:
    """Hashes of any spans of code points, from one prefix sum."""

    def __init__(self, code: np.ndarray):
        up, self.down = _powers(0x9E3779B97F4A7C15, len(code) + 1)
        self.sums = np.zeros(len(code) + 1, np.uint64)
        np.cumsum(mix(code.astype(np.uint64) + np.uint64(1)) * up[: len(code)], out=self.sums[1:])

    def hashes(self, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        h = (self.sums[ends] - self.sums[starts]) * self.down[starts] + (ends - starts).astype(np.uint64)
        h *= np.uint64(0x9E3779B97F4A7C15)
        return h ^ (h >> np.uint64(29))


class Lattices:
    """Filtered lattices of many parts at once.

    Node base[i] + p is position p of part i. Incoming edges of a node follow each other in
    `upto` (node + cumulated probability), `before` (node before, -1: the start) and `piece`
    (id, or RAW + code point for a character without a piece).

    Parts of over SPLIT characters fall into segments at the nodes that no piece goes across:
    every segmentation passes these, so segments are filtered and drawn apart. Segments of
    up to LONG characters are filtered all at once, position by position; longer ones, whose
    pieces overlap all the way, one after the other.
    """

    def __init__(self, parts: list[str], table: PieceTable, offset: int = 0):
        code, starts = code_points(parts)
        size = np.diff(np.append(starts, len(code)))
        owner = np.repeat(np.arange(len(parts)), size)
        place = np.arange(len(code)) - starts[owner]
        left = size[owner] - place
        base = starts + np.arange(len(parts))  # one more node than characters in each part
        froms, tos, ids, weights = [], [], [], []
        spans = Spans(code)
        at = np.arange(len(code))
        for n in table.lengths:
            at = at[left[at] >= n]
            if not len(at):
                break
            found = table.find(spans.hashes(at, at + n))
            hit = found >= 0
            froms.append(at[hit] + owner[at[hit]])
            tos.append(froms[-1] + n)
            ids.append(table.id[found[hit]])
            weights.append(table.weight[found[hit]])
        raw = np.flatnonzero(~table.single[np.minimum(code, 0x110000)])
        froms.append(raw + owner[raw])
        tos.append(froms[-1] + 1)
        ids.append((code[raw] + RAW).astype(np.int32))
        width = 1 + (code[raw] > 0x7F).astype(int) + (code[raw] > 0x7FF) + (code[raw] > 0xFFFF)
        weights.append(BYTE_WEIGHT * width)
        a, b, k, w = map(np.concatenate, (froms, tos, ids, weights))
        # edges by node (sorted runs, one for each length, merge fast), then nodes by position
        order = np.argsort(b, kind="stable")
        a, b, k, w = a[order], b[order], k[order], w[order]
        first = np.flatnonzero(np.diff(b, prepend=-1))
        count = np.diff(np.append(first, len(b)))
        node = b[first]
        nodes = len(code) + len(parts)
        cut = np.zeros(nodes, bool)
        long_part = size > SPLIT
        if long_part.any():
            turn = np.bincount(a + 1, minlength=nodes + 1) - np.bincount(b, minlength=nodes + 1)
            cut = (np.cumsum(turn)[:nodes] == 0) & np.repeat(long_part, size + 1)
        cut[base] = cut[base + size] = True
        ends = np.flatnonzero(cut)
        inner = np.ones(nodes, bool)
        inner[base] = False
        self.ends = ends[inner[ends]]  # of segments
        self.lengths = self.ends - ends[np.searchsorted(ends, self.ends) - 1]
        start = ends[np.searchsorted(ends, node) - 1]
        position = node - start
        in_long = np.repeat(self.lengths, self.lengths) > LONG  # of every node but the bases
        total = np.zeros(nodes)
        mass = np.zeros(len(a))
        short = np.flatnonzero(~in_long)
        longest = int(position[short].max(initial=0))
        turn = short[np.argsort(position[short].astype(np.uint16), kind="stable")]
        limits = np.searchsorted(position[turn], np.arange(1, longest + 2))
        for lo, hi in zip(limits[:-1], limits[1:]):  # all nodes of one position at a time
            here = turn[lo:hi]
            n = count[here]
            begin = np.cumsum(n) - n
            at = np.repeat(first[here] - begin, n) + np.arange(int(n.sum()))
            v = total[a[at]] + w[at]
            top = np.maximum.reduceat(v, begin)
            e = np.exp(v - np.repeat(top, n))
            sums = np.add.reduceat(e, begin)
            total[node[here]] = np.where(cut[node[here]], 0.0, top + np.log(sums))
            c = np.cumsum(e / np.repeat(sums, n))
            mass[at] = c - np.repeat(np.concatenate(([0.0], c))[begin], n)
        for end, length in zip(self.ends[self.lengths > LONG].tolist(), self.lengths[self.lengths > LONG].tolist()):
            j = int(np.searchsorted(node, end))
            lo, hi = first[j - length + 1], first[j] + count[j]
            mass[lo:hi] = filtered((a[lo:hi] - (end - length)).tolist(), w[lo:hi].tolist(), count[j - length + 1 : j + 1].tolist())
        last = np.zeros(len(b), bool)
        last[first + count - 1] = True
        # on a grid that a double holds exactly beside any node number: a draw does not depend
        # on what else is in the table
        self.upto = np.where(last, 1.0, np.floor(np.minimum(mass, 1.0) * GRID) / GRID) + (b + offset)
        self.before = np.where(cut[a], -1, a + offset).astype(np.int32)
        self.piece = k
        self.base = base + offset
        self.many = np.diff(np.searchsorted(self.ends, np.append(base, nodes)))
        self.ends = self.ends + offset
        self.nodes = nodes


def filtered(before: list[int], weight: list[float], count: list[int]) -> list[float]:
    """Cumulated probabilities of the incoming edges of the nodes 1, 2, ... of one segment."""
    total, mass, e = [0.0], [], 0
    for n in count:
        v = [total[before[i]] + weight[i] for i in range(e, e + n)]
        e += n
        top = max(v)
        odds = [math.exp(x - top) for x in v]
        whole, upto = sum(odds), 0.0
        for x in odds:
            upto += x / whole
            mass.append(upto)
        total.append(top + math.log(whole))
    return mass


def spread(first: np.ndarray, many: np.ndarray) -> np.ndarray:
    """first[i], first[i] + 1, ... (many[i] numbers) for every i."""
    return np.repeat(first - (np.cumsum(many) - many), many) + np.arange(int(many.sum()))


class Numbers(dict):
    """Numbers for parts in the order they come; `new` are those since it was last emptied."""

    def __init__(self):
        super().__init__()
        self.new: list[str] = []

    def __missing__(self, part: str) -> int:
        self.new.append(part)
        n = self[part] = len(self)
        return n


class Sampler:
    """Lattices of the parts met so far, laid out so that a draw is one binary search."""

    def __init__(self, vocabulary: Vocabulary, seed: int = SEED):
        self.vocabulary, self.table = vocabulary, PieceTable(vocabulary)
        self.seed = mix(np.array([seed], np.uint64))
        self.clear()

    def clear(self) -> None:
        self.known = Numbers()
        #: by edge: upto, before, piece; by segment: ends, lengths; by part: base, first, many (segments)
        kinds = {"upto": float, "before": np.int32, "piece": np.int32, "ends": np.int64, "lengths": np.int64, "base": np.int64, "first": np.int64, "many": np.int64}
        self.room = {name: np.zeros(0, kind) for name, kind in kinds.items()}
        for name, room in self.room.items():
            setattr(self, name, room)
        self.nodes, self.uses = 0, np.zeros(0, np.int64)

    def forget(self) -> None:
        """Keep the parts that came more than once; nothing if these are many too."""
        keep = np.flatnonzero(self.uses > 1)
        if not 0 < len(keep) < MEMORY // 2:
            return self.clear()
        names = list(self.known)
        names = [names[i] for i in keep.tolist()]
        size = np.fromiter(map(len, names), np.int64, len(names))
        base, many = self.base[keep], self.many[keep]
        lo, hi = (np.searchsorted(self.upto, x, "right") for x in (base, base + size + 1))
        n = hi - lo
        if (size + 1).sum() > MOST_NODES // 2:
            return self.clear()
        at = np.repeat(lo - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
        segment = spread(self.first[keep], many)
        shift = base - (np.cumsum(size + 1) - (size + 1))
        moved = np.repeat(shift, n)
        kept = {
            "upto": self.upto[at] - moved,
            "before": np.where(self.before[at] < 0, -1, self.before[at] - moved).astype(np.int32),
            "piece": self.piece[at],
            "ends": self.ends[segment] - np.repeat(shift, many),
            "lengths": self.lengths[segment],
            "base": base - shift,
            "first": np.cumsum(many) - many,
            "many": many,
        }
        self.clear()
        self.known.update(zip(names, range(len(names))))
        for name, values in kept.items():
            self.room[name] = values
            setattr(self, name, values)
        self.nodes, self.uses = int((size + 1).sum()), np.ones(len(names), np.int64)

    def add(self, parts: list[str]) -> None:
        made = Lattices(parts, self.table, self.nodes)
        made.first = len(self.ends) + np.cumsum(made.many) - made.many
        for name in self.room:
            old, more = getattr(self, name), getattr(made, name)
            room, n = self.room[name], len(old) + len(more)
            if n > len(room):
                room = self.room[name] = np.empty(n + n // 4, room.dtype)
                room[: len(old)] = old
            room[len(old) : n] = more
            setattr(self, name, room[:n])
        self.nodes += made.nodes

    def cut(self, texts: list[str], keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts one after the other, bounds of each text)."""
        found: list[str] = []
        size, parts = [], self.vocabulary.parts.findall
        for t in texts:
            own = parts(MARK + t.replace(MARK, LITERAL).replace(" ", MARK)) if t else []
            size.append(len(own))
            found += own
        if len(self.known) > MEMORY or self.nodes > MOST_NODES:
            self.forget()
        first = np.concatenate(([0], np.cumsum(np.array(size, np.int64))))
        part = np.fromiter(map(self.known.__getitem__, found), np.int64, len(found))
        new, self.known.new = self.known.new, []
        for i in range(0, len(new), AT_ONCE):
            self.add(new[i : i + AT_ONCE])
        uses = np.bincount(part, minlength=len(self.known))
        uses[: len(self.uses)] += self.uses
        self.uses = uses
        place = (np.arange(len(part)) - np.repeat(first[:-1], size)).astype(np.uint64)
        salt = mix(np.repeat(mix(keys.astype(np.uint64) ^ self.seed), size) + place) - self.base[part].astype(np.uint64)
        many = self.many[part]
        chains = np.concatenate(([0], np.cumsum(many)))
        if chains[-1] == len(part):  # a segment each, as in almost all batches
            segment = self.first[part]
        else:
            segment, salt = spread(self.first[part], many), np.repeat(salt, many)
        steps, drawn, turn = np.zeros(len(segment), np.int64), [], 0
        walks = {}
        for i in np.flatnonzero(self.lengths[segment] > LONG).tolist():
            walks[i] = self.walk(int(self.ends[segment[i]]), int(self.lengths[segment[i]]), salt[i])
            steps[i] = len(walks[i])
        # equal parts side by side: their searches stay in the same corner of the table
        live = np.argsort(segment, kind="stable")
        if walks:
            live = live[self.lengths[segment[live]] <= LONG]
        node, salt = self.ends[segment[live]], salt[live]
        while len(live):
            e = self.draw(node, salt)
            drawn.append((live, self.piece[e]))
            node = self.before[e]
            go = node >= 0
            steps[live[~go]] = turn + 1
            live, node, salt = live[go], node[go], salt[go]
            turn += 1
        last = np.cumsum(steps)
        out = np.zeros(int(last[-1]) if len(last) else 0, np.int32)
        for i, (chain, ids) in enumerate(drawn):
            out[last[chain] - 1 - i] = ids
        for i, ids in walks.items():
            out[last[i] - len(ids) : last[i]] = ids
        return self.bytes_of(out, np.concatenate(([0], last))[chains[first]])

    def draw(self, node: np.ndarray, salt: np.ndarray) -> np.ndarray:
        """The incoming edge drawn for each node, from its occurrence's salt and its place in the part."""
        u = ((mix(salt + node.astype(np.uint64)) >> np.uint64(36)).astype(np.float64) + 0.5) / GRID
        return np.searchsorted(self.upto, node + u, "right")  # the edge whose range holds u

    def walk(self, end: int, length: int, salt: np.uint64) -> list[int]:
        """Pieces of a long segment: an edge is drawn for every node at once, then the path is followed."""
        nodes = np.arange(end - length + 1, end + 1)
        e = self.draw(nodes, np.full(length, salt))
        before, piece, at, out = (self.before[e] - nodes[0]).tolist(), self.piece[e].tolist(), length - 1, []
        while at >= 0:
            out.append(piece[at])
            at = before[at]
        return out[::-1]

    def bytes_of(self, ids: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Characters without a piece become the pieces of their UTF-8 bytes."""
        at = np.flatnonzero(ids >= RAW)
        if not len(at):
            return ids, bounds
        text = [MARK if x == ord(LITERAL) else chr(x) for x in (ids[at] - RAW).tolist()]
        raw = [[self.vocabulary.byte_id[b] for b in c.encode()] for c in text]
        width = np.ones(len(ids), np.int64)
        width[at] = [len(r) for r in raw]
        start = np.concatenate(([0], np.cumsum(width)))
        out = np.repeat(ids, width)
        spans = np.repeat(start[at] - np.concatenate(([0], np.cumsum(width[at])[:-1])), width[at]) + np.arange(int(width[at].sum()))
        out[spans] = [b for r in raw for b in r]
        return out, start[bounds]


def decode_ids(ids: list[int], raw: list[bytes]) -> str:
    return b"".join([raw[i] for i in ids])[1:].decode()


def encode(docs: DataFrame, key: str = "doc_id", text: str = "text", vocabulary: Vocabulary | None = None, seed: int = SEED) -> DataFrame:
    """`docs` with piece_ids, n_pieces, ids_sha256 (of little-endian 32-bit ids) and lossless."""
    vocabulary = vocabulary or Vocabulary()
    added = ("piece_ids", "n_pieces", "ids_sha256", "lossless")
    kept = [c for c in docs.columns if c not in added]
    at = kept.index(text)
    free = "_key"
    while free.lower() in {c.lower() for c in kept}:
        free += "_"
    rows = docs.select(*[docs[c] for c in kept], F.xxhash64(docs[key]).alias(free))
    schema = ", ".join(f"`{n}` {t}" for n, t in docs.select(*[docs[c] for c in kept]).dtypes) + ", piece_ids array<int>, n_pieces int, ids_sha256 string, lossless boolean"

    def run(batches):
        sampler, raw = Sampler(vocabulary, seed), vocabulary.raw
        for whole in batches:
            for batch in pieces(whole, at, 1 << 19):  # by place: other columns may have any name
                texts = [t or "" for t in batch.column(at).to_pylist()]
                ids, bounds = sampler.cut(texts, batch.column(len(kept)).to_numpy())
                sha, same = [], []
                for t, a, b in zip(texts, bounds[:-1], bounds[1:]):
                    own = ids[a:b]
                    sha.append(hashlib.sha256(own.tobytes()).hexdigest())
                    same.append(decode_ids(own.tolist(), raw) == t)
                lists = pa.ListArray.from_arrays(pa.array(bounds.astype(np.int32)), pa.array(ids))
                yield pa.RecordBatch.from_arrays([*(batch.column(i) for i in range(len(kept))), lists, pa.array(np.diff(bounds).astype(np.int32)), pa.array(sha, pa.string()), pa.array(same, pa.bool_())], names=[*kept, *added])
        sampler.clear()
        tidy()

    return by_batches(rows, run, schema)


def decode(encoded: DataFrame, ids: str = "piece_ids", vocabulary: Vocabulary | None = None) -> DataFrame:
    """`encoded` with the column `decoded`: the text that the ids stand for (null ids: null)."""
    raw = (vocabulary or Vocabulary()).raw
    kept = [c for c in encoded.columns if c != "decoded"]
    schema = ", ".join(f"`{n}` {t}" for n, t in encoded.select(*kept).dtypes) + ", decoded string"

    def run(batches):
        for batch in batches:
            at = batch.schema.names.index(ids)
            texts = [None if x is None else decode_ids(x, raw) for x in batch.column(at).to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(texts, pa.string())], names=[*kept, "decoded"])

    return by_batches(encoded.select(*kept), run, schema)


def op3(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode(parquet(spark, sf_dir, "documents").select("doc_id", "text")).drop("text")
