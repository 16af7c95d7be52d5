"""Media columns: Matroska read and written as EBML, packet and cue tables.

`packet_table` turns a binary column into one row per frame (track, timestamp, byte range,
lacing, cluster); `cue_table` gives the index. The reader takes elements of unknown size,
skips elements it does not know (Void, CRC-32, tags), and undoes Xiph, EBML and fixed-size
lacing. `mux_pcm` writes bytes losslessly as 8-bit mono PCM.

Defined cases: null or empty media gives no rows; media that ends early gives the packets
before the break and, from `parse`, an error text; a null text is the empty text; repeated
rows give repeated results; extra columns of the input are not touched.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections import Counter
from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from bandsample.llm.common import by_batches

# Fixed values of the container format: element ids.
EBML, SEGMENT = 0x1A45DFA3, 0x18538067
SEEK_HEAD, SEEK, SEEK_ID, SEEK_POSITION = 0x114D9B74, 0x4DBB, 0x53AB, 0x53AC
INFO, TIMESTAMP_SCALE, DURATION = 0x1549A966, 0x2AD7B1, 0x4489
TRACKS, TRACK_ENTRY, TRACK_NUMBER, TRACK_UID, TRACK_TYPE = 0x1654AE6B, 0xAE, 0xD7, 0x73C5, 0x83
CODEC_ID, FLAG_LACING, DEFAULT_DURATION, AUDIO = 0x86, 0x9C, 0x23E383, 0xE1
SAMPLING_FREQUENCY, CHANNELS, BIT_DEPTH = 0xB5, 0x9F, 0x6264
CLUSTER, TIMESTAMP, SIMPLE_BLOCK, BLOCK_GROUP, BLOCK = 0x1F43B675, 0xE7, 0xA3, 0xA0, 0xA1
BLOCK_DURATION, REFERENCE_BLOCK = 0x9B, 0xFB
CUES, CUE_POINT, CUE_TIME, CUE_TRACK_POSITIONS, CUE_TRACK, CUE_CLUSTER = 0x1C53BB6B, 0xBB, 0xB3, 0xB7, 0xF7, 0xF1
MASTERS = frozenset((SEGMENT, INFO, TRACKS, TRACK_ENTRY, AUDIO, CLUSTER, BLOCK_GROUP, CUES, CUE_POINT, CUE_TRACK_POSITIONS))
#: An element of unknown size ends where one of these starts.
TOP = frozenset((SEEK_HEAD, INFO, TRACKS, CLUSTER, CUES, EBML, SEGMENT))
LACING = ("none", "xiph", "fixed", "ebml")

FRAME = 512  # bytes in a frame: 64 ms at 8 kHz
PER_BLOCK, PER_CLUSTER = 8, 64
RATE, FRAME_MS = 8000, 64


class Broken(ValueError):
    """The bytes are not a well-formed element here."""


class Packet(NamedTuple):
    track: int
    timestamp_ns: int
    offset: int
    size: int
    keyframe: bool
    lacing: str
    block_offset: int
    cluster_offset: int


class Media(NamedTuple):
    packets: list[Packet]
    cues: list[tuple[int, int, int]]  # time in ns, track, byte offset of the cluster
    clusters: list[int]
    duration_ns: int
    codecs: dict[int, str]
    error: str | None


# -- reading ------------------------------------------------------------------------


def element_id(data: bytes, at: int) -> tuple[int, int]:
    """The id that starts at `at` (marker bits kept) and the position after it."""
    if at >= len(data) or not data[at]:
        raise Broken(f"no element id at {at}")
    n = 9 - data[at].bit_length()
    if n > 4 or at + n > len(data):
        raise Broken(f"bad element id at {at}")
    return int.from_bytes(data[at : at + n], "big"), at + n


def vint(data: bytes, at: int) -> tuple[int | None, int]:
    """A variable-length number (None: all value bits set, so unknown) and the position after it."""
    if at >= len(data) or not data[at]:
        raise Broken(f"no number at {at}")
    n = 9 - data[at].bit_length()
    if at + n > len(data):
        raise Broken(f"number cut off at {at}")
    full = (1 << 7 * n) - 1
    value = int.from_bytes(data[at : at + n], "big") & full
    return (None if value == full else value), at + n


def signed_vint(data: bytes, at: int) -> tuple[int, int]:
    value, after = vint(data, at)
    n = after - at
    full = (1 << 7 * n) - 1
    return (full if value is None else value) - (full >> 1), after


def unlace(data: bytes, at: int, end: int, kind: int) -> list[tuple[int, int]]:
    """Byte ranges (start, size) of the frames of a block body."""
    if not kind:
        return [(at, end - at)]
    if at >= end:
        raise Broken("laced block without frames")
    count, at = data[at] + 1, at + 1
    sizes: list[int] = []
    if kind == 2:
        if (end - at) % count:
            raise Broken("fixed lacing does not divide the block")
        sizes = [(end - at) // count] * (count - 1)
    elif kind == 1:
        for _ in range(count - 1):
            size = 0
            while at < end and data[at] == 255:
                size, at = size + 255, at + 1
            if at >= end:
                raise Broken("lace sizes cut off")
            sizes.append(size + data[at])
            at += 1
    elif count > 1:
        size, at = vint(data, at)
        sizes.append(size or 0)
        for _ in range(count - 2):
            step, at = signed_vint(data, at)
            sizes.append(sizes[-1] + step)
    sizes.append(end - at - sum(sizes))
    if min(sizes) < 0:
        raise Broken("lace sizes exceed the block")
    out = []
    for size in sizes:
        out.append((at, size))
        at += size
    return out


def elements(data: bytes, at: int = 0, end: int | None = None, depth: int = 0) -> Iterator[tuple[int, int, int, int, int]]:
    """(id, offset, body start, body end, depth) of every element, masters before their content."""
    end = len(data) if end is None else end
    while at < end:
        kind, body = element_id(data, at)
        size, body = vint(data, body)
        if size is None:
            if kind not in (SEGMENT, CLUSTER):
                raise Broken(f"unknown size of element {kind:x} at {at}")
            stop = end if kind == SEGMENT else _open_end(data, body, end)
        else:
            stop = body + size
        if stop > end:
            if kind in MASTERS:  # what is there is read, then the break is told
                yield kind, at, body, end, depth
                yield from elements(data, body, end, depth + 1)
            raise Broken(f"element {kind:x} at {at} ends after its parent")
        yield kind, at, body, stop, depth
        if kind in MASTERS:
            yield from elements(data, body, stop, depth + 1)
        at = stop


def _open_end(data: bytes, at: int, end: int) -> int:
    while at < end:
        kind, body = element_id(data, at)
        if kind in TOP:
            return at
        size, body = vint(data, body)
        if size is None:
            raise Broken("nested element of unknown size")
        at = body + size
    return min(at, end)


def _uint(data: bytes, a: int, b: int) -> int:
    return int.from_bytes(data[a:b], "big")


def parse(data: bytes | None) -> Media:
    packets: list[Packet] = []
    cues: list[tuple[int, int, int]] = []
    clusters: list[int] = []
    codecs: dict[int, str] = {}
    steps: dict[int, int] = {}
    scale, duration, root, stamp, cluster, track = 1_000_000, 0.0, 0, 0, 0, 0
    block, referenced, cue_time, cue_track = 0, False, 0, 0  # block: the first packet of the group
    error = None
    data = bytes(data or b"")
    try:
        for kind, at, a, b, _ in elements(data):
            if kind in (SIMPLE_BLOCK, BLOCK):
                number, p = vint(data, a)
                if p + 3 > b:
                    raise Broken("block header cut off")
                when, flags = struct.unpack_from(">hB", data, p)
                lace = flags >> 1 & 3
                key = bool(flags & 0x80) if kind == SIMPLE_BLOCK else not referenced
                base, step = (stamp + when) * scale, steps.get(number, 0)
                for i, (start, size) in enumerate(unlace(data, p + 3, b, lace)):
                    packets.append(Packet(number, base + i * step, start, size, key, LACING[lace], at, cluster))
            elif kind == BLOCK_GROUP:
                block, referenced = len(packets), False
            elif kind == REFERENCE_BLOCK and not referenced:
                referenced = True
                packets[block:] = [p._replace(keyframe=False) for p in packets[block:]]
            elif kind == SEGMENT:
                root = a
            elif kind == CLUSTER:
                clusters.append(at)
                cluster, stamp = at, 0
            elif kind == TIMESTAMP:
                stamp = _uint(data, a, b)
            elif kind == TIMESTAMP_SCALE:
                scale = _uint(data, a, b)
            elif kind == DURATION:
                duration = struct.unpack(">f" if b - a == 4 else ">d", data[a:b])[0]
            elif kind == TRACK_NUMBER:
                track = _uint(data, a, b)
            elif kind == CODEC_ID:
                codecs[track] = data[a:b].decode("ascii", "replace")
            elif kind == DEFAULT_DURATION:
                steps[track] = _uint(data, a, b)
            elif kind == CUE_TIME:
                cue_time = _uint(data, a, b) * scale
            elif kind == CUE_TRACK:
                cue_track = _uint(data, a, b)
            elif kind == CUE_CLUSTER:
                cues.append((cue_time, cue_track, root + _uint(data, a, b)))
    except (Broken, struct.error) as e:
        error = str(e)
    return Media(packets, cues, clusters, int(duration * scale), codecs, error)


# -- writing ------------------------------------------------------------------------


def write_id(kind: int) -> bytes:
    return kind.to_bytes((kind.bit_length() + 7) // 8, "big")


def write_vint(value: int, n: int = 0) -> bytes:
    while not n or value >= (1 << 7 * n) - 1:
        n += 1
    return (value | 1 << 7 * n).to_bytes(n, "big")


def write_signed_vint(value: int) -> bytes:
    n = 1
    while not -((1 << 7 * n - 1) - 1) <= value <= (1 << 7 * n - 1) - 1:
        n += 1
    return (value + (1 << 7 * n - 1) - 1 | 1 << 7 * n).to_bytes(n, "big")


def element(kind: int, *body: bytes | int) -> bytes:
    whole = b"".join(x if isinstance(x, bytes) else x.to_bytes(max(1, (x.bit_length() + 7) // 8), "big") for x in body)
    return write_id(kind) + write_vint(len(whole)) + whole


def lace(sizes: list[int], turn: int) -> tuple[int, bytes]:
    """Lacing kind and header for frames of these sizes; equal sizes take the kinds in turn."""
    if len(sizes) == 1:
        return 0, b""
    even = min(sizes) == max(sizes)
    kind = (2, 3, 1)[turn % 3] if even else (3, 1)[turn % 2]
    head = bytes([len(sizes) - 1])
    if kind == 1:
        head += b"".join(b"\xff" * (s // 255) + bytes([s % 255]) for s in sizes[:-1])
    elif kind == 3:
        head += write_vint(sizes[0]) + b"".join(write_signed_vint(b - a) for a, b in zip(sizes[:-2], sizes[1:-1]))
    return kind, head


def _header() -> bytes:
    return element(EBML, element(0x4286, 1), element(0x42F7, 1), element(0x42F2, 4), element(0x42F3, 8), element(0x4282, b"matroska"), element(0x4287, 4), element(0x4285, 2))


def _tracks() -> bytes:
    audio = element(AUDIO, element(SAMPLING_FREQUENCY, struct.pack(">f", RATE)), element(CHANNELS, 1), element(BIT_DEPTH, 8))
    return element(
        TRACKS,
        element(
            TRACK_ENTRY,
            element(TRACK_NUMBER, 1),
            element(TRACK_UID, 1),
            element(TRACK_TYPE, 2),
            element(FLAG_LACING, 1),
            element(CODEC_ID, b"A_PCM/INT/LIT"),
            element(DEFAULT_DURATION, FRAME_MS * 1_000_000),
            audio,
        ),
    )


HEADER, TRACK_TABLE = _header(), _tracks()


def mux_pcm(payload: bytes) -> bytes:
    """The bytes as one PCM track: clusters of laced blocks, a cue for each cluster, a seek table."""
    n = len(payload)
    info = element(INFO, element(TIMESTAMP_SCALE, 1_000_000), element(DURATION, struct.pack(">d", n * 1000 / RATE)))
    place = lambda kind, at: element(SEEK, element(SEEK_ID, write_id(kind)), element(SEEK_POSITION, at.to_bytes(8, "big")))
    seek_size = len(element(SEEK_HEAD, place(INFO, 0), place(TRACKS, 0), place(CUES, 0)))
    at = seek_size + len(info) + len(TRACK_TABLE)
    clusters, cues, turn = [], [], 0
    for c in range(0, n, FRAME * PER_CLUSTER):
        base = c // FRAME * FRAME_MS
        blocks = [element(TIMESTAMP, base)]
        for b in range(c, min(n, c + FRAME * PER_CLUSTER), FRAME * PER_BLOCK):
            stop = min(n, b + FRAME * PER_BLOCK)
            kind, head = lace([min(FRAME, stop - f) for f in range(b, stop, FRAME)], turn)
            turn += 1
            blocks.append(element(SIMPLE_BLOCK, b"\x81" + struct.pack(">hB", b // FRAME * FRAME_MS - base, 0x80 | kind << 1), head, payload[b:stop]))
        whole = element(CLUSTER, *blocks)
        cues.append(element(CUE_POINT, element(CUE_TIME, base), element(CUE_TRACK_POSITIONS, element(CUE_TRACK, 1), element(CUE_CLUSTER, at))))
        clusters.append(whole)
        at += len(whole)
    seek = element(SEEK_HEAD, place(INFO, seek_size), place(TRACKS, seek_size + len(info)), place(CUES, at))
    return HEADER + element(SEGMENT, seek, info, TRACK_TABLE, *clusters, element(CUES, *cues))


def demux(data: bytes, media: Media, track: int = 1) -> bytes:
    return b"".join(data[p.offset : p.offset + p.size] for p in media.packets if p.track == track)


# -- Spark --------------------------------------------------------------------------


def packet_table(df: DataFrame, key: str, media: str, track: int | None = None) -> DataFrame:
    """One row per frame of the binary column `media`, with the row's `key`."""
    kind = dict(df.dtypes)[key]

    def run(batches):
        for batch in batches:
            rows = [(k, i, *p) for k, m in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()) for i, p in enumerate(parse(m).packets) if track in (None, p.track)]
            names = (batch.schema.names[0], "packet", *Packet._fields)
            types = [batch.schema.types[0], pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.bool_(), pa.string(), pa.int64(), pa.int64()]
            columns = list(zip(*rows)) if rows else [()] * len(names)
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types)], names=names)

    return by_batches(
        df.select(key, media),
        run,
        f"`{key}` {kind}, packet long, track long, timestamp_ns long, offset long, size long, keyframe boolean, lacing string, block_offset long, cluster_offset long",
    )


def cue_table(df: DataFrame, key: str, media: str) -> DataFrame:
    """One row per cue: time, track and the byte offset of the cluster it names."""
    kind = dict(df.dtypes)[key]

    def run(batches):
        for batch in batches:
            rows = [(k, *c) for k, m in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()) for c in parse(m).cues]
            columns = list(zip(*rows)) if rows else [()] * 4
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, [batch.schema.types[0], pa.int64(), pa.int64(), pa.int64()])], names=[batch.schema.names[0], "time_ns", "track", "cluster_offset"])

    return by_batches(df.select(key, media), run, f"`{key}` {kind}, time_ns long, track long, cluster_offset long")


def payload_of(text: str | None) -> tuple[int, bytes]:
    raw = (text or "").encode()
    return len(raw), raw + bytes(-len(raw) % 64 or (0 if raw else 64))


def features(media: Media, payload: bytes) -> str:
    """A description of the stored form: packets by lacing, index, length and sample statistics."""
    x = np.frombuffer(payload, np.uint8).astype(np.int64)
    by = Counter(p.lacing for p in media.packets)
    clusters = set(media.clusters)
    found = sum(c[2] in clusters for c in media.cues)
    return ";".join((
        media.codecs.get(1, "?"), f"packets={len(media.packets)}", *(f"{k}={by[k]}" for k in LACING), f"clusters={len(media.clusters)}", f"cues={found}",
        f"ms={media.duration_ns // 1_000_000}", f"sum={x.sum()}", f"steps={np.abs(np.diff(x)).sum()}", f"peak={x.max(initial=0)}",
    ))


SCHEMA = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"


def media_digest(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Store each text as PCM in Matroska, read it back from its packets, and describe both."""

    def run(batches):
        for batch in batches:
            out = []
            for k, t in zip(batch.column(0).to_pylist(), batch.column(1)):
                n, payload = payload_of(t.as_py())
                stored = mux_pcm(payload)
                media = parse(stored)
                back = demux(stored, media)
                if media.error or back != payload:
                    raise ValueError(f"document {k}: the stored bytes differ: {media.error}")
                out.append((k, n, len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-64:]), len(stored), hashlib.sha256(stored).hexdigest(), features(media, back)))
            columns = list(zip(*out)) if out else [()] * 8
            types = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types)], names=[x.split()[0] for x in SCHEMA.split(", ")])

    return by_batches(docs.select(docs[key].cast("long").alias("doc_id"), docs[text].alias("text")), run, SCHEMA)


def stored_media(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """The stored form itself as a binary column `media`, for a sink or for `packet_table`."""

    def run(batches):
        for batch in batches:
            media = [mux_pcm(payload_of(t.as_py())[1]) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(media, pa.binary())], names=["doc_id", "media"])

    return by_batches(docs.select(docs[key].cast("long").alias("doc_id"), docs[text].alias("text")), run, "doc_id long, media binary")
