"""Matroska: EBML elements, clusters, lacing and cues, read into packet tables.

``mux`` stores bytes losslessly as 8-bit PCM packets; ``parse`` reads any
Matroska bytes: variable-length ids and sizes, elements of unknown size,
SimpleBlocks and BlockGroups, the four kinds of lacing, cues.  A broken or
truncated element ends the reading of its parent; what was read before stands.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

FRAME = 576
RATE = 8000
FRAMES_PER_BLOCK, BLOCKS_PER_CLUSTER = 8, 32
# Fixed values of the format: element ids.
EBML, SEGMENT, INFO, TRACKS, CLUSTER, CUES = 0x1A45DFA3, 0x18538067, 0x1549A966, 0x1654AE6B, 0x1F43B675, 0x1C53BB6B
TRACK_ENTRY, AUDIO, BLOCK_GROUP, CUE_POINT, CUE_POSITIONS = 0xAE, 0xE1, 0xA0, 0xBB, 0xB7
TIMESTAMP_SCALE, DURATION, MUXING_APP, WRITING_APP = 0x2AD7B1, 0x4489, 0x4D80, 0x5741
TRACK_NUMBER, TRACK_UID, TRACK_TYPE, CODEC, DEFAULT_DURATION = 0xD7, 0x73C5, 0x83, 0x86, 0x23E383
SAMPLING, CHANNELS, BIT_DEPTH = 0xB5, 0x9F, 0x6264
CLUSTER_TIME, SIMPLE_BLOCK, BLOCK, BLOCK_DURATION, REFERENCE = 0xE7, 0xA3, 0xA1, 0x9B, 0xFB
CUE_TIME, CUE_TRACK, CUE_CLUSTER = 0xB3, 0xF7, 0xF1
DOC_TYPE, DOC_VERSION, DOC_READ_VERSION = 0x4282, 0x4287, 0x4285
PARENTS = {EBML, SEGMENT, INFO, TRACKS, CLUSTER, CUES, TRACK_ENTRY, AUDIO, BLOCK_GROUP, CUE_POINT, CUE_POSITIONS}
TOP = {INFO, TRACKS, CLUSTER, CUES, 0x114D9B74, 0x1043A770, 0x1254C367, 0x1941A469}


def _id(i: int) -> bytes:
    return i.to_bytes((i.bit_length() + 7) // 8, "big")


def size_bytes(n: int, width: int = 0) -> bytes:
    """``n`` as a variable-length size; a value of all ones is reserved for unknown sizes."""
    width = width or next(w for w in range(1, 9) if n < (1 << 7 * w) - 1)
    return (n | 1 << 7 * width).to_bytes(width, "big")


def element(i: int, body: bytes) -> bytes:
    return _id(i) + size_bytes(len(body)) + body


def uint(i: int, n: int) -> bytes:
    return element(i, n.to_bytes(max(1, (n.bit_length() + 7) // 8), "big"))


def lace(frames: list[bytes], kind: int) -> bytes:
    """The lacing head and the frames: 0 none, 1 Xiph, 2 fixed size, 3 EBML."""
    if kind == 0:
        return frames[0]
    head = bytes([len(frames) - 1])
    sizes = [len(f) for f in frames]
    if kind == 1:
        head += b"".join(b"\xff" * (n // 255) + bytes([n % 255]) for n in sizes[:-1])
    elif kind == 3:
        head += size_bytes(sizes[0])
        for a, b in zip(sizes, sizes[1:-1]):
            width = next(w for w in range(1, 9) if abs(b - a) < (1 << 7 * w - 1) - 1)
            head += size_bytes(b - a + (1 << 7 * width - 1) - 1, width)
    return head + b"".join(frames)


def padded(body: bytes) -> bytes:
    return body + b"\xff" * (max(1, -(-len(body) // FRAME)) * FRAME - len(body))


_HEAD = element(EBML, element(DOC_TYPE, b"matroska") + uint(DOC_VERSION, 4) + uint(DOC_READ_VERSION, 2))
_TRACKS = element(
    TRACKS,
    element(
        TRACK_ENTRY,
        uint(TRACK_NUMBER, 1) + uint(TRACK_UID, 1) + uint(TRACK_TYPE, 2) + element(CODEC, b"A_PCM/INT/LIT") + uint(DEFAULT_DURATION, FRAME * 10**9 // RATE) + element(AUDIO, element(SAMPLING, struct.pack(">d", RATE)) + uint(CHANNELS, 1) + uint(BIT_DEPTH, 8)),
    ),
)


def mux(payload: bytes, lacing: int = 3) -> bytes:
    """A Matroska file of one 8-bit PCM track; ``payload`` is a positive multiple of 576 bytes."""
    frames = [payload[i : i + FRAME] for i in range(0, len(payload), FRAME)]
    step = FRAME * 1000 // RATE
    info = element(INFO, uint(TIMESTAMP_SCALE, 10**6) + element(DURATION, struct.pack(">d", len(frames) * step)) + element(MUXING_APP, b"onepass") + element(WRITING_APP, b"onepass"))
    body, cues = [info, _TRACKS], []
    at = len(info) + len(_TRACKS)
    per = FRAMES_PER_BLOCK * BLOCKS_PER_CLUSTER
    for c in range(0, len(frames), per):
        parts = [uint(CLUSTER_TIME, c * step)]
        for b in range(c, min(c + per, len(frames)), FRAMES_PER_BLOCK):
            some = frames[b : min(b + FRAMES_PER_BLOCK, c + per)]
            kind = lacing if len(some) > 1 else 0
            parts.append(element(SIMPLE_BLOCK, b"\x81" + struct.pack(">hB", (b - c) * step, 0x80 | kind << 1) + lace(some, kind)))
        cluster = element(CLUSTER, b"".join(parts))
        cues.append(element(CUE_POINT, uint(CUE_TIME, c * step) + element(CUE_POSITIONS, uint(CUE_TRACK, 1) + uint(CUE_CLUSTER, at))))
        body.append(cluster)
        at += len(cluster)
    body.append(element(CUES, b"".join(cues)))
    return _HEAD + element(SEGMENT, b"".join(body))


def vint(buf: bytes, at: int, keep: bool = False) -> tuple[int, int]:
    """A variable-length integer and the place after it; -1 for an unknown size.  ``keep``: with its marker, as in ids."""
    first = buf[at]
    width = 9 - first.bit_length()
    if width > 8 or at + width > len(buf):
        raise ValueError("no variable-length integer here")
    n = int.from_bytes(buf[at : at + width], "big")
    if keep:
        return n, at + width
    n ^= 1 << 7 * width
    return (-1 if n == (1 << 7 * width) - 1 else n), at + width


def elements(buf: bytes, at: int, end: int, parent: int = 0) -> Iterator[tuple[int, int, int, int]]:
    """``(id, start, body start, body end)`` of the elements from ``at``; stops at the first broken one."""
    while at < end:
        try:
            i, p = vint(buf, at, True)
            n, p = vint(buf, p)
        except (ValueError, IndexError):
            return
        if parent == CLUSTER and i in TOP:
            return
        stop = p + n
        if n < 0:  # unknown: up to the next element of the parent's level
            stop = end
            if i == CLUSTER:
                stop = next((s for _, s in _level(buf, p, end)), end)
        if stop > end:
            if i not in PARENTS:
                return
            stop = end
        yield i, at, p, stop
        at = stop


def _level(buf: bytes, at: int, end: int) -> Iterator[tuple[int, int]]:
    while at < end:
        try:
            i, p = vint(buf, at, True)
            n, p = vint(buf, p)
        except (ValueError, IndexError):
            return
        if i in TOP:
            yield i, at
            return
        if n < 0:
            return
        at = p + n


def unlace(buf: bytes, at: int, end: int, kind: int) -> list[tuple[int, int]]:
    """``(offset, size)`` of the frames of a block body."""
    if kind == 0:
        return [(at, end - at)]
    count = buf[at] + 1
    at += 1
    sizes: list[int] = []
    if kind == 1:
        for _ in range(count - 1):
            n = 0
            while buf[at] == 255:
                n, at = n + 255, at + 1
            sizes.append(n + buf[at])
            at += 1
    elif kind == 3 and count > 1:
        n, at = vint(buf, at)
        sizes.append(n)
        for _ in range(count - 2):
            first = at
            d, at = vint(buf, at)
            if d < 0:
                d = (1 << 7 * (at - first)) - 1
            sizes.append(sizes[-1] + d - ((1 << 7 * (at - first) - 1) - 1))
    if kind == 2:
        if (end - at) % count:
            raise ValueError("frames of a fixed size do not fill the block")
        sizes = [(end - at) // count] * count
    else:
        sizes.append(end - at - sum(sizes))
    if min(sizes) < 0:
        raise ValueError("laced frames exceed the block")
    out = []
    for n in sizes:
        out.append((at, n))
        at += n
    return out


@dataclass
class Media:
    tracks: list[dict] = field(default_factory=list)
    #: track, timestamp in nanoseconds, keyframe, offset, size, place in its lacing, start of its cluster
    packets: list[tuple] = field(default_factory=list)
    #: time in nanoseconds, track, byte position of the cluster
    cues: list[tuple[int, int, int]] = field(default_factory=list)
    clusters: int = 0
    duration: float = 0.0
    scale: int = 10**6
    broken: int = 0


def _n(buf: bytes, a: int, b: int) -> int:
    return int.from_bytes(buf[a:b], "big")


def _float(buf: bytes, a: int, b: int) -> float:
    return struct.unpack(">d" if b - a == 8 else ">f", buf[a:b])[0] if b - a in (4, 8) else 0.0


def parse(buf: bytes) -> Media:
    m = Media()
    for i, _, p, e in elements(buf, 0, len(buf)):
        if i == SEGMENT:
            for j, start, q, f in elements(buf, p, e):
                if j == INFO:
                    for k, _, r, g in elements(buf, q, f):
                        if k == TIMESTAMP_SCALE:
                            m.scale = _n(buf, r, g)
                        elif k == DURATION:
                            m.duration = _float(buf, r, g)
                elif j == TRACKS:
                    m.tracks += [_track(buf, r, g) for k, _, r, g in elements(buf, q, f) if k == TRACK_ENTRY]
                elif j == CLUSTER:
                    m.clusters += 1
                    _cluster(m, buf, start, q, f)
                elif j == CUES:
                    _cues(m, buf, q, f, p)
    return m


def _track(buf: bytes, a: int, b: int) -> dict:
    t = {"number": 0, "type": 0, "codec": "", "rate": 0.0, "channels": 1, "depth": 0, "step": 0}
    for i, _, p, e in elements(buf, a, b):
        if i == AUDIO:
            for j, _, q, f in elements(buf, p, e):
                if j == SAMPLING:
                    t["rate"] = _float(buf, q, f)
                elif j in (CHANNELS, BIT_DEPTH):
                    t["channels" if j == CHANNELS else "depth"] = _n(buf, q, f)
        elif i == CODEC:
            t["codec"] = buf[p:e].decode("ascii", "replace")
        elif i in (TRACK_NUMBER, TRACK_TYPE, DEFAULT_DURATION):
            t[{TRACK_NUMBER: "number", TRACK_TYPE: "type", DEFAULT_DURATION: "step"}[i]] = _n(buf, p, e)
    return t


def _cluster(m: Media, buf: bytes, start: int, a: int, b: int) -> None:
    time = 0
    for i, _, p, e in elements(buf, a, b, CLUSTER):
        if i == CLUSTER_TIME:
            time = _n(buf, p, e)
        elif i == SIMPLE_BLOCK:
            _block(m, buf, start, p, e, time, None)
        elif i == BLOCK_GROUP:
            inner = list(elements(buf, p, e))
            key = all(j != REFERENCE for j, *_ in inner)
            for j, _, q, f in inner:
                if j == BLOCK:
                    _block(m, buf, start, q, f, time, key)


def _block(m: Media, buf: bytes, start: int, a: int, b: int, time: int, key: bool | None) -> None:
    try:
        track, p = vint(buf, a)
        (rel,) = struct.unpack(">h", buf[p : p + 2])
        flags = buf[p + 2]
        frames = unlace(buf, p + 3, b, flags >> 1 & 3)
    except (ValueError, IndexError, struct.error):
        m.broken += 1
        return
    step = next((t["step"] for t in m.tracks if t["number"] == track), 0)
    for k, (at, n) in enumerate(frames):
        m.packets.append((track, (time + rel) * m.scale + k * step, bool(flags & 0x80) if key is None else key, at, n, k, start))


def _cues(m: Media, buf: bytes, a: int, b: int, base: int) -> None:
    for i, _, p, e in elements(buf, a, b):
        if i == CUE_POINT:
            time, places = 0, []
            for j, _, q, f in elements(buf, p, e):
                if j == CUE_TIME:
                    time = _n(buf, q, f)
                elif j == CUE_POSITIONS:
                    d = {k: _n(buf, r, g) for k, _, r, g in elements(buf, q, f)}
                    places.append((d.get(CUE_TRACK, 0), base + d.get(CUE_CLUSTER, 0)))
            m.cues += [(time * m.scale, *x) for x in places]


def payload_of(buf: bytes, m: Media, track: int = 1) -> bytes:
    return b"".join(buf[x[3] : x[3] + x[4]] for x in m.packets if x[0] == track)


PACKETS = "media_id long, packet long, track long, timestamp_ns long, keyframe boolean, byte_offset long, n_bytes long, lace_index int, cluster_offset long, cued boolean"


def packet_table(media: DataFrame, id_col: str, media_col: str) -> DataFrame:
    """A row for each packet of each file: track, timestamp, byte range, and whether a cue names its cluster.

    Null or unreadable files have no packets.
    """

    def run(batches):
        for b in batches:
            rows = []
            for i, buf in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                m = parse(buf or b"")
                cued = {(c[1], c[2]) for c in m.cues}
                rows += [(i, k, *x, (x[0], x[6]) in cued) for k, x in enumerate(m.packets)]
                if len(rows) > 50_000:
                    yield _batch(rows, PACKETS)
                    rows = []
            yield _batch(rows, PACKETS)

    return media.select(F.col(id_col).cast("long").alias("media_id"), F.col(media_col).alias("media")).mapInArrow(run, PACKETS)


_ARROW = {"long": pa.int64(), "int": pa.int32(), "boolean": pa.bool_(), "string": pa.string(), "binary": pa.binary(), "double": pa.float64()}


def _batch(rows: list[tuple], schema: str) -> pa.RecordBatch:
    names = [x.split() for x in schema.split(", ")]
    cols = list(zip(*rows)) if rows else [()] * len(names)
    return pa.RecordBatch.from_arrays([pa.array(list(c), _ARROW[t]) for c, (_, t) in zip(cols, names)], names=[n for n, _ in names])


STORED = "doc_id long, n_bytes long, media binary"
DIGESTS = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"


def store(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(doc_id, n_bytes, media)``: each text as a Matroska file.  A null text is stored as an empty one, one padded frame."""

    def run(batches):
        for b in batches:
            rows, held = [], 0
            for i, raw in zip(b.column(0).to_pylist(), b.column(1)):
                body = raw.as_buffer().to_pybytes() if raw.is_valid else b""
                rows.append((i, len(body), mux(padded(body))))
                held += len(body)
                if held > 8 << 20:
                    yield _batch(rows, STORED)
                    rows, held = [], 0
            yield _batch(rows, STORED)

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("body")).mapInArrow(run, STORED)


def digests(stored: DataFrame) -> DataFrame:
    """What is read back from ``store``'s files; the feature has the track's form and what the packets and cues say."""

    def run(batches):
        for b in batches:
            rows = []
            for i, n, buf in zip(*(b.column(k).to_pylist() for k in range(3))):
                m = parse(buf)
                body = payload_of(buf, m)
                t, last = m.tracks[0], m.packets[-1]
                feature = f"{t['codec']}:{t['rate']:g}:{t['depth']}:{t['channels']};packets={len(m.packets)};clusters={m.clusters};cues={len(m.cues)};last_ns={last[1]};sample_sum={sum(body)}"
                rows.append((i, n, len(body), hashlib.sha256(body).hexdigest(), zlib.crc32(body[-32:]), len(buf), hashlib.sha256(buf).hexdigest(), feature))
            yield _batch(rows, DIGESTS)

    return stored.mapInArrow(run, DIGESTS)
