"""Matroska media columns: an EBML writer and parser, and packet tables.

A file here is an EBML header and a Segment of Info, Tracks, Clusters of (laced) SimpleBlocks and
Cues. The parser accepts any order of elements, unknown-size segments and clusters, block groups,
and all four lacing forms; it yields packets (track, timestamp, byte range, keyframe) and cues.
Times are nanoseconds: ticks times the file's scale. Frames after the first of a laced block follow
each other by the track's default duration, in plain PCM else by their lengths; where neither is
known, they share the block's time. A block in a group is a keyframe unless the group refers to
another block.

Repeated rows each give a row; only the named columns are read, so clashing names do no harm.
Nulls: a null text or medium counts as empty. Equal texts give equal bytes (no clock, no ids).
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import store

# Element ids of the public Matroska specification; fixed values.
EBML, SEGMENT, INFO, TRACKS, TRACK, CLUSTER, CUES = 0x1A45DFA3, 0x18538067, 0x1549A966, 0x1654AE6B, 0xAE, 0x1F43B675, 0x1C53BB6B
DOC_TYPE, DOC_VERSION, SCALE, APP, NUMBER, UID, KIND, CODEC, AUDIO, RATE, CHANNELS, DEPTH = 0x4282, 0x4287, 0x2AD7B1, 0x4D80, 0xD7, 0x73C5, 0x83, 0x86, 0xE1, 0xB5, 0x9F, 0x6264
STAMP, SIMPLE, GROUP, BLOCK, CUE, CUE_TIME, CUE_PLACE, CUE_TRACK, CUE_AT = 0xE7, 0xA3, 0xA0, 0xA1, 0xBB, 0xB3, 0xB7, 0xF7, 0xF1
DEFAULT_DURATION, REFERENCE = 0x23E383, 0xFB
#: Nanoseconds of a tick where a file names none; fixed value.
TICK = 1_000_000
MASTERS = {SEGMENT, TRACKS, TRACK, AUDIO, CLUSTER, GROUP, CUES, CUE, CUE_PLACE, INFO}
TOP_LEVEL = {INFO, TRACKS, CLUSTER, CUES, 0x114D9B74, 0x1254C367, 0x1941A469, 0x1043A770}
NO_LACE, XIPH, FIXED, EBML_LACE = 0, 1, 2, 3
#: Frame of stored payloads, frames a block, blocks a cluster.
FRAME, LACED, BLOCKS = 576, 8, 16


def vint(n: int) -> bytes:
    """A size as the shortest variable-length integer."""
    size = 1
    while n >= (1 << (7 * size)) - 1:
        size += 1
    return (n | 1 << (7 * size)).to_bytes(size, "big")


def element(kind: int, body: bytes) -> bytes:
    return kind.to_bytes((kind.bit_length() + 7) // 8, "big") + vint(len(body)) + body


def number(kind: int, n: int) -> bytes:
    return element(kind, n.to_bytes(max(1, (n.bit_length() + 7) // 8), "big"))


def lace(frames: list[bytes], how: int) -> bytes:
    """The body of a block after its flags."""
    if how == NO_LACE:
        (only,) = frames
        return only
    sizes, head = [len(x) for x in frames], bytes([len(frames) - 1])
    if how == FIXED:
        if len(set(sizes)) > 1:
            raise ValueError("fixed lacing needs frames of one size")
    elif how == XIPH:
        head += b"".join(b"\xff" * (n // 255) + bytes([n % 255]) for n in sizes[:-1])
    else:
        head += vint(sizes[0])
        for a, b in zip(sizes[:-2], sizes[1:-1], strict=True):
            size = 1
            while abs(b - a) > (1 << (7 * size - 1)) - 2:
                size += 1
            head += ((b - a + (1 << (7 * size - 1)) - 1) | 1 << (7 * size)).to_bytes(size, "big")
    return head + b"".join(frames)


def block(track: int, at: int, frames: list[bytes], how: int, key: bool = True) -> bytes:
    return element(SIMPLE, vint(track) + struct.pack(">hB", at, (0x80 if key else 0) | how << 1) + lace(frames, how))


#: What stands before the clusters of a stored payload: a mono 8-bit track of 8,000 samples a second.
HEAD = element(EBML, element(DOC_TYPE, b"matroska") + number(DOC_VERSION, 4))
TRACK_ENTRY = element(TRACK, number(NUMBER, 1) + number(UID, 1) + number(KIND, 2) + number(DEFAULT_DURATION, FRAME * 125_000) + element(CODEC, b"A_PCM/INT/LIT") + element(AUDIO, element(RATE, struct.pack(">d", 8000.0)) + number(CHANNELS, 1) + number(DEPTH, 8)))
FIRST = element(INFO, number(SCALE, TICK) + element(APP, b"packet tables")) + element(TRACKS, TRACK_ENTRY)


def mux(payload: bytes) -> bytes:
    """payload, a positive multiple of FRAME bytes, as one audio track with a cue for each cluster."""
    body, cues, at = [FIRST], [], len(FIRST)
    for start in range(0, len(payload), FRAME * LACED * BLOCKS):
        stamp = start // 8
        blocks = [number(STAMP, stamp)]
        for b in range(start, min(start + FRAME * LACED * BLOCKS, len(payload)), FRAME * LACED):
            frames = [payload[i : i + FRAME] for i in range(b, min(b + FRAME * LACED, len(payload)), FRAME)]
            blocks.append(block(1, b // 8 - stamp, frames, FIXED if len(frames) > 1 else NO_LACE))
        cues.append(element(CUE, number(CUE_TIME, stamp) + element(CUE_PLACE, number(CUE_TRACK, 1) + number(CUE_AT, at))))
        body.append(made := element(CLUSTER, b"".join(blocks)))
        at += len(made)
    return HEAD + element(SEGMENT, b"".join(body) + element(CUES, b"".join(cues)))


def _vint(data: bytes, at: int, keep: bool) -> tuple[int, int]:
    """(value, next position); value -1 for an unknown size."""
    first = data[at]
    if not first:
        raise ValueError(f"no variable-length integer at byte {at}")
    size = 9 - first.bit_length()
    if at + size > len(data):
        raise ValueError("a number is cut off")
    n = int.from_bytes(data[at : at + size], "big")
    if not keep:
        n ^= 1 << (7 * size)
        if n == (1 << (7 * size)) - 1:
            n = -1
    return n, at + size


def _frames(data: bytes, at: int, end: int, how: int) -> list[tuple[int, int]]:
    """(start, length) of each laced frame."""
    if how == NO_LACE:
        return [(at, end - at)]
    count, at = data[at] + 1, at + 1
    if how == FIXED:
        each, over = divmod(end - at, count)
        if over:
            raise ValueError("a block of fixed lacing is no multiple of its frames")
        return [(at + i * each, each) for i in range(count)]
    sizes = []
    for i in range(count - 1):
        if how == XIPH:
            n = 0
            while data[at] == 255:
                n, at = n + 255, at + 1
            n, at = n + data[at], at + 1
        else:
            first = at
            n, at = _vint(data, at, False)
            if i:
                n = sizes[-1] + n - ((1 << (7 * (at - first) - 1)) - 1)
        sizes.append(n)
    sizes.append(end - at - sum(sizes))
    if min(sizes) < 0:
        raise ValueError("laced frames are longer than their block")
    starts = np.cumsum([at, *sizes[:-1]]).tolist()
    return list(zip(starts, sizes, strict=True))


def _length_of(track: dict, n: int) -> int:
    """Nanoseconds of a frame of n bytes, 0 if unknown."""
    if track.get(DEFAULT_DURATION):
        return track[DEFAULT_DURATION]
    frame = track.get(CHANNELS, 1) * track.get(DEPTH, 0)
    plain = track.get(CODEC, "").startswith("A_PCM") and frame and track.get(RATE, 0) > 0
    return round(n * 8 * 1_000_000_000 / (frame * track[RATE])) if plain else 0


def demux(data: bytes) -> dict:
    """Tracks, packets (track, time, start, length, key, cluster), cues (time, track, byte) and the end of a file.

    Times are in nanoseconds. Raises ValueError on data that is not well-formed EBML.
    """
    tracks, blocks, cues, clusters = [], [], [], 0
    stack, at, stamp, segment, scale = [(0, len(data))], 0, 0, 0, TICK
    now: dict = {}
    group: dict = {}
    while at < len(data):
        while stack and at >= stack[-1][1]:
            stack.pop()
        kind, at = _vint(data, at, True)
        size, at = _vint(data, at, False)
        if kind in TOP_LEVEL:
            while len(stack) > 1 and stack[-1][0] == CLUSTER:  # ends a cluster of unknown size
                stack.pop()
        end = (stack[-1][1] if stack else len(data)) if size < 0 else at + size
        if end > len(data):
            raise ValueError("an element is cut off")
        if kind in MASTERS:
            stack.append((kind, end))
            if kind == SEGMENT:
                segment = at
            elif kind == CLUSTER:
                clusters += 1
            elif kind == GROUP:
                group = {"key": True}
            elif kind == TRACK:
                tracks.append(now := {})
            elif kind == CUE:
                cues.append(now := {})
            continue
        if kind in (SIMPLE, BLOCK):
            track, p = _vint(data, at, False)
            offset, flags = struct.unpack_from(">hB", data, p)
            own = {"key": bool(flags & 0x80)} if kind == SIMPLE else group
            blocks.append((track, stamp + offset, _frames(data, p + 3, end, flags >> 1 & 3), own, clusters - 1))
        elif kind == REFERENCE:
            group["key"] = False
        elif kind == STAMP:
            stamp = int.from_bytes(data[at:end], "big")
        elif kind == SCALE:
            scale = int.from_bytes(data[at:end], "big")
        elif kind in (NUMBER, KIND, CHANNELS, DEPTH, DEFAULT_DURATION, CUE_TIME, CUE_TRACK, CUE_AT):
            now[kind] = int.from_bytes(data[at:end], "big")
        elif kind == RATE:
            now[kind] = struct.unpack(">d" if end - at == 8 else ">f", data[at:end])[0] if end - at in (4, 8) else 0.0
        elif kind == CODEC:
            now[kind] = data[at:end].decode("ascii", "replace")
        at = end
    known, packets, last = {t.get(NUMBER): t for t in tracks}, [], 0
    for track, tick, frames, own, cluster in blocks:
        time = tick * scale
        for start, n in frames:
            packets.append((track, time, start, n, own["key"], cluster))
            time += _length_of(known.get(track, {}), n)
        last = max(last, time)
    return {"tracks": tracks, "packets": packets, "clusters": clusters, "end": last, "cues": [(c.get(CUE_TIME, 0) * scale, c.get(CUE_TRACK), segment + c.get(CUE_AT, 0)) for c in cues]}


def payload_of(text: bytes) -> bytes:
    return text + b"\xff" * (FRAME * max(1, -(-len(text) // FRAME)) - len(text))


def store_texts(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes and the text's Matroska file, one row a document."""
    store.prepare(docs.sparkSession)

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, batch.num_rows, 256):
                part = batch.slice(lo, 256)
                raw = [x or b"" for x in part.column(1).cast(pa.binary()).to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(map(len, raw), pa.int64(), size=len(raw)), pa.array([mux(payload_of(x)) for x in raw], pa.binary())], ["doc_id", "n_bytes", "media"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(task, "doc_id long, n_bytes long, media binary")


def packet_table(media: DataFrame, key: str = "doc_id", column: str = "media") -> DataFrame:
    """One row a packet: key, packet, track, time_ns, start, length, keyframe, cluster."""
    store.prepare(media.sparkSession)

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k, data in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                if data and (found := demux(data)["packets"]):
                    cols = list(zip(*found, strict=True))
                    yield pa.RecordBatch.from_arrays([pa.array([k] * len(found), pa.int64()), pa.array(range(len(found)), pa.int64()), *(pa.array(c, pa.int64()) for c in cols[:4]), pa.array(cols[4]), pa.array(cols[5], pa.int64())], ["key", "packet", "track", "time_ns", "start", "length", "keyframe", "cluster"])

    return media.select(F.col(key).cast("long"), column).mapInArrow(task, "key long, packet long, track long, time_ns long, start long, length long, keyframe boolean, cluster long")


DIGEST = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"


def digests(media: DataFrame) -> DataFrame:
    """Parse stored files and return digests and features of the payload found in their packets."""
    store.prepare(media.sparkSession)

    def row(n: int, data: bytes) -> tuple:
        found = demux(data)
        payload = b"".join(data[s : s + k] for _, _, s, k, _, _ in found["packets"])
        samples = np.frombuffer(payload, np.uint8)
        feature = f"{found['tracks'][0][CODEC]};packets={len(found['packets'])};clusters={found['clusters']};cues={len(found['cues'])};end_ms={found['end'] // 1_000_000};sum={int(samples.sum(dtype=np.int64))};peak={int(samples.max())}"
        return n, len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:]), len(data), hashlib.sha256(data).hexdigest(), feature

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()]
        for batch in batches:
            for lo in range(0, batch.num_rows, 256):
                part = batch.slice(lo, 256)
                rows = [row(n, d) for n, d in zip(part.column(1).to_pylist(), part.column(2).to_pylist(), strict=True)]
                yield pa.RecordBatch.from_arrays([part.column(0), *(pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True))], ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"])

    return media.select("doc_id", "n_bytes", "media").mapInArrow(task, DIGEST)


def media_columns(docs: DataFrame) -> DataFrame:
    """Store every text as a Matroska file in the shared folder's media table, then read it back."""
    return digests(store.written(store_texts(docs), "media"))
