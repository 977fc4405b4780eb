"""Media columns in Matroska: a writer for 8-bit PCM and a parser into packet tables.

A text's bytes are stored losslessly as 8-bit samples, 576 to a packet.  The
file has an EBML head and one segment with Info, Tracks, Clusters of laced
SimpleBlocks and, last, Cues.  The parser walks the elements by their
variable-length ids and sizes (also unknown sizes of segments and clusters),
undoes no, Xiph, EBML and fixed-size lacing, and gives one row per packet:
track, timestamp, place and length in the file, key flag.

Null and empty texts are one packet of padding.  Equal texts give equal files.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .arrays import buffers

PACKET, PAD = 576, 255
#: Packets laced into one block, and blocks in one cluster.
LACE, BLOCKS = 8, 16
RATE = 8000

# Element ids of the container format.
EBML, SEGMENT, INFO, TRACKS, CLUSTER, CUES, VOID = 0x1A45DFA3, 0x18538067, 0x1549A966, 0x1654AE6B, 0x1F43B675, 0x1C53BB6B, 0xEC
EBML_VERSION, EBML_READ_VERSION, MAX_ID, MAX_SIZE, DOC_TYPE, DOC_VERSION, DOC_READ_VERSION = 0x4286, 0x42F7, 0x42F2, 0x42F3, 0x4282, 0x4287, 0x4285
TIMESTAMP_SCALE, MUXING_APP, WRITING_APP, DURATION = 0x2AD7B1, 0x4D80, 0x5741, 0x4489
TRACK_ENTRY, TRACK_NUMBER, TRACK_UID, TRACK_TYPE, FLAG_LACING, CODEC_ID, AUDIO = 0xAE, 0xD7, 0x73C5, 0x83, 0x9C, 0x86, 0xE1
SAMPLING, CHANNELS, BIT_DEPTH, DEFAULT_DURATION = 0xB5, 0x9F, 0x6264, 0x23E383
TIMESTAMP, SIMPLE_BLOCK, BLOCK_GROUP, BLOCK, BLOCK_DURATION, REFERENCE_BLOCK = 0xE7, 0xA3, 0xA0, 0xA1, 0x9B, 0xFB
CUE_POINT, CUE_TIME, CUE_TRACK_POSITIONS, CUE_TRACK, CUE_CLUSTER_POSITION, CUE_RELATIVE_POSITION = 0xBB, 0xB3, 0xB7, 0xF7, 0xF1, 0xF0
SCALE_NS = 1_000_000
CODEC = b"A_PCM/INT/LIT"
NO_LACING, XIPH, FIXED, EBML_LACING = 0, 1, 2, 3

_TOP = {INFO, TRACKS, CLUSTER, CUES, VOID, 0x114D9B74, 0x1941A469, 0x1043A770, 0x1254C367}


class Packet(NamedTuple):
    track: int
    timestamp: int
    start: int
    length: int
    key: bool


def _id(n: int) -> bytes:
    return n.to_bytes((n.bit_length() + 7) // 8, "big")


def size_bytes(n: int, width: int = 0) -> bytes:
    """A variable-length size; all ones of a width mean unknown, so they are never written for a number."""
    need = width or next(w for w in range(1, 9) if n < (1 << 7 * w) - 1)
    return (n | 1 << 7 * need).to_bytes(need, "big")


def element(kind: int, body: bytes) -> bytes:
    return _id(kind) + size_bytes(len(body)) + body


def number(kind: int, n: int) -> bytes:
    return element(kind, n.to_bytes(max(1, (n.bit_length() + 7) // 8), "big"))


def real(kind: int, x: float) -> bytes:
    return element(kind, struct.pack(">d", x))


def read_size(data, at: int) -> tuple[int | None, int]:
    """A variable-length number without its marker (None: unknown) and where it ends."""
    first = data[at]
    if not first:
        raise ValueError("a size of over eight bytes")
    width = 9 - first.bit_length()
    n = int.from_bytes(data[at : at + width], "big") & ((1 << 7 * width) - 1)
    if at + width > len(data):
        raise ValueError("the data end within a size")
    return (None if n == (1 << 7 * width) - 1 else n), at + width


def read_id(data, at: int) -> tuple[int, int]:
    first = data[at]
    width = 9 - first.bit_length() if first else 9
    if width > 4:
        raise ValueError("an element id of over four bytes")
    return int.from_bytes(data[at : at + width], "big"), at + width


def elements(data, at: int, end: int, parents: set[int] | None = None) -> Iterator[tuple[int, int, int]]:
    """(id, start, end of the body) of the elements in a range; an unknown size ends at the next element of the parents' level."""
    while at < end:
        kind, body = read_id(data, at)
        n, body = read_size(data, body)
        if n is None:
            stop = end
            if kind == CLUSTER:
                stop = body
                while stop < end:
                    inner, b = read_id(data, stop)
                    if inner in _TOP:
                        break
                    m, b = read_size(data, b)
                    stop = b + (m or 0)
        else:
            stop = body + n
            if stop > end:
                raise ValueError("an element ends after its parent")
        yield kind, body, stop
        at = stop


def _lace_sizes(data, at: int, end: int, flags: int) -> tuple[list[int], int]:
    """Sizes of the frames of a block and where the first one starts."""
    kind = flags >> 1 & 3
    if kind == NO_LACING:
        return [end - at], at
    frames, at = data[at] + 1, at + 1
    if kind == FIXED:
        each, rest = divmod(end - at, frames)
        if rest:
            raise ValueError("frames of a fixed size don't fill the block")
        return [each] * frames, at
    sizes: list[int] = []
    for k in range(frames - 1):
        if kind == XIPH:
            n = 0
            while data[at] == 255:
                n, at = n + 255, at + 1
            n, at = n + data[at], at + 1
        else:
            begin = at
            n, at = read_size(data, at)
            width = at - begin
            if n is None:
                n = (1 << 7 * width) - 1
            if k:
                n = sizes[-1] + n - ((1 << 7 * width - 1) - 1)
        sizes.append(n)
    sizes.append(end - at - sum(sizes))
    if min(sizes) < 0:
        raise ValueError("laced frames are larger than their block")
    return sizes, at


def lace(frames: list[bytes], kind: int) -> bytes:
    """The body of a block behind its flags."""
    if kind == NO_LACING:
        (only,) = frames
        return only
    head = bytes([len(frames) - 1])
    sizes = [len(f) for f in frames]
    if kind == XIPH:
        head += b"".join(b"\xff" * (n // 255) + bytes([n % 255]) for n in sizes[:-1])
    elif kind == EBML_LACING:
        head += size_bytes(sizes[0]) if len(sizes) > 1 else b""
        for a, b in zip(sizes, sizes[1:-1]):
            width = next(w for w in range(1, 9) if abs(b - a) < (1 << 7 * w - 1) - 1)
            head += size_bytes(b - a + (1 << 7 * width - 1) - 1, width)
    return head + b"".join(frames)


def _block(track: int, relative: int, body: bytes, lacing: int) -> bytes:
    return element(SIMPLE_BLOCK, size_bytes(track) + struct.pack(">hB", relative, 0x80 | lacing << 1) + body)


def mux(payload: bytes, lacing: int = FIXED) -> bytes:
    """A file with one 8-bit PCM track whose packets are the payload, PACKET bytes each."""
    ms = 1000 * PACKET // RATE
    head = element(EBML, number(EBML_VERSION, 1) + number(EBML_READ_VERSION, 1) + number(MAX_ID, 4) + number(MAX_SIZE, 8) + element(DOC_TYPE, b"matroska") + number(DOC_VERSION, 4) + number(DOC_READ_VERSION, 2))
    packets = [payload[a : a + PACKET] for a in range(0, len(payload), PACKET)]
    info = element(INFO, number(TIMESTAMP_SCALE, SCALE_NS) + element(MUXING_APP, b"edgeldp") + element(WRITING_APP, b"edgeldp") + real(DURATION, float(ms * len(packets))))
    audio = element(AUDIO, real(SAMPLING, float(RATE)) + number(CHANNELS, 1) + number(BIT_DEPTH, 8))
    tracks = element(TRACKS, element(TRACK_ENTRY, number(TRACK_NUMBER, 1) + number(TRACK_UID, 1) + number(TRACK_TYPE, 2) + number(FLAG_LACING, 1) + element(CODEC_ID, CODEC) + number(DEFAULT_DURATION, ms * SCALE_NS) + audio))
    body, cues = [info, tracks], []
    at, per = len(info) + len(tracks), LACE * BLOCKS
    for c in range(0, len(packets), per):
        blocks = []
        for b in range(c, min(c + per, len(packets)), LACE):
            some = packets[b : min(b + LACE, c + per)]
            kind = lacing if len(some) > 1 else NO_LACING
            blocks.append(_block(1, (b - c) * ms, lace(some, kind), kind))
        cluster = element(CLUSTER, number(TIMESTAMP, c * ms) + b"".join(blocks))
        cues.append(element(CUE_POINT, number(CUE_TIME, c * ms) + element(CUE_TRACK_POSITIONS, number(CUE_TRACK, 1) + number(CUE_CLUSTER_POSITION, at))))
        body.append(cluster)
        at += len(cluster)
    body.append(element(CUES, b"".join(cues)))
    return head + element(SEGMENT, b"".join(body))


class Parsed(NamedTuple):
    tracks: dict[int, dict]
    packets: list[Packet]
    cues: list[tuple[int, int, int]]
    clusters: int


def _uint(data, a: int, b: int) -> int:
    return int.from_bytes(data[a:b], "big")


def _float(data, a: int, b: int) -> float:
    return struct.unpack(">f" if b - a == 4 else ">d", data[a:b])[0] if b > a else 0.0


def _track(data, a: int, b: int) -> dict:
    out = {"number": 0, "type": 0, "codec": "", "duration": 0, "rate": 8000.0, "channels": 1, "bits": 0}
    for kind, x, y in elements(data, a, b):
        if kind == TRACK_NUMBER:
            out["number"] = _uint(data, x, y)
        elif kind == TRACK_TYPE:
            out["type"] = _uint(data, x, y)
        elif kind == CODEC_ID:
            out["codec"] = bytes(data[x:y]).decode("ascii", "replace")
        elif kind == DEFAULT_DURATION:
            out["duration"] = _uint(data, x, y)
        elif kind == AUDIO:
            for inner, p, q in elements(data, x, y):
                if inner == SAMPLING:
                    out["rate"] = _float(data, p, q)
                elif inner == CHANNELS:
                    out["channels"] = _uint(data, p, q)
                elif inner == BIT_DEPTH:
                    out["bits"] = _uint(data, p, q)
    return out


def parse(data: bytes) -> Parsed:
    """Tracks, packets in order, cues (time, track, place of the cluster in the file) and how many clusters there are."""
    tracks, packets, cues, clusters, scale = {}, [], [], 0, SCALE_NS

    def block(a: int, b: int, base: int, key: bool | None) -> None:
        track, at = read_size(data, a)
        relative, flags = struct.unpack(">hB", data[at : at + 3])
        sizes, at = _lace_sizes(data, at + 3, b, flags)
        step = tracks.get(track, {}).get("duration", 0) // scale
        for k, n in enumerate(sizes):
            packets.append(Packet(track, base + relative + k * step, at, n, bool(flags & 0x80) if key is None else key))
            at += n

    for kind, a, b in elements(data, 0, len(data)):
        if kind != SEGMENT:
            continue
        for part, x, y in elements(data, a, b):
            if part == INFO:
                scale = next((_uint(data, p, q) for inner, p, q in elements(data, x, y) if inner == TIMESTAMP_SCALE), scale)
            elif part == TRACKS:
                for inner, p, q in elements(data, x, y):
                    if inner == TRACK_ENTRY:
                        own = _track(data, p, q)
                        tracks[own["number"]] = own
            elif part == CLUSTER:
                clusters, base = clusters + 1, 0
                for inner, p, q in elements(data, x, y):
                    if inner == TIMESTAMP:
                        base = _uint(data, p, q)
                    elif inner == SIMPLE_BLOCK:
                        block(p, q, base, None)
                    elif inner == BLOCK_GROUP:
                        within = list(elements(data, p, q))
                        key = all(e[0] != REFERENCE_BLOCK for e in within)
                        for e, r, s in within:
                            if e == BLOCK:
                                block(r, s, base, key)
            elif part == CUES:
                for inner, p, q in elements(data, x, y):
                    when, where = 0, []
                    for e, r, s in elements(data, p, q):
                        if e == CUE_TIME:
                            when = _uint(data, r, s)
                        elif e == CUE_TRACK_POSITIONS:
                            found = {f: _uint(data, u, v) for f, u, v in elements(data, r, s)}
                            where.append((found.get(CUE_TRACK, 0), a + found.get(CUE_CLUSTER_POSITION, 0)))
                    cues += [(when, track, at) for track, at in where]
    return Parsed(tracks, packets, cues, clusters)


def pad(raw: bytes) -> bytes:
    """Up to a positive multiple of PACKET."""
    return raw + bytes([PAD]) * (-len(raw) % PACKET if raw else PACKET)


def packet_table(media: DataFrame, id_col: str, media_col: str) -> DataFrame:
    """One row per packet: id, packet, track, timestamp, start, length, key; null or broken media give one row with ``error``."""

    def run(batches):
        for batch in batches:
            cols = [[] for _ in range(8)]
            for k, data in enumerate(batch.column(1).to_pylist()):
                try:
                    rows, error = parse(data).packets if data is not None else [], None if data is not None else "no media"
                except (ValueError, IndexError, struct.error, UnicodeDecodeError) as e:
                    rows, error = [], str(e)
                for n, p in enumerate(rows):
                    for c, v in zip(cols, (k, n, *p, None)):
                        c.append(v)
                if error:
                    for c, v in zip(cols, (k, None, None, None, None, None, None, error)):
                        c.append(v)
            if cols[0]:
                kinds = [pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.bool_(), pa.string()]
                yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(cols[0])), *(pa.array(c, t) for c, t in zip(cols[1:], kinds))], names=["id", "packet", "track", "timestamp", "start", "length", "key", "error"])

    kind = media.select(id_col).schema[0].dataType.simpleString()
    return media.select(id_col, media_col).mapInArrow(run, f"id {kind}, packet int, track int, timestamp long, start long, length long, key boolean, error string")


def to_media(docs: DataFrame) -> DataFrame:
    """doc_id and the file that holds the text's padded bytes."""

    def run(batches):
        for batch in batches:
            raw, off = buffers(batch.column(1))
            data = raw.tobytes()
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([mux(pad(data[a:b])) for a, b in zip(off.tolist(), off[1:].tolist())], pa.binary())], names=["doc_id", "media"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, "doc_id long, media binary")


def feature(parsed: Parsed, samples: np.ndarray) -> str:
    """Counts of packets, clusters and cues, the last timestamp, and mean and spread of the samples in hundredths."""
    mean, spread = round(100 * float(samples.mean())), round(100 * float(samples.std()))
    return f"packets={len(parsed.packets)};clusters={parsed.clusters};cues={len(parsed.cues)};last={parsed.packets[-1].timestamp};mean={mean};spread={spread}"


def digests(docs: DataFrame) -> DataFrame:
    """Store each whole text as a media file, read the file's packets back, and digest both."""

    def run(batches):
        for batch in batches:
            raw, off = buffers(batch.column(1))
            data, rows = raw.tobytes(), []
            for a, b in zip(off.tolist(), off[1:].tolist()):
                media = mux(pad(data[a:b]))
                parsed = parse(media)
                payload = b"".join([media[p.start : p.start + p.length] for p in parsed.packets])
                rows.append((b - a, len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:]), len(media), hashlib.sha256(media).hexdigest(), feature(parsed, np.frombuffer(payload, np.uint8))))
            kinds = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()]
            cols = [pa.array(c, t) for c, t in zip(zip(*rows), kinds)] if rows else [pa.array([], t) for t in kinds]
            yield pa.RecordBatch.from_arrays([batch.column(0), *cols], names=["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string")
