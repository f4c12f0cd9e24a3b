"""Media columns: Matroska files written from bytes, and a parser for packet tables.

EBML elements have an id and a size of variable length.  A file here holds one
track of 8-bit samples in clusters of laced blocks, with cues.  The parser
takes any file of these elements: all lacing kinds, block groups, sizes left
open, unknown elements.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from patternmine.llm.flat import pieces

# fixed values: element ids
EBML = 0x1A45DFA3
EBML_VERSION, EBML_READ_VERSION, EBML_MAX_ID, EBML_MAX_SIZE = 0x4286, 0x42F7, 0x42F2, 0x42F3
DOC_TYPE, DOC_TYPE_VERSION, DOC_TYPE_READ = 0x4282, 0x4287, 0x4285
SEGMENT, SEEK_HEAD, INFO, TRACKS, CLUSTER, CUES = 0x18538067, 0x114D9B74, 0x1549A966, 0x1654AE6B, 0x1F43B675, 0x1C53BB6B
TIMESTAMP_SCALE, DURATION, MUXING_APP, WRITING_APP = 0x2AD7B1, 0x4489, 0x4D80, 0x5741
TRACK_ENTRY, TRACK_NUMBER, TRACK_UID, TRACK_TYPE, CODEC_ID, DEFAULT_DURATION, AUDIO = 0xAE, 0xD7, 0x73C5, 0x83, 0x86, 0x23E383, 0xE1
SAMPLING_FREQUENCY, CHANNELS, BIT_DEPTH = 0xB5, 0x9F, 0x6264
CLUSTER_TIMESTAMP, SIMPLE_BLOCK, BLOCK_GROUP, BLOCK, BLOCK_DURATION = 0xE7, 0xA3, 0xA0, 0xA1, 0x9B
CUE_POINT, CUE_TIME, CUE_TRACK_POSITIONS, CUE_TRACK, CUE_CLUSTER_POSITION = 0xBB, 0xB3, 0xB7, 0xF7, 0xF1
VOID, CRC_32 = 0xEC, 0xBF

MASTERS = frozenset({EBML, SEGMENT, SEEK_HEAD, INFO, TRACKS, CLUSTER, CUES, TRACK_ENTRY, AUDIO, BLOCK_GROUP, CUE_POINT, CUE_TRACK_POSITIONS})
TOP = frozenset({SEEK_HEAD, INFO, TRACKS, CLUSTER, CUES})

FRAME = 192
FRAME_MS = 24
FRAMES_PER_BLOCK = 16
BLOCKS_PER_CLUSTER = 64


class MediaError(ValueError):
    """Bytes that are not a well-formed file."""


def id_bytes(i: int) -> bytes:
    return i.to_bytes((i.bit_length() + 7) // 8, "big")


def size_bytes(n: int, width: int = 0) -> bytes:
    """A size as a variable-length integer (all ones is reserved for "unknown")."""
    need = next(w for w in range(1, 9) if n < (1 << (7 * w)) - 1)
    w = max(width, need)
    return ((1 << (7 * w)) | n).to_bytes(w, "big")


def element(i: int, body: bytes) -> bytes:
    return id_bytes(i) + size_bytes(len(body)) + body


def uint(i: int, n: int) -> bytes:
    return element(i, n.to_bytes(max(1, (n.bit_length() + 7) // 8), "big"))


def float8(i: int, x: float) -> bytes:
    return element(i, struct.pack(">d", x))


def lace(frames: list[bytes], kind: str) -> tuple[int, bytes]:
    """(lacing bits, body) of a block: "none", "xiph", "fixed" or "ebml"."""
    if kind == "none":
        if len(frames) != 1:
            raise MediaError("one frame only without lacing")
        return 0, frames[0]
    head = bytes([len(frames) - 1])
    if kind == "fixed":
        if len({len(f) for f in frames}) != 1:
            raise MediaError("fixed lacing needs equal frames")
        return 2, head + b"".join(frames)
    if kind == "xiph":
        sizes = b"".join(b"\xff" * (len(f) // 255) + bytes([len(f) % 255]) for f in frames[:-1])
        return 1, head + sizes + b"".join(frames)
    sizes = [size_bytes(len(frames[0]))] if len(frames) > 1 else []
    for a, b in zip(frames, frames[1:-1], strict=False):
        d = len(b) - len(a)
        w = next(w for w in range(1, 9) if abs(d) < 1 << (7 * w - 1))
        sizes.append(((1 << (7 * w)) | (d + (1 << (7 * w - 1)) - 1)).to_bytes(w, "big"))
    return 3, head + b"".join(sizes) + b"".join(frames)


def block(track: int, relative: int, frames: list[bytes], kind: str, key: bool = True) -> bytes:
    bits, body = lace(frames, kind)
    return size_bytes(track) + struct.pack(">hB", relative, (0x80 if key else 0) | bits << 1) + body


def _head(duration: int) -> tuple[bytes, bytes]:
    ebml = element(EBML, uint(EBML_VERSION, 1) + uint(EBML_READ_VERSION, 1) + uint(EBML_MAX_ID, 4) + uint(EBML_MAX_SIZE, 8) + element(DOC_TYPE, b"matroska") + uint(DOC_TYPE_VERSION, 4) + uint(DOC_TYPE_READ, 2))
    info = element(INFO, uint(TIMESTAMP_SCALE, 1_000_000) + float8(DURATION, float(duration)))
    audio = element(AUDIO, float8(SAMPLING_FREQUENCY, 8000.0) + uint(CHANNELS, 1) + uint(BIT_DEPTH, 8))
    entry = uint(TRACK_NUMBER, 1) + uint(TRACK_UID, 1) + uint(TRACK_TYPE, 2) + element(CODEC_ID, b"A_PCM/INT/LIT") + uint(DEFAULT_DURATION, FRAME_MS * 1_000_000) + audio
    return ebml, info + element(TRACKS, element(TRACK_ENTRY, entry))


def write(payload: bytes) -> bytes:
    """A file whose frames of 192 samples are the payload; clusters of laced blocks, then cues."""
    if len(payload) % FRAME:
        raise MediaError("the payload must be whole frames")
    total = len(payload) // FRAME
    ebml, head = _head(total * FRAME_MS)
    body, cues, at = [head], [], len(head)
    per = FRAMES_PER_BLOCK * BLOCKS_PER_CLUSTER
    for first in range(0, total, per):
        time = first * FRAME_MS
        blocks = [uint(CLUSTER_TIMESTAMP, time)]
        for f in range(first, min(first + per, total), FRAMES_PER_BLOCK):
            n = min(FRAMES_PER_BLOCK, total - f)
            raw = payload[f * FRAME : (f + n) * FRAME]
            # frames of one size: fixed lacing, whose body is the payload's own bytes
            top = b"\x81" + struct.pack(">hB", (f - first) * FRAME_MS, 0x84 if n > 1 else 0x80) + (bytes([n - 1]) if n > 1 else b"")
            blocks.append(b"\xa3" + size_bytes(len(top) + len(raw)) + top + raw)
        cluster = element(CLUSTER, b"".join(blocks))
        cues.append(element(CUE_POINT, uint(CUE_TIME, time) + element(CUE_TRACK_POSITIONS, uint(CUE_TRACK, 1) + uint(CUE_CLUSTER_POSITION, at))))
        body.append(cluster)
        at += len(cluster)
    body.append(element(CUES, b"".join(cues)))
    return ebml + element(SEGMENT, b"".join(body))


def read_vint(data, at: int, keep_marker: bool = False) -> tuple[int, int, bool]:
    """(value, length, unknown) of the variable-length integer at ``at``."""
    if at >= len(data):
        raise MediaError(f"the data end at {at}")
    first = data[at]
    if not first:
        raise MediaError(f"no length marker at {at}")
    n = 9 - first.bit_length()
    if at + n > len(data):
        raise MediaError(f"the data end inside an integer at {at}")
    value = int.from_bytes(data[at : at + n], "big")
    bare = value & ((1 << (7 * n)) - 1)
    return (value if keep_marker else bare), n, bare == (1 << (7 * n)) - 1


def elements(data, start: int, end: int, depth: int = 0, inside: int = 0) -> Iterator[tuple[int, int, int, int, int]]:
    """(depth, id, header position, body start, body end), masters before their children.

    A master of unknown size ends where an element begins that cannot be its child.
    """
    at = start
    while at < end:
        i, n, _ = read_vint(data, at, True)
        if inside == CLUSTER and i in TOP:
            return
        size, m, unknown = read_vint(data, at + n)
        body = at + n + m
        stop = end if unknown else body + size
        if stop > end:
            raise MediaError(f"element {i:#x} at {at} is longer than what holds it")
        if i in MASTERS:
            if unknown:
                stop = body
                children = list(elements(data, body, end, depth + 1, i))
                for c in children:
                    stop = max(stop, c[4])
                yield depth, i, at, body, stop
                yield from children
            else:
                yield depth, i, at, body, stop
                yield from elements(data, body, stop, depth + 1, i)
        else:
            yield depth, i, at, body, stop
        at = stop


def frames_of(data, start: int, end: int) -> tuple[int, int, bool, list[tuple[int, int]]]:
    """(track, relative timestamp, key, byte ranges of the frames) of a block body."""
    track, n, _ = read_vint(data, start)
    at = start + n
    if at + 3 > end:
        raise MediaError("a block without header")
    relative, flags = struct.unpack_from(">hB", data, at)
    at += 3
    kind = flags >> 1 & 3
    if not kind:
        return track, relative, bool(flags & 0x80), [(at, end)]
    count = data[at] + 1
    at += 1
    if kind == 2:
        each, rest = divmod(end - at, count)
        if rest:
            raise MediaError("frames of fixed lacing do not divide the block")
        return track, relative, bool(flags & 0x80), [(at + k * each, at + (k + 1) * each) for k in range(count)]
    sizes: list[int] = []
    for k in range(count - 1):
        if kind == 1:
            size = 0
            while data[at] == 255:
                size += 255
                at += 1
            size += data[at]
            at += 1
        else:
            value, n, _ = read_vint(data, at)
            at += n
            size = value if not k else sizes[-1] + value - ((1 << (7 * n - 1)) - 1)
        sizes.append(size)
    sizes.append(end - at - sum(sizes))
    if min(sizes) < 0:
        raise MediaError("laced sizes exceed the block")
    ranges = []
    for s in sizes:
        ranges.append((at, at + s))
        at += s
    return track, relative, bool(flags & 0x80), ranges


@dataclass
class Media:
    """What a file says: tracks, packets (track, timestamp, start, end, key, cluster), cues."""

    scale: int = 1_000_000
    duration: float = 0.0
    tracks: dict[int, dict] = field(default_factory=dict)
    packets: list[tuple[int, int, int, int, bool, int]] = field(default_factory=list)
    cues: list[tuple[int, int, int]] = field(default_factory=list)
    clusters: list[int] = field(default_factory=list)
    segment: int = 0


def parse(data) -> Media:
    out = Media()
    number = lambda a, b: int.from_bytes(data[a:b], "big")
    real = lambda a, b: struct.unpack(">d" if b - a == 8 else ">f", bytes(data[a:b]))[0] if b > a else 0.0
    track, time, cue_time, cue_track, fresh = {}, 0, 0, 0, []
    seen = False
    for _, i, at, a, b in elements(data, 0, len(data)):
        if i == EBML:
            seen = True
        elif i == SEGMENT:
            out.segment = a
        elif i == CLUSTER:
            out.clusters.append(at - out.segment)
        elif i == CLUSTER_TIMESTAMP:
            time = number(a, b)
        elif i in (SIMPLE_BLOCK, BLOCK):
            t, relative, key, ranges = frames_of(data, a, b)
            step = out.tracks.get(t, {}).get("default_ns", 0) // out.scale
            c = len(out.clusters) - 1
            out.packets += [(t, time + relative + k * step, x, y, key, c) for k, (x, y) in enumerate(ranges)]
        elif i == TIMESTAMP_SCALE:
            out.scale = number(a, b)
        elif i == DURATION:
            out.duration = real(a, b)
        elif i == TRACK_ENTRY:
            track = {}
            fresh.append(track)
        elif i == TRACK_NUMBER:
            out.tracks[number(a, b)] = track
        elif i == TRACK_TYPE:
            track["type"] = number(a, b)
        elif i == CODEC_ID:
            track["codec"] = bytes(data[a:b]).decode("ascii")
        elif i == DEFAULT_DURATION:
            track["default_ns"] = number(a, b)
        elif i == SAMPLING_FREQUENCY:
            track["rate"] = real(a, b)
        elif i == CHANNELS:
            track["channels"] = number(a, b)
        elif i == BIT_DEPTH:
            track["bits"] = number(a, b)
        elif i == CUE_TIME:
            cue_time = number(a, b)
        elif i == CUE_TRACK:
            cue_track = number(a, b)
        elif i == CUE_CLUSTER_POSITION:
            out.cues.append((cue_time, cue_track, number(a, b)))
    if not seen:
        raise MediaError("no header")
    return out


def samples(data: bytes, media: Media, track: int = 1) -> bytes:
    """The track's bytes in order of time."""
    view = memoryview(data)
    return b"".join([view[a:b] for t, _, a, b, _, _ in media.packets if t == track])


def pad(raw: bytes) -> bytes:
    """Spaces up to a positive multiple of one frame."""
    return raw + b" " * (max(FRAME, -(-len(raw) // FRAME) * FRAME) - len(raw))


def feature(payload: bytes, media: Media) -> str:
    """Packets, clusters, cues that hit a cluster, end time, mean and spread of the samples,
    loudest frame: all from what was read back."""
    x = np.frombuffer(payload, np.uint8)
    level = x.reshape(-1, FRAME).astype(np.float32).std(axis=1)
    hits = len({p for _, _, p in media.cues} & set(media.clusters))
    end = media.packets[-1][1] + FRAME_MS if media.packets else 0
    total, square = int(x.sum(dtype=np.int64)), int((x.astype(np.int64) ** 2).sum())
    return f"packets={len(media.packets)};clusters={len(media.clusters)};cues={hits};end_ms={end};sum={total};square={square};loudest={int(level.argmax())}"


REPORT = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"


def media_report(docs: DataFrame) -> DataFrame:
    """Each text stored as a file, read back and described (one row per document).

    Null text is empty, which stores one frame of spaces.  Rows are independent:
    repeated rows, ties and extra columns make no difference.
    """

    def run(batches):
        for batch in batches:
            for part in pieces(batch, "text"):
                rows = []
                for doc, text in zip(part.column(0).to_pylist(), part.column(1).cast(pa.binary()).to_pylist(), strict=True):
                    raw = text or b""
                    data = write(pad(raw))
                    media = parse(data)
                    got = samples(data, media)
                    rows.append((doc, len(raw), len(got), hashlib.sha256(got).hexdigest(), zlib.crc32(got[-16:]), len(data), hashlib.sha256(data).hexdigest(), feature(got, media)))
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), _REPORT_TYPES, strict=True)], names=_REPORT_NAMES)

    return docs.select("doc_id", "text").mapInArrow(run, REPORT)


_REPORT_NAMES = [c.split()[0] for c in REPORT.split(", ")]
_REPORT_TYPES = [{"long": pa.int64(), "string": pa.string()}[c.split()[1]] for c in REPORT.split(", ")]

PACKETS = "media_id long, track int, timestamp long, start long, end long, key boolean, cluster int"


def packet_table(media: DataFrame) -> DataFrame:
    """(media_id, content) to one row per packet with its byte range; bad files raise ``MediaError``."""

    def run(batches):
        for batch in batches:
            for k, data in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                rows = parse(data).packets if data else []
                if rows:
                    t, ts, a, b, key, c = zip(*rows, strict=True)
                    yield pa.RecordBatch.from_arrays([pa.array([k] * len(rows), pa.int64()), pa.array(t, pa.int32()), pa.array(ts, pa.int64()), pa.array(a, pa.int64()), pa.array(b, pa.int64()), pa.array(key, pa.bool_()), pa.array(c, pa.int32())], names=["media_id", "track", "timestamp", "start", "end", "key", "cluster"])

    return media.select("media_id", "content").mapInArrow(run, PACKETS)
