"""Matroska media columns: a writer for lossless sample tracks and a parser to packet tables.

The parser reads variable-length EBML elements (known and unknown sizes), clusters, SimpleBlocks and BlockGroups, all
four lacing modes and cues, and gives a row per frame with timestamp, track and byte range.

Defined cases: null text is an empty payload (padded to one frame); bytes that are no Matroska file give one row with
``error`` set in ``packet_table``; an empty table gives no rows; texts of any length pass through whole, a row at a time.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from mvcube.llm import textops as T
from mvcube.llm.shared import documents

# Element ids of the container format.
EBML, DOC_TYPE, SEGMENT, SEEK_HEAD, INFO, SCALE = 0x1A45DFA3, 0x4282, 0x18538067, 0x114D9B74, 0x1549A966, 0x2AD7B1
TRACKS, TRACK, NUMBER, UID, KIND, CODEC, FRAME_NS = 0x1654AE6B, 0xAE, 0xD7, 0x73C5, 0x83, 0x86, 0x23E383
AUDIO, RATE, CHANNELS, DEPTH = 0xE1, 0xB5, 0x9F, 0x6264
CLUSTER, TIMESTAMP, SIMPLE, GROUP, BLOCK, LASTS = 0x1F43B675, 0xE7, 0xA3, 0xA0, 0xA1, 0x9B
CUES, POINT, CUE_TIME, POSITIONS, CUE_TRACK, CUE_CLUSTER = 0x1C53BB6B, 0xBB, 0xB3, 0xB7, 0xF7, 0xF1
NO_LACING, XIPH, FIXED_SIZE, EBML_LACING = 0, 1, 2, 3

FRAME = 576
SAMPLE_RATE = 8000
FRAMES_PER_BLOCK = 8
BLOCKS_PER_CLUSTER = 8
MS = 1_000_000


def vint(value: int) -> bytes:
    n = 1
    while value >= (1 << 7 * n) - 1:  # all ones is reserved for an unknown size
        n += 1
    return (value | 1 << 7 * n).to_bytes(n, "big")


def element(kind: int, body: bytes) -> bytes:
    return kind.to_bytes((kind.bit_length() + 7) // 8, "big") + vint(len(body)) + body


def number(kind: int, value: int) -> bytes:
    return element(kind, value.to_bytes(max(1, (value.bit_length() + 7) // 8), "big"))


def signed_vint(value: int) -> bytes:
    n = 1
    while not -(1 << 7 * n - 1) < value < (1 << 7 * n - 1):
        n += 1
    return (value + (1 << 7 * n - 1) - 1 | 1 << 7 * n).to_bytes(n, "big")


def block(track: int, relative: int, frames: list[bytes], lacing: int) -> bytes:
    """Body of a SimpleBlock or Block."""
    lacing = lacing if len(frames) > 1 else NO_LACING
    if lacing == FIXED_SIZE and len({len(f) for f in frames}) > 1:
        lacing = EBML_LACING
    head = vint(track) + struct.pack(">hB", relative, 0x80 | lacing << 1)
    if lacing != NO_LACING:
        head += bytes([len(frames) - 1])
    sizes = [len(f) for f in frames]
    if lacing == XIPH:
        head += b"".join(b"\xff" * (s // 255) + bytes([s % 255]) for s in sizes[:-1])
    elif lacing == EBML_LACING:
        head += vint(sizes[0]) + b"".join(signed_vint(b - a) for a, b in zip(sizes[:-2], sizes[1:-1], strict=False))
    return head + b"".join(frames)


_HEAD = element(EBML, number(0x4286, 1) + number(0x42F7, 1) + number(0x42F2, 4) + number(0x42F3, 8) + element(DOC_TYPE, b"matroska") + number(0x4287, 4) + number(0x4285, 2))


def write_media(payload: bytes, frame: int = FRAME, rate: int = SAMPLE_RATE) -> bytes:
    """One track of 8-bit samples; frames of ``frame`` bytes, blocks that cycle through the lacing modes, cues by cluster."""
    step_ns = frame * 1_000_000_000 // rate
    info = element(INFO, number(SCALE, MS) + element(0x4489, struct.pack(">d", len(payload) * 1000 / rate)) + element(0x4D80, b"mvcube") + element(0x5741, b"mvcube"))
    track = number(NUMBER, 1) + number(UID, 1) + number(KIND, 2) + element(CODEC, b"A_PCM/INT/LIT") + number(FRAME_NS, step_ns)
    audio = element(AUDIO, element(RATE, struct.pack(">d", rate)) + number(CHANNELS, 1) + number(DEPTH, 8))
    parts = [info, element(TRACKS, element(TRACK, track + audio))]
    at, cues = sum(map(len, parts)), []
    per_block, per_cluster = frame * FRAMES_PER_BLOCK, frame * FRAMES_PER_BLOCK * BLOCKS_PER_CLUSTER
    for c in range(0, len(payload), per_cluster):
        start = c // frame * step_ns // MS
        body = [number(TIMESTAMP, start)]
        for i, b in enumerate(range(c, min(c + per_cluster, len(payload)), per_block)):
            frames = [payload[f : f + frame] for f in range(b, min(b + per_block, len(payload)), frame)]
            body.append(element(SIMPLE, block(1, b // frame * step_ns // MS - start, frames, (FIXED_SIZE, EBML_LACING, XIPH)[i % 3])))
        made = element(CLUSTER, b"".join(body))
        cues.append(element(POINT, number(CUE_TIME, start) + element(POSITIONS, number(CUE_TRACK, 1) + number(CUE_CLUSTER, at))))
        parts.append(made)
        at += len(made)
    parts.append(element(CUES, b"".join(cues)))
    return _HEAD + element(SEGMENT, b"".join(parts))


@dataclass
class Media:
    """What a file holds: rows (track, timestamp_ns, offset, size, keyframe, cluster, lacing), tracks and cues."""

    doc_type: str = ""
    packets: list[tuple[int, int, int, int, bool, int, int]] = field(default_factory=list)
    tracks: dict[int, dict] = field(default_factory=dict)
    cues: list[tuple[int, int, int]] = field(default_factory=list)


def _read_vint(data: bytes, at: int, end: int) -> tuple[int, int, bool]:
    """(value without marker, next position, whether all value bits are ones)."""
    if at >= end or not data[at]:
        raise ValueError("broken variable-length number")
    n = 9 - data[at].bit_length()
    if at + n > end:
        raise ValueError("truncated variable-length number")
    value = int.from_bytes(data[at : at + n], "big") & (1 << 7 * n) - 1
    return value, at + n, value == (1 << 7 * n) - 1


def _children(data: bytes, at: int, end: int, siblings: frozenset[int] = frozenset()) -> Iterator[tuple[int, int, int]]:
    """(id, body start, body end) of each element; one of unknown size lasts until an element that can't be inside it."""
    while at < end:
        n = 9 - data[at].bit_length()
        if n > 4 or at + n > end:
            raise ValueError("broken element id")
        kind, at = int.from_bytes(data[at : at + n], "big"), at + n
        size, at, unknown = _read_vint(data, at, end)
        if unknown:
            stop = end
            if kind == CLUSTER:
                for inner, _, last in _children(data, at, end, frozenset((CLUSTER, CUES, SEEK_HEAD, INFO, TRACKS, SEGMENT))):
                    if inner == -1:
                        stop = last
                        break
        else:
            stop = at + size
            if stop > end:
                raise ValueError("element beyond its parent")
        if kind in siblings:
            yield -1, at, _start_of(data, at, kind)
            return
        yield kind, at, stop
        at = stop


def _start_of(data: bytes, body: int, kind: int) -> int:
    """Where the element with this id and body begins."""
    mark = kind.to_bytes((kind.bit_length() + 7) // 8, "big")
    return data.rindex(mark, max(0, body - 12), body)


def _unsigned(data: bytes, a: int, b: int) -> int:
    return int.from_bytes(data[a:b], "big")


def lace_sizes(data: bytes, at: int, end: int, lacing: int) -> tuple[list[int], int]:
    """Sizes of a block's frames and where the first begins."""
    if lacing == NO_LACING:
        return [end - at], at
    n, at = data[at] + 1, at + 1
    if lacing == FIXED_SIZE:
        if (end - at) % n:
            raise ValueError("uneven fixed-size lace")
        return [(end - at) // n] * n, at
    sizes: list[int] = []
    for i in range(n - 1):
        if lacing == XIPH:
            size = 0
            while data[at] == 255:
                size, at = size + 255, at + 1
            size, at = size + data[at], at + 1
        else:
            width = 9 - data[at].bit_length()
            value, at, _ = _read_vint(data, at, end)
            size = value if not i else sizes[-1] + value - ((1 << 7 * width - 1) - 1)
        sizes.append(size)
    sizes.append(end - at - sum(sizes))
    if min(sizes) < 0:
        raise ValueError("lace beyond its block")
    return sizes, at


def parse_media(data: bytes) -> Media:
    """The packet table of a file; raises ValueError where the bytes are no such file."""
    out, scale = Media(), MS
    top = list(_children(data, 0, len(data)))
    if not top or top[0][0] != EBML:
        raise ValueError("no EBML header")
    for kind, a, b in _children(data, *top[0][1:]):
        if kind == DOC_TYPE:
            out.doc_type = data[a:b].decode("ascii", "replace")
    for kind, seg, seg_end in top[1:]:
        if kind != SEGMENT:
            continue
        for kind, a, b in _children(data, seg, seg_end):
            if kind == INFO:
                for k, x, y in _children(data, a, b):
                    scale = _unsigned(data, x, y) if k == SCALE else scale
            elif kind == TRACKS:
                for k, x, y in _children(data, a, b):
                    if k == TRACK:
                        entry = {i: (p, q) for i, p, q in _children(data, x, y)}
                        read = lambda i, e=entry: _unsigned(data, *e[i]) if i in e else 0
                        out.tracks[read(NUMBER)] = {"type": read(KIND), "codec": data[slice(*entry[CODEC])].decode("ascii", "replace") if CODEC in entry else "", "frame_ns": read(FRAME_NS)}
            elif kind == CUES:
                for k, x, y in _children(data, a, b):
                    if k == POINT:
                        point = {i: (p, q) for i, p, q in _children(data, x, y)}
                        spots = {i: _unsigned(data, p, q) for i, p, q in _children(data, *point[POSITIONS])}
                        out.cues.append((_unsigned(data, *point[CUE_TIME]) * scale, spots.get(CUE_TRACK, 0), seg + spots.get(CUE_CLUSTER, 0)))
            elif kind == CLUSTER:
                base, cluster = 0, _start_of(data, a, CLUSTER)
                for k, x, y in _children(data, a, b):
                    if k == TIMESTAMP:
                        base = _unsigned(data, x, y)
                    elif k == SIMPLE:
                        _block(data, x, y, base, scale, cluster, out, None)
                    elif k == GROUP:
                        inner = {i: (p, q) for i, p, q in _children(data, x, y)}
                        if BLOCK in inner:
                            _block(data, *inner[BLOCK], base, scale, cluster, out, 0xFB not in inner)
    return out


def _block(data: bytes, at: int, end: int, base: int, scale: int, cluster: int, out: Media, keyframe: bool | None) -> None:
    track, at, _ = _read_vint(data, at, end)
    relative, flags = struct.unpack_from(">hB", data, at)
    lacing = flags >> 1 & 3
    sizes, at = lace_sizes(data, at + 3, end, lacing)
    step = out.tracks.get(track, {}).get("frame_ns", 0)
    for i, size in enumerate(sizes):
        out.packets.append((track, (base + relative) * scale + i * step, at, size, bool(flags & 0x80) if keyframe is None else keyframe, cluster, lacing))
        at += size


def samples_of(data: bytes, media: Media, track: int = 1) -> bytes:
    return b"".join(data[o : o + s] for t, _, o, s, *_ in media.packets if t == track)


def packet_table(df: DataFrame, id_col: str, content_col: str) -> DataFrame:
    """A row per frame of each file in a binary column; one row with ``error`` for content that can't be parsed."""
    kind = df.schema[id_col].dataType.simpleString()

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["track", "timestamp_ns", "offset", "size", "keyframe", "cluster", "lacing"]
        types = [pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.bool_(), pa.int64(), pa.int32()]
        for batch in batches:
            for i, content in enumerate(batch.column(1)):
                try:
                    rows, error = parse_media(content.as_py() or b"").packets, None
                except (ValueError, IndexError, KeyError, struct.error) as e:
                    rows, error = [(None,) * 7], str(e) or type(e).__name__
                columns = [pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)] if rows else [pa.array([], t) for t in types]
                yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array([i] * len(rows), pa.int64())), *columns, pa.array([error] * len(rows), pa.string())], [id_col, *names, "error"])

    return df.select(id_col, content_col).mapInArrow(kernel, f"`{id_col}` {kind}, track int, timestamp_ns long, offset long, size long, keyframe boolean, cluster long, lacing int, error string")


def media_features(payload: bytes, media: Media, n_bytes: int) -> str:
    x = np.frombuffer(payload, np.uint8).astype(np.int64) - 128
    crossings = int(np.count_nonzero((x[1:] ^ x[:-1]) < 0))
    return f"packets={len(media.packets)};clusters={len(media.cues)};ns={media.packets[-1][1]};mean={x.mean():.6f};energy={(x * x).mean():.6f};crossings={crossings};pad={len(payload) - n_bytes}"


def media_columns(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep_media: bool = False) -> DataFrame:
    """Each text stored as a Matroska file, parsed, read back and measured; ``keep_media`` adds the file itself."""
    kind = docs.schema[id_col].dataType.simpleString()

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in T.slices(batches, "text"):
            raw, off = T.buffers(batch.column(1))
            rows, bounds, data = [], off.tolist(), raw.tobytes()
            for a, b in zip(bounds, bounds[1:], strict=False):
                body = data[a:b]
                stored = write_media(body + b"\xff" * (max(FRAME, -(-len(body) // FRAME) * FRAME) - len(body)))
                media = parse_media(stored)
                back = samples_of(stored, media)
                rows.append((len(body), len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-32:]), len(stored), hashlib.sha256(stored).hexdigest(), media_features(back, media, len(body)), *((stored,) if keep_media else ())))
            types = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.binary()]
            columns = list(zip(*rows, strict=True))
            yield pa.RecordBatch.from_arrays([batch.column(0), *[pa.array(c, t) for c, t in zip(columns, types, strict=False)]], ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "media"][: len(columns) + 1])

    out = f"doc_id {kind}, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string" + ", media binary" * keep_media
    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(kernel, out)


def op2_matroska_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media_columns(documents(spark, sf_dir))
