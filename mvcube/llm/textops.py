"""Vectorised byte, word and n-gram kernels over Arrow string columns.

Every text operator of this subpackage needs the same primitives over *whole* texts: word boundaries, 64-bit word
hashes, n-gram hashes, line boundaries.  They are computed for a whole Arrow batch at once with NumPy on the raw UTF-8
buffer, so no Python object exists per word.  A word is a maximal run of bytes outside ``0x20`` and ``0x09-0x0D``.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

U64 = np.uint64
#: Bytes handled per kernel call; a longer single text still goes through whole.
BATCH_BYTES = 3 << 20

_rng = np.random.Generator(np.random.PCG64(20240607))
_BYTE_CODE = _rng.integers(1, 2**63, 256, dtype=np.int64).astype(U64) * U64(2) + U64(1)
_BASE = U64(0x9E3779B97F4A7C15 | 1) ^ U64(0b100)  # odd: invertible modulo 2**64
_INVERSE = U64(pow(int(_BASE), -1, 1 << 64))
#: Words of more bytes are hashed byte by byte.
LONG_WORD = 64
_LOW_BYTES = np.array([(1 << 8 * k) - 1 for k in range(9)], U64)
_powers: dict[str, np.ndarray] = {}


def _power_table(n: int) -> tuple[np.ndarray, np.ndarray]:
    have = _powers.get("up")
    if have is None or len(have) < n:
        size = max(n, 1 << 16)
        up, down = np.full(size, _BASE, U64), np.full(size, _INVERSE, U64)
        up[0] = down[0] = 1
        _powers["up"], _powers["down"] = np.cumprod(up, dtype=U64), np.cumprod(down, dtype=U64)
    return _powers["up"], _powers["down"]


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser (shift-multiply rounds)."""
    x = x.astype(U64, copy=True)
    x ^= x >> U64(30)
    x *= U64(0xBF58476D1CE4E5B9)
    x ^= x >> U64(27)
    x *= U64(0x94D049BB133111EB)
    x ^= x >> U64(31)
    return x


def buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets of a string column; null becomes an empty text."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.cast(pa.large_binary()) if column.type != pa.large_binary() else column
    if column.null_count:
        column = column.fill_null(b"")
    _, offsets, data = column.buffers()
    off = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1]
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[off[0] : off[-1]], (off - off[0])


def keep_memory(most: int = 32 << 20) -> None:
    """Makes this worker use freed blocks of up to ``most`` bytes again, which spares page faults; ``trim_memory`` ends that."""
    import ctypes

    pa.set_memory_pool(pa.system_memory_pool())
    libc = ctypes.CDLL(None)
    if hasattr(libc, "mallopt"):
        libc.mallopt(-3, most)  # blocks above this are mapped on their own
        libc.mallopt(-1, 1 << 27)  # free memory at the heap's end that is kept


def trim_memory() -> None:
    """Hands all free pages of this worker back to the system."""
    import ctypes

    libc = ctypes.CDLL(None)
    if hasattr(libc, "malloc_trim"):
        libc.malloc_trim(0)


def slices(batches: Iterator[pa.RecordBatch], text: str, most: int = BATCH_BYTES) -> Iterator[pa.RecordBatch]:
    """The batches cut by bytes of text, so that a kernel's memory follows ``most`` and not the row count."""
    keep_memory()
    for batch in batches:
        if not batch.num_rows:
            continue
        _, off = buffers(batch.column(batch.schema.get_field_index(text)))
        start = 0
        while start < batch.num_rows:
            end = max(start + 1, int(np.searchsorted(off, off[start] + most, "right")) - 1)
            yield batch.slice(start, end - start)
            start = end
    _powers.clear()
    trim_memory()


def span_hashes(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit content hashes of the byte ranges, from one prefix sum over the buffer."""
    up, down = _power_table(len(raw) + 1)
    sums = np.empty(len(raw) + 1, U64)
    sums[0] = 0
    np.cumsum(_BYTE_CODE[raw] * up[: len(raw)], out=sums[1:])
    return mix((sums[ends] - sums[starts]) * down[starts] + (ends - starts).astype(U64))


def _chunk_hashes(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit content hashes of short byte ranges, eight bytes a step; ranges over LONG_WORD bytes go through ``span_hashes``."""
    size = ends - starts
    out = mix(size.astype(U64))
    padded = np.concatenate((raw, np.zeros(8, np.uint8)))
    eight = np.ndarray(len(raw), "<u8", buffer=padded, strides=(1,))
    at, here, left = starts, None, size
    for step in range(LONG_WORD // 8):
        got = eight[at] & _LOW_BYTES[np.minimum(left, 8)]
        if here is None:
            out = mix(out * U64(3) + got)
        else:
            out[here] = mix(out[here] * U64(3) + got)
        more = np.flatnonzero(left > 8)
        if not len(more):
            return out
        here = more if here is None else here[more]
        at, left = at[more] + 8, left[more] - 8
    out[here] = span_hashes(raw, starts[here], ends[here])
    return out


def words(raw: np.ndarray, off: np.ndarray, lower: bool = False) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(starts, ends, hashes, first word of each text plus the total)."""
    if lower:
        raw = raw + (((raw - np.uint8(65)) < 26).view(np.uint8) << np.uint8(5))
    inside = ((raw - np.uint8(9)) >= 5) & (raw != 32)
    begin, stop = inside.copy(), inside.copy()
    if len(raw):
        begin[1:] &= ~inside[:-1]
        stop[:-1] &= ~inside[1:]
        heads = off[:-1][off[:-1] < off[1:]]  # a text's first byte never continues the text before it
        begin[heads] = inside[heads]
        stop[heads[1:] - 1] = inside[heads[1:] - 1]
    starts, ends = np.flatnonzero(begin), np.flatnonzero(stop) + 1
    hashes = _chunk_hashes(raw, starts, ends) if len(starts) else np.zeros(0, U64)
    return starts, ends, hashes, np.searchsorted(starts, off)


def ngrams(hashes: np.ndarray, n: int) -> np.ndarray:
    """Hash of the n items from each position on; the last n - 1 places wrap and must not be used."""
    out = mix(hashes + U64(n))
    for k in range(1, n):
        out = mix(out * U64(3) + np.roll(hashes, -k))
    return out


def segment_ids(first: np.ndarray) -> np.ndarray:
    """The text of each item, from the first item of each text."""
    return np.repeat(np.arange(len(first) - 1), np.diff(first))


def order_in_segments(segment: np.ndarray, value: np.ndarray) -> np.ndarray:
    """Order by segment, then by the upper 43 bits of the value: one sort of packed keys where segments are few enough."""
    if len(segment) and int(segment.max()) < 1 << 21:
        return np.argsort((segment.astype(U64) << U64(43)) | (value >> U64(21)))
    return np.lexsort((value, segment))


def unique_in_segments(segment: np.ndarray, value: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct (segment, value) pairs, in order of segments."""
    order = order_in_segments(segment, value)
    s, v = segment[order], value[order]
    keep = np.ones(len(s), bool)
    keep[1:] = (s[1:] != s[:-1]) | (v[1:] != v[:-1])
    return s[keep], v[keep]


def segment_sums(n: int, segment: np.ndarray, value: np.ndarray) -> np.ndarray:
    """Wrapping 64-bit sums per segment; segments ascend."""
    sums = np.concatenate((np.zeros(1, U64), np.cumsum(value, dtype=U64)))
    sides = np.searchsorted(segment, np.arange(n + 1))
    return sums[sides[1:]] - sums[sides[:-1]]
