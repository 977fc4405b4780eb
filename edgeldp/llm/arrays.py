"""Shared helpers: Arrow columns as flat byte buffers, segment hashes and salted ids."""

from __future__ import annotations

import ctypes
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Bytes of text that one NumPy step handles at once; temporaries are a few dozen times as large.
STEP_BYTES = 2 << 20

_MIX1, _MIX2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
_HASH_ROWS = 16
_PLACES = np.random.default_rng(20240229).integers(1, 1 << 63, size=(_HASH_ROWS, 256), dtype=np.uint64) | np.uint64(1)
_STRIDE = np.array([pow(0x9E3779B97F4A7C15, k, 1 << 64) | 1 for k in range(4096)], dtype=np.uint64)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser, elementwise."""
    x = x ^ (x >> np.uint64(30))
    x = x * _MIX1
    x ^= x >> np.uint64(27)
    x = x * _MIX2
    x ^= x >> np.uint64(31)
    return x


def buffers(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and int64 offsets (length + 1) of a string column; null is the empty text."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = pc.fill_null(column.cast(pa.large_string()), "")
    if len(column) == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, off, data = column.buffers()
    off = np.frombuffer(off, np.int64)[column.offset : column.offset + len(column) + 1]
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[off[0] : off[-1]], off - off[0]


def steps(off: np.ndarray, limit: int = STEP_BYTES) -> Iterator[tuple[int, int]]:
    """Row ranges of at most about ``limit`` bytes; a longer text is a range of its own."""
    i, n = 0, len(off) - 1
    while i < n:
        j = max(i + 1, int(np.searchsorted(off, off[i] + limit, "right")) - 1)
        yield i, j
        i = j


def segment_hashes(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray, seed: int = 0) -> np.ndarray:
    """A 64-bit hash of each byte range; ranges are ordered and do not overlap."""
    if len(starts) == 0:
        return np.zeros(0, np.uint64)
    lens = ends - starts
    total = int(lens.sum())
    first = np.cumsum(lens) - lens
    place = np.arange(total, dtype=np.int64) - np.repeat(first, lens)
    pos = np.repeat(starts, lens) + place
    vals = _PLACES.ravel()[((place & (_HASH_ROWS - 1)) << 8) | raw[pos]]
    if int(lens.max()) > _HASH_ROWS:
        vals = vals * _STRIDE[(place >> 4) & 4095]
    out = np.zeros(len(starts), np.uint64)
    full = lens > 0
    if full.any():
        out[full] = np.add.reduceat(vals, first[full])
    return mix(out ^ (lens.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) ^ np.uint64(seed))


_BLANK = np.zeros(256, bool)
_BLANK[[9, 10, 11, 12, 13, 32]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


def words(raw: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of the runs of non-blank bytes (blank: tab to carriage return, space), and each one's row."""
    n = len(raw)
    if n == 0:
        z = np.zeros(0, np.int64)
        return z, z, z
    solid = ~_BLANK[raw]
    begin = solid.copy()
    begin[1:] &= ~solid[:-1]
    edge = off[1:-1]
    edge = edge[edge < n]
    begin[edge] = solid[edge]
    stop = solid.copy()
    stop[:-1] &= ~solid[1:]
    before = edge[edge > 0] - 1
    stop[before] = solid[before]
    starts, ends = np.flatnonzero(begin), np.flatnonzero(stop) + 1
    return starts, ends, np.searchsorted(off, starts, "right") - 1


def lower(raw: np.ndarray) -> np.ndarray:
    """A-Z in lower case; all other bytes as they are."""
    return _LOWER[raw]


def crc_of_id(value: int | None) -> int:
    """crc32 of the id's decimal text; a null id counts as the empty text."""
    return zlib.crc32(b"" if value is None else str(value).encode())


def pairs_in_runs(sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For runs of the given sizes laid end to end: each element's run and its place in the run."""
    run = np.repeat(np.arange(len(sizes)), sizes)
    return run, np.arange(len(run)) - np.repeat(np.cumsum(sizes) - sizes, sizes)


def release() -> None:
    """Give freed memory back to the system, so that a worker's later tasks don't add to what earlier ones needed."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass
