"""Vectorised work on whole UTF-8 texts: Arrow batches in bounded chunks, words, polynomial hashes.

All functions see texts as one byte array with document offsets. Chunks hold whole documents and about
``CHUNK`` bytes, so memory follows the chunk or the single longest text, never the partition.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa

CHUNK = 1 << 19
U64 = np.uint64
MULTIPLIER = U64(0x9E3779B97F4A7C15 | 1)


def mix64(x: np.ndarray) -> np.ndarray:
    """Finaliser that spreads every input bit over all output bits."""
    x = x ^ (x >> U64(30))
    x = x * U64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> U64(27))
    x = x * U64(0x94D049BB133111EB)
    return x ^ (x >> U64(31))


BYTE_CODE = mix64(np.arange(1, 257, dtype=U64) * U64(0xD6E8FEB86659FD93))
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
SPACE = np.zeros(256, bool)
SPACE[[0x20, *range(0x09, 0x0E)]] = True


@lru_cache(maxsize=2)
def _powers(n: int, inverse: bool) -> np.ndarray:
    out = np.full(n, U64(pow(int(MULTIPLIER), -1, 1 << 64)) if inverse else MULTIPLIER, U64)
    out[0] = 1
    return np.multiply.accumulate(out)


def powers(n: int, inverse: bool = False) -> np.ndarray:
    """At least n powers of MULTIPLIER or of its inverse modulo 2**64, kept between calls."""
    return _powers(max(CHUNK + (CHUNK >> 2), 1 << (n - 1).bit_length()), inverse)


def chunks(batches: Iterator[pa.RecordBatch], column: str = "text", limit: int = CHUNK) -> Iterator[pa.RecordBatch]:
    """Slices of whole rows with about ``limit`` text bytes each; a longer text stands alone."""
    for batch in batches:
        if not batch.num_rows:
            continue
        ends = np.cumsum(lengths(batch.column(column)))
        at = 0
        while at < batch.num_rows:
            base = ends[at - 1] if at else 0
            to = max(at + 1, int(np.searchsorted(ends, base + limit, "right")))
            yield batch.slice(at, to - at)
            at = to


def lengths(col: pa.Array) -> np.ndarray:
    import pyarrow.compute as pc

    n = pc.fill_null(pc.binary_length(col), 0)
    return n.to_numpy(zero_copy_only=False).astype(np.int64)


def buffer(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string or binary column; null counts as empty."""
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks()
    if col.null_count:
        import pyarrow.compute as pc

        col = pc.fill_null(col, b"" if pa.types.is_binary(col.type) or pa.types.is_large_binary(col.type) else "")
    wide = pa.types.is_large_string(col.type) or pa.types.is_large_binary(col.type)
    n = len(col)
    if n == 0:
        return np.empty(0, np.uint8), np.zeros(1, np.int64)
    _, offs, data = col.buffers()
    o = np.frombuffer(offs, np.int64 if wide else np.int32)[col.offset : col.offset + n + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8)[o[0] : o[-1]] if data is not None else np.empty(0, np.uint8)
    return raw, o - o[0]


def spans_of(keep: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Maximal runs of ``keep`` that stay within documents: starts, ends, and runs before each document."""
    n = len(keep)
    if n == 0:
        return np.empty(0, np.int64), np.empty(0, np.int64), np.zeros(len(offsets), np.int64)
    edge = np.zeros(n + 1, bool)
    edge[offsets] = True
    before = np.empty(n, bool)
    before[0] = False
    before[1:] = keep[:-1]
    starts = np.flatnonzero(keep & (~before | edge[:n]))
    after = np.empty(n, bool)
    after[-1] = False
    after[:-1] = keep[1:]
    ends = np.flatnonzero(keep & (~after | edge[1:])) + 1
    return starts, ends, np.searchsorted(starts, offsets)


def prefix_hash(raw: np.ndarray) -> np.ndarray:
    """cum[i] = sum of code(byte j) * M**j for j < i, modulo 2**64."""
    cum = np.zeros(len(raw) + 1, U64)
    np.cumsum(BYTE_CODE[raw] * powers(len(raw) + 1)[: len(raw)], out=cum[1:])
    return cum


def range_hash(cum: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hashes of byte ranges, equal for equal bytes wherever they stand in whichever chunk."""
    return mix64((cum[ends] - cum[starts]) * powers(len(cum), inverse=True)[starts] ^ (ends - starts).astype(U64))


def words(raw: np.ndarray, offsets: np.ndarray, lower: bool = True) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the words ``[^\\x20\\x09-\\x0D]+`` (A-Z lowered) and the number of words before each document."""
    if lower:
        raw = LOWER[raw]
    starts, ends, at = spans_of(~SPACE[raw], offsets)
    return range_hash(prefix_hash(raw), starts, ends), at


def text_crc(text: bytes) -> int:
    return zlib.crc32(text) & 0xFFFFFFFF
