"""Vectorised byte kernel over Arrow string buffers: words, lines and rolling hashes without Python strings.

Every function works on one block: `buf`, the UTF-8 bytes of some whole documents, and `offs`, where each begins and
the last ends. A document is never split, so a block is as large as BLOCK or as its single longer document.
"""

from __future__ import annotations

import ctypes
from collections.abc import Iterator

import numpy as np
import pyarrow as pa

BLOCK = 2 << 20
_M64 = (1 << 64) - 1
_BASE = 0x9E3779B97F4A7C15 | 1
_INV = pow(_BASE, -1, 1 << 64)
#: White space of words: blank and \x09-\x0D.
SPACE = np.zeros(256, bool)
SPACE[[32, 9, 10, 11, 12, 13]] = True
#: White space and ASCII punctuation.
BREAK = SPACE.copy()
BREAK[[b for b in range(33, 127) if not chr(b).isalnum()]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
U = np.uint64


def mix(h: np.ndarray) -> np.ndarray:
    """Finalises 64-bit hashes, so that each bit depends on all."""
    h = h ^ (h >> U(33))
    h = h * U(0xFF51AFD7ED558CCD)
    h ^= h >> U(33)
    h *= U(0xC4CEB9FE1A85EC53)
    h ^= h >> U(33)
    return h


#: A random 64-bit value for each byte, from a rule.
BYTE = mix(np.arange(1, 257, dtype=U) * U(0xD1342543DE82EF95))
BYTE_LOWER = BYTE[LOWER]
_powers = [np.ones(1, U), np.ones(1, U)]


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """_BASE**i and its inverse for i <= n, modulo 2**64; kept between blocks."""
    if len(_powers[0]) <= n:
        size = max(n + 1, BLOCK + 1024)
        for k, b in enumerate((_BASE, _INV)):
            p = np.full(size, b, U)
            p[0] = 1
            _powers[k] = np.cumprod(p)
    return _powers[0][: n + 1], _powers[1][: n + 1]


def buffers(col: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets of a string or binary column; null counts as empty."""
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks() if col.num_chunks != 1 else col.chunk(0)
    wide = pa.types.is_large_string(col.type) or pa.types.is_large_binary(col.type)
    if col.null_count:
        col = col.fill_null("" if pa.types.is_string(col.type) or pa.types.is_large_string(col.type) else b"")
    n = len(col)
    if not n:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, off, data = col.buffers()
    offs = np.frombuffer(off, np.int64 if wide else np.int32)[col.offset : col.offset + n + 1].astype(np.int64)
    buf = np.frombuffer(data, np.uint8)[offs[0] : offs[-1]] if data is not None and offs[-1] > offs[0] else np.zeros(0, np.uint8)
    return buf, offs - offs[0]


def blocks(buf: np.ndarray, offs: np.ndarray, size: int = BLOCK) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, end row, bytes, offsets) of runs of whole documents of about `size` bytes."""
    n, lo = len(offs) - 1, 0
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(offs, offs[lo] + size, "right")) - 1)
        hi = min(hi, n)
        yield lo, hi, buf[offs[lo] : offs[hi]], offs[lo : hi + 1] - offs[lo]
        lo = hi


def prefix(buf: np.ndarray, table: np.ndarray = BYTE) -> np.ndarray:
    """Prefix sums from which `span` gets the hash of any substring."""
    out = np.zeros(len(buf) + 1, U)
    v = table[buf]
    v *= powers(len(buf))[1][: len(buf)]
    np.cumsum(v, out=out[1:])
    return out


def span(sums: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """64-bit hashes of buf[start:end]."""
    h = sums[end] - sums[start]
    h *= powers(len(sums) - 1)[0][start]
    return mix(h)


def runs(hashes: np.ndarray, width: int) -> np.ndarray:
    """Hashes of each `width` consecutive entries of a hash sequence; shorter input gives none."""
    if len(hashes) < width:
        return np.zeros(0, U)
    up, down = powers(len(hashes))
    sums = np.zeros(len(hashes) + 1, U)
    np.cumsum(hashes * down[: len(hashes)], out=sums[1:])
    h = sums[width:] - sums[:-width]
    h *= up[: len(h)]
    return mix(h)


def words(buf: np.ndarray, offs: np.ndarray, apart: np.ndarray = SPACE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start, end and document (row in the block) of each word, a run of bytes that are not `apart`; words never cross documents."""
    if not len(buf):
        z = np.zeros(0, np.int64)
        return z, z, z
    inside = ~apart[buf]
    edge = np.zeros(len(buf) + 1, bool)
    edge[offs] = True
    first = inside.copy()
    first[1:] &= ~inside[:-1] | edge[1:-1]
    last = inside.copy()
    last[:-1] &= ~inside[1:] | edge[1:-1]
    start, end = np.flatnonzero(first), np.flatnonzero(last) + 1
    return start, end, np.searchsorted(offs, start, "right") - 1


def lines(buf: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start, end and document of each \\n-split line of non-empty documents."""
    full = np.flatnonzero(np.diff(offs) > 0)
    cut = np.flatnonzero(buf == 10)
    start = np.sort(np.concatenate([offs[full], cut + 1]))
    end = np.sort(np.concatenate([cut, offs[full + 1]]))
    doc_of = np.sort(np.concatenate([full, np.searchsorted(offs, cut, "right") - 1]))
    return start, end, doc_of


def gather(buf: np.ndarray, start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of the given spans, one after the other, and their offsets."""
    size = end - start
    offs = np.zeros(len(size) + 1, np.int64)
    np.cumsum(size, out=offs[1:])
    at = np.arange(offs[-1], dtype=np.int64)
    at += np.repeat(start - offs[:-1], size)
    return buf[at], offs


def decode(buf: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Code points (uint32) and offsets of UTF-8 bytes."""
    lead = (buf & 0xC0) != 0x80
    at = np.zeros(len(buf) + 1, np.int64)
    np.cumsum(lead, out=at[1:])
    points = np.frombuffer(buf.tobytes().decode("utf-8", "replace").encode("utf-32-le"), np.uint32)
    if len(points) != at[-1]:  # invalid UTF-8: one code point for each lead byte
        points = buf[lead].astype(np.uint32)
    return points, at[offs]


def sum_by(index: np.ndarray, n: int, weights: np.ndarray | None = None) -> np.ndarray:
    return np.bincount(index, weights, minlength=n)[:n]


def trim() -> None:
    """Gives freed memory back to the system: Python workers live on and share an executor's memory."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass
