"""Vectorised word handling on the byte buffers of Arrow string columns.

Words are maximal runs of bytes other than space and 0x09-0x0D. All functions work
on the UTF-8 bytes as they lie in the Arrow buffer, so no Python string is made.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

SPACE = np.zeros(256, bool)
SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
#: Fixed pattern of a word's character.
WORD = r"[^\x20\x09-\x0D]"
SAME = np.arange(256, dtype=np.uint8)
LOWER = SAME.copy()
LOWER[65:91] += 32

#: Bytes of text whose per-byte temporaries are alive at once.
SEGMENT = 1 << 20

_rng = np.random.default_rng(20240229)
_BYTE = _rng.integers(0, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_BASE = 0x9E3779B97F4A7C15
_INVERSE = pow(_BASE, -1, 1 << 64)
_powers: dict[int, np.ndarray] = {}


def _power(base: int, n: int) -> np.ndarray:
    have = _powers.get(base)
    if have is None or len(have) < n:
        step = np.full(max(n, SEGMENT + 1), base, np.uint64)
        step[0] = 1
        have = _powers[base] = np.cumprod(step, dtype=np.uint64)
    return have


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser on 64-bit words."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def layout(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and row offsets of a string column; null rows are empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = pc.fill_null(column, "")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offsets, data = column.buffers()
    offs = np.frombuffer(offsets, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    if data is None:
        return np.zeros(0, np.uint8), np.zeros(len(column) + 1, np.int64)
    return np.frombuffer(data, np.uint8)[offs[0] : offs[-1]], offs - offs[0]


def slices(column: pa.Array, limit: int = 2 << 20) -> Iterator[tuple[int, int]]:
    """Row ranges of at most ``limit`` bytes of text (one row at least)."""
    _, offs = layout(column)
    lo = 0
    while lo < len(column):
        hi = max(lo + 1, int(np.searchsorted(offs, offs[lo] + limit, "right")) - 1)
        yield lo, min(hi, len(column))
        lo = hi


def words(buf: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start, end and row of each word."""
    n = len(buf)
    if not n:
        return (np.zeros(0, np.int64),) * 3
    ink = ~SPACE[buf]
    first = np.empty(n, bool)
    first[0] = ink[0]
    np.greater(ink[1:], ink[:-1], out=first[1:])
    last = np.empty(n, bool)
    last[-1] = ink[-1]
    np.greater(ink[:-1], ink[1:], out=last[:-1])
    edge = offs[:-1][offs[:-1] < n]
    first[edge] = ink[edge]
    edge = offs[1:][offs[1:] > 0] - 1
    last[edge] = ink[edge]
    starts, ends = np.flatnonzero(first), np.flatnonzero(last) + 1
    return starts, ends, np.searchsorted(offs, starts, "right") - 1


def span_hashes(buf: np.ndarray, starts: np.ndarray, ends: np.ndarray, fold: np.ndarray = SAME) -> np.ndarray:
    """64-bit hashes of byte spans (sorted, disjoint); equal bytes after ``fold``, equal hash."""
    out = np.empty(len(starts), np.uint64)
    value = _BYTE[fold]
    lo = 0
    while lo < len(starts):
        at = starts[lo]
        hi = max(lo + 1, int(np.searchsorted(ends, at + SEGMENT, "right")))
        n = int(ends[hi - 1] - at)
        total = np.empty(n + 1, np.uint64)
        total[0] = 0
        np.cumsum(value[buf[at : at + n]] * _power(_BASE, n)[:n], out=total[1:])
        s, e = starts[lo:hi] - at, ends[lo:hi] - at
        out[lo:hi] = mix((total[e] - total[s]) * _power(_INVERSE, n)[s] + (e - s).astype(np.uint64))
        lo = hi
    return out


_ROLL = _rng.integers(0, 1 << 63, 64, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def windows(hashes: np.ndarray, row: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Hash and first word of each run of ``width`` words that lies in one row."""
    n = len(hashes) - width + 1
    if n <= 0:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    total = hashes[:n] * _ROLL[0]
    for k in range(1, width):
        total += hashes[k : n + k] * _ROLL[k]
    at = np.flatnonzero(row[:n] == row[width - 1 :])
    return mix(total[at]), at


def per_row(values: np.ndarray, offs: np.ndarray) -> np.ndarray:
    """Sum of ``values`` (one for each byte) by row."""
    total = np.empty(len(values) + 1, np.int64)
    total[0] = 0
    np.cumsum(values, out=total[1:])
    return total[offs[1:]] - total[offs[:-1]]
