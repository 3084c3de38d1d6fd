"""Vectorised byte kernels shared by the text operators.

Texts arrive as Arrow string columns. The kernels look at the raw UTF-8 buffer with numpy, in slices of
about ``SLICE`` bytes, so that memory stays bounded however long a text or a batch is.
"""

from __future__ import annotations

import ctypes

import numpy as np
import pyarrow as pa

SLICE = 1 << 18
_BASE = 0x9E3779B97F4A7C15 | 1
_MASK = (1 << 64) - 1

_SPACE = np.zeros(256, bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[ord("A"): ord("Z") + 1] += 32


def _powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, base, np.uint64)
    out[0] = 1
    return np.multiply.accumulate(out)


_pow_cache: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the polynomial base and of its inverse modulo 2**64, for at least ``n`` places."""
    have = _pow_cache.get(0)
    if have is None or len(have[0]) < n:
        size = max(n, SLICE + 4096)
        have = _powers(_BASE, size), _powers(pow(_BASE, -1, 1 << 64), size)
        _pow_cache[0] = have
    return have


def mix(x: np.ndarray) -> np.ndarray:
    """Avalanche of 64-bit integers (the finaliser of the splitmix generator)."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x = x * np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string or binary column; a null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    if column.null_count:
        column = column.fill_null("" if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) else b"")
    _, off, data = column.buffers()
    kind = np.int64 if wide else np.int32
    if len(column) == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    o = np.frombuffer(off, kind, len(column) + 1, column.offset * np.dtype(kind).itemsize).astype(np.int64)
    d = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return d[o[0]: o[-1]], o - o[0]


def small(batches, rows: int = 1024):
    """Batches of at most so many rows: what a kernel builds from one stays small. At the end, freed memory goes back to the
    system, since the worker lives on beside the next stage."""
    for batch in batches:
        for lo in range(0, batch.num_rows, rows):
            yield batch.slice(lo, rows)
    trim()


def trim() -> None:
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def _slices(data: np.ndarray, off: np.ndarray):
    """Cuts (lo, hi) of about SLICE bytes that never cut a word."""
    lo, n = 0, len(data)
    edges = set()
    while lo < n:
        hi = min(n, lo + SLICE)
        if hi < n:
            k = int(np.searchsorted(off, hi, "right")) - 1
            if off[k] > lo:  # the start of a document ends a word too
                hi = int(off[k])
            else:  # a long document: up to its next white space
                at, end = hi, int(off[min(k + 1, len(off) - 1)])
                while at < end:
                    sp = np.flatnonzero(_SPACE[data[at: min(end, at + SLICE)]])
                    if len(sp):
                        at += int(sp[0])
                        break
                    at = min(end, at + SLICE)
                hi = max(at, lo + 1)
        yield lo, hi
        lo = hi


def word_hashes(column: pa.Array, lower: bool = True, space_table: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words of a column, in order, and the row bounds: words of row i are ``h[b[i]:b[i+1]]``.

    A word is a maximal run of bytes other than 0x20 and 0x09-0x0D (or those of ``space_table``, which must hold
    these); with ``lower``, A-Z count as a-z.
    """
    data, off = buffers(column)
    table = _SPACE if space_table is None else space_table
    hashes, starts = [], []
    for lo, hi in _slices(data, off):
        part = data[lo:hi]
        space = table[part]
        begins = np.empty(len(part), bool)
        begins[0] = True
        begins[1:] = space[:-1]
        inside = off[np.searchsorted(off, lo, "left"): np.searchsorted(off, hi, "left")] - lo
        begins[inside[inside < len(part)]] = True
        s = np.flatnonzero(begins & ~space)
        if not len(s):
            continue
        ends = np.empty(len(part), bool)
        ends[-1] = True
        ends[:-1] = begins[1:] | space[1:]
        e = np.flatnonzero(ends & ~space) + 1
        p, inv = powers(len(part) + 1)
        chars = (_LOWER[part] if lower else part).astype(np.uint64)
        chars += np.uint64(1)
        chars *= p[: len(part)]
        total = np.zeros(len(part) + 1, np.uint64)
        np.cumsum(chars, out=total[1:])
        hashes.append(mix((total[e] - total[s]) * inv[s] + (e - s).astype(np.uint64)))
        starts.append(s + lo)
    h = np.concatenate(hashes) if hashes else np.zeros(0, np.uint64)
    st = np.concatenate(starts) if starts else np.zeros(0, np.int64)
    return h, np.searchsorted(st, off, "left")


def chain(h: np.ndarray, k: int) -> np.ndarray:
    """Order-dependent hashes of all k consecutive entries (len(h) - k + 1 of them)."""
    n = len(h) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    out = h[:n].copy()
    for j in range(1, k):
        out *= np.uint64(0xD6E8FEB86659FD93)
        out += h[j: n + j]
    return mix(out + np.uint64(k))


def shingle_sets(column: pa.Array, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct k-word shingle hashes of each row, concatenated, and the row bounds.

    A row of 1 to k-1 words has its whole sequence as its one shingle; a row without words has none.
    Shingles are told apart by 64-bit hashes.
    """
    h, b = word_hashes(column)
    wide = chain(h, k)
    sets, sizes = [], np.zeros(len(b) - 1, np.int64)
    for i in range(len(b) - 1):
        n = b[i + 1] - b[i]
        if n == 0:
            continue
        got = np.unique(wide[b[i]: b[i + 1] - k + 1]) if n >= k else chain(h[b[i]: b[i + 1]], int(n))
        sets.append(got)
        sizes[i] = len(got)
    return (np.concatenate(sets) if sets else np.zeros(0, np.uint64)), np.concatenate([[0], np.cumsum(sizes)])
