"""Vectorised word kernels over Arrow string columns.

A batch of texts is one UTF-8 byte buffer with offsets. Words are maximal runs
of bytes other than space and 0x09-0x0D, which is the same as the code-point
rule ``[^\\x20\\x09-\\x0D]+`` because those separators are ASCII.
"""

from __future__ import annotations

import ctypes
import gc
from collections.abc import Callable

import numpy as np
import pyarrow as pa

_SPACE = np.zeros(256, bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[ord("A") : ord("Z") + 1] += 32
_ENDS = np.zeros(256, bool)
_ENDS[[ord(c) for c in ".!?\n"]] = True
_MULT = np.uint64(0x9E3779B97F4A7C15)


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser (xor-shift-multiply)."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


_BYTE = mix64(np.arange(1, 257, dtype=np.uint64) * _MULT)
_POWERS = np.cumprod(np.full(4096, _MULT | np.uint64(1), np.uint64), dtype=np.uint64)


def trimmed(run: Callable) -> Callable:
    """``run`` for mapInArrow, giving its task's memory back to the system at the end.

    Workers wait for more tasks for a minute; what they freed but kept would
    count on the executor beside the JVM stages that follow.
    """

    def wrapped(batches):
        yield from run(batches)
        gc.collect()
        pa.default_memory_pool().release_unused()
        trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
        if trim:
            trim(0)

    return wrapped


def _powers(n: int) -> np.ndarray:
    if n <= len(_POWERS):
        return _POWERS
    return np.cumprod(np.full(n, _MULT | np.uint64(1), np.uint64), dtype=np.uint64)


def buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string array; null texts are empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("")
    column = column.cast(pa.large_string())
    n = len(column)
    offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + n + 1]
    data = column.buffers()[2]
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[offsets[0] : offsets[-1]], offsets - offsets[0]


def pieces(raw: np.ndarray, offsets: np.ndarray, limit: int = 2 << 20):
    """Ranges of rows with at most ``limit`` bytes together (one row at least)."""
    at, n = 0, len(offsets) - 1
    while at < n:
        to = max(at + 1, int(np.searchsorted(offsets, offsets[at] + limit, "right")) - 1)
        to = min(to, n)
        yield at, to, raw[offsets[at] : offsets[to]], offsets[at : to + 1] - offsets[at]
        at = to


def words(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(start, end, hash) of every word; ASCII letters count as lower case.

    Words never cross rows. Hashes are 64 bits of the lower-cased bytes.
    """
    if not len(raw):
        z = np.zeros(0, np.int64)
        return z, z, z.astype(np.uint64)
    inside = ~_SPACE[raw]
    first = inside.copy()
    first[1:] &= ~inside[:-1]
    heads = offsets[:-1][offsets[:-1] < len(raw)]
    first[heads] = inside[heads]
    last = inside.copy()
    last[:-1] &= ~inside[1:] | first[1:]
    start, end = np.flatnonzero(first), np.flatnonzero(last) + 1
    if not len(start):
        return start, end, np.zeros(0, np.uint64)
    length = end - start
    place = np.arange(len(raw)) - np.repeat(start, np.diff(np.append(start, len(raw)))) if start[0] == 0 else None
    if place is None:
        place = np.zeros(len(raw), np.int64)
        place[start[0] :] = np.arange(start[0], len(raw)) - np.repeat(start, np.diff(np.append(start, len(raw))))
    keep = np.flatnonzero(inside)
    place = place[keep]
    part = _BYTE[_LOWER[raw[keep]]] * _powers(int(length.max()))[place]
    at = np.zeros(len(start), np.int64)
    np.cumsum(length[:-1], out=at[1:])
    return start, end, mix64(np.add.reduceat(part, at) + length.astype(np.uint64))


def row_of(start: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Index of the first word of each row, with the total at the end."""
    return np.searchsorted(start, offsets)


def shingles(hashes: np.ndarray, k: int) -> np.ndarray:
    """Hash of every k consecutive words (rows are not looked at here)."""
    n = len(hashes) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    out = hashes[:n].copy()
    for i in range(1, k):
        out = mix64(out * _MULT + hashes[i : i + n])
    return out


def row_shingles(raw: np.ndarray, offsets: np.ndarray, k: int):
    """Per row the sorted distinct k-word shingles; fewer than k words make one shingle of all."""
    start, _, h = words(raw, offsets)
    edge, every = row_of(start, offsets), shingles(h, k)
    for i in range(len(offsets) - 1):
        a, b = edge[i], edge[i + 1]
        if b - a >= k:
            yield np.unique(every[a : b - k + 1])
        elif b > a:
            yield shingles(h[a:b], b - a) ^ np.uint64(b - a)
        else:
            yield np.zeros(0, np.uint64)
