"""Word and shingle hashes of whole Arrow text columns, computed with numpy on the UTF-8 bytes.

A column is cut into slices of whole rows (about a megabyte each, one row at least), so memory
follows the slice or the longest text, never the batch. Hashes are 64-bit and the same in every
process and on every machine.
"""

from __future__ import annotations

import contextlib
import ctypes
import gc
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

SLICE_BYTES = 1 << 18
#: What a worker keeps between tasks, by the name of the kernels that need it.
KEPT: dict[str, dict] = {}


def lean(run, needs: str = ""):
    """A map over Arrow batches that gives the memory it used back to the system when a task ends: the
    worker process stays for later tasks, which need it for themselves. What other kernels keep in the
    process goes before the first batch, too."""

    def wrapped(batches):
        for name, held in KEPT.items():
            if name != needs:
                held.clear()
        try:
            yield from run(batches)
        finally:
            gc.collect()
            pa.default_memory_pool().release_unused()
            with contextlib.suppress(OSError, AttributeError):
                ctypes.CDLL("libc.so.6").malloc_trim(0)

    return wrapped


_BASE = np.uint64(0x9E3779B97F4A7C55)  # odd, hence invertible modulo 2**64
_INVERSE = np.uint64(pow(int(_BASE), -1, 1 << 64))


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser of 64-bit values."""
    with np.errstate(over="ignore"):
        x = x.astype(np.uint64) + np.uint64(0x9E3779B97F4A7C15)
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return x ^ (x >> np.uint64(31))


#: The separators are the space and the characters 09 to 0D.
SEPARATORS = (0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D)
_IS_WORD = np.ones(256, bool)
_IS_WORD[list(SEPARATORS)] = False
_VALUE = mix64(np.arange(256, dtype=np.uint64) + np.uint64(1))
_VALUE_LOWER = _VALUE.copy()
_VALUE_LOWER[65:91] = _VALUE[97:123]
_powers: dict[str, np.ndarray] = {}


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the base and of its inverse, at least ``n`` of them, kept between calls."""
    have = _powers.get("up")
    if have is None or len(have) < n:
        size = max(n, SLICE_BYTES + (SLICE_BYTES >> 2))
        for name, base in (("up", _BASE), ("down", _INVERSE)):
            a = np.full(size, base, np.uint64)
            a[0] = 1
            with np.errstate(over="ignore"):
                _powers[name] = np.multiply.accumulate(a)
    return _powers["up"], _powers["down"]


def span_hashes(values: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Hash of ``values[start:end]`` of each span, from one running sum."""
    up, down = powers(len(values) + 1)
    with np.errstate(over="ignore"):
        run = np.empty(len(values) + 1, np.uint64)
        run[0] = 0
        np.cumsum(values * up[: len(values)], out=run[1:])
        h = (run[ends] - run[starts]) * down[starts]
        return mix64(h ^ (ends - starts).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))


def slices(col, limit: int = SLICE_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, row after the last, their bytes, offsets into those bytes) of a text column."""
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks()
    col = pc.fill_null(col, "")
    n = len(col)
    if not n:
        return
    _, offs, data = col.buffers()
    kind = np.int64 if pa.types.is_large_string(col.type) else np.int32
    offsets = np.frombuffer(offs, kind)[col.offset : col.offset + n + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.empty(0, np.uint8)
    lo = 0
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + limit, "right")) - 1)
        hi = min(hi, n)
        yield lo, hi, raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]
        lo = hi


def words(data: np.ndarray, offsets: np.ndarray, lower: bool = True) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Hashes, start bytes and end bytes of all words, and where each row's words begin."""
    n = len(data)
    if not n:
        e = np.empty(0, np.int64)
        return np.empty(0, np.uint64), e, e, np.zeros(len(offsets), np.int64)
    inside = _IS_WORD[data]
    edge = np.zeros(n + 1, bool)
    edge[offsets] = True
    before = np.empty(n, bool)
    before[0] = False
    before[1:] = inside[:-1]
    after = np.empty(n, bool)
    after[-1] = False
    after[:-1] = inside[1:]
    starts = np.flatnonzero(inside & (~before | edge[:-1]))
    ends = np.flatnonzero(inside & (~after | edge[1:])) + 1
    h = span_hashes((_VALUE_LOWER if lower else _VALUE)[data], starts, ends)
    return h, starts, ends, np.searchsorted(starts, offsets)


_STEP = mix64(np.arange(1, 4097, dtype=np.uint64)) | np.uint64(1)


def shingles(h: np.ndarray, w: int) -> np.ndarray:
    """Hash of every run of ``w`` consecutive values (``len(h) - w + 1`` of them)."""
    n = len(h) - w + 1
    if n <= 0:
        return np.empty(0, np.uint64)
    with np.errstate(over="ignore"):
        s = np.full(n, np.uint64(w), np.uint64)
        for j in range(w):
            s += h[j : j + n] * _STEP[j]
    return mix64(s)


def short_shingle(h: np.ndarray) -> np.ndarray:
    """The one shingle of a text with fewer words than a shingle takes: its whole sequence."""
    return shingles(h, len(h)) if len(h) else np.empty(0, np.uint64)


def distinct_sorted(x: np.ndarray) -> np.ndarray:
    x = np.sort(x)
    return x[np.concatenate(([True], x[1:] != x[:-1]))] if len(x) else x


def shingle_sets(col, w: int) -> Iterator[np.ndarray]:
    """The sorted distinct shingle hashes of each row, in order."""
    for lo, hi, data, offsets in slices(col):
        h, _, _, at = words(data, offsets)
        every = shingles(h, w)
        for i in range(hi - lo):
            a, b = at[i], at[i + 1]
            yield distinct_sorted(every[a : b - w + 1]) if b - a >= w else short_shingle(h[a:b])
