"""Vectorised kernels over the UTF-8 bytes of many texts at once.

Texts come as Arrow string columns; their bytes are walked in slices of about a megabyte, so the
temporary arrays stay small whatever the batch holds (a single longer text makes a slice of its own).
"""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

SLICE = 1 << 20

SPACE = np.zeros(256, bool)
SPACE[[0x20, *range(0x09, 0x0E)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32

_rng = np.random.Generator(np.random.PCG64(20240607))
_BYTE = _rng.integers(1, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_BASE = 0x9E3779B97F4A7C15
_INVERSE = pow(_BASE, -1, 1 << 64)
_POWERS: dict[int, np.ndarray] = {}
RUNNING = 1 << 17  # bytes hashed at once from running sums; their tables are twice as long


def _powers(n: int, base: int = _BASE) -> np.ndarray:
    have = _POWERS.get(base)
    if have is None or len(have) < n:
        step = np.full(max(n, 2 * RUNNING), base, np.uint64)
        step[0] = 1
        _POWERS[base] = have = np.multiply.accumulate(step)
    return have


def mix(h: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (splitmix constants)."""
    h = h ^ (h >> np.uint64(30))
    h = h * np.uint64(0xBF58476D1CE4E5B9)
    h = h ^ (h >> np.uint64(27))
    h = h * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def slices(column: pa.Array, limit: int = SLICE) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(first row, bytes, offsets) of successive runs of rows; a null text is an empty one."""
    column = pc.fill_null(column, "")
    big = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, at, data = column.buffers()
    n = len(column)
    if n == 0:
        return
    offs = np.frombuffer(at, np.int64 if big else np.int32)[column.offset : column.offset + n + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    i = 0
    while i < n:
        j = max(i + 1, int(np.searchsorted(offs, offs[i] + limit, side="right")) - 1)
        j = min(j, n)
        yield i, raw[offs[i] : offs[j]], offs[i : j + 1] - offs[i]
        i = j


def spans(inside: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts, ends and row of the maximal runs of ``inside`` bytes; no run crosses a row."""
    if not len(inside):
        z = np.zeros(0, np.int64)
        return z, z, z
    first, last = inside.copy(), inside.copy()
    first[1:] &= ~inside[:-1]
    last[:-1] &= ~inside[1:]
    cuts = offs[(offs > 0) & (offs < len(inside))]
    first[cuts] = inside[cuts]
    last[cuts - 1] = inside[cuts - 1]
    s, e = np.flatnonzero(first), np.flatnonzero(last) + 1
    return s, e, np.searchsorted(offs, s, side="right") - 1


def span_hashes(buf: np.ndarray, s: np.ndarray, e: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each span [s, e); spans are non-empty, sorted and disjoint.  A polynomial in an odd base
    modulo 2^64: differences of running sums, moved to the span's start by the base's inverse."""
    if not len(s):
        return np.zeros(0, np.uint64)
    lens = e - s
    if lens.max() <= RUNNING:
        out, i = np.empty(len(s), np.uint64), 0
        while i < len(s):
            a, j = s[i], int(np.searchsorted(s, s[i] + RUNNING))
            n = int(e[j - 1] - a)
            upto = np.zeros(n + 1, np.uint64)
            np.cumsum(_BYTE[buf[a : a + n]] * _powers(n)[:n], out=upto[1:])
            out[i:j] = (upto[e[i:j] - a] - upto[s[i:j] - a]) * _powers(n, _INVERSE)[s[i:j] - a]
            i = j
        return mix(out + lens.astype(np.uint64))
    within = np.arange(int(lens.sum()), dtype=np.int64)
    begin = np.cumsum(lens) - lens
    place = within - np.repeat(begin, lens)
    value = _BYTE[buf[place + np.repeat(s, lens)]] * _powers(int(lens.max()))[place]
    return mix(np.add.reduceat(value, begin) + lens.astype(np.uint64))


def chain(parts: list[np.ndarray]) -> np.ndarray:
    """One hash of several, in order."""
    h = np.full(len(parts[0]), len(parts), np.uint64)
    for p in parts:
        h = mix(h * np.uint64(0xD6E8FEB86659FD93) + p)
    return h


def words(buf: np.ndarray, offs: np.ndarray, lower: bool = True, sep: np.ndarray = SPACE):
    """Starts, ends, rows and hashes of the words of a slice, and each row's first word (len rows + 1)."""
    if lower:
        buf = LOWER[buf]
    s, e, row = spans(~sep[buf], offs)
    return buf, s, e, row, np.searchsorted(row, np.arange(len(offs)))


def signed(h: np.ndarray) -> np.ndarray:
    return h.view(np.int64)


def lean(run: Callable) -> Callable:
    """A batch function that gives freed memory back to the system when its task ends; workers live on."""

    def wrapped(batches):
        yield from run(batches)
        pa.default_memory_pool().release_unused()
        try:
            ctypes.CDLL("libc.so.6").malloc_trim(0)
        except (OSError, AttributeError):
            pass

    return wrapped
