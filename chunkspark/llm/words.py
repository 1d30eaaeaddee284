"""Vectorised word hashing over Arrow batches of texts.

A batch is cut into pieces of a few MB (one document at least), so memory is bounded by the piece or by the longest
document. Words are runs of bytes that a 256-entry table accepts; as every separator is an ASCII byte,
byte runs of the UTF-8 form are exactly the runs of code points. Each word gets a 64-bit polynomial
hash, finished with an avalanche step.

Python workers are reused by later operators, so what a worker keeps between tasks has one slot (`kept`), and
freed memory goes back to the system after each batch."""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Hashable, Iterator
from typing import Any

import numpy as np
import pyarrow as pa

PIECE_BYTES = 2 << 20
_SEGMENT = 1 << 18
_BASE = 0x9E3779B97F4A7C15 | 1
_U = np.uint64

#: Runs of anything but blank, tab, line feed, vertical tab, form feed, carriage return.
NOT_SPACE = np.ones(256, bool)
NOT_SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = False

#: Runs of digits, a-z and anything outside ASCII (upper case is folded first).
ALNUM = np.zeros(256, bool)
ALNUM[0x30:0x3A] = True
ALNUM[0x61:0x7B] = True
ALNUM[0x80:] = True

#: Lower-cases A-Z and leaves every other byte alone.
FOLD = np.arange(256, dtype=np.uint8)
FOLD[0x41:0x5B] += 0x20


def _powers() -> tuple[np.ndarray, np.ndarray]:
    inverse = pow(_BASE, -1, 1 << 64)
    up, down = np.full(_SEGMENT, _U(_BASE)), np.full(_SEGMENT, _U(inverse))
    up[0] = down[0] = 1
    with np.errstate(over="ignore"):
        return np.cumprod(up), np.cumprod(down)


_UP, _DOWN = _powers()


def mix(x: np.ndarray) -> np.ndarray:
    """64-bit avalanche (in place on a fresh array)."""
    with np.errstate(over="ignore"):
        x = x ^ (x >> _U(30))
        x *= _U(0xBF58476D1CE4E5B9)
        x ^= x >> _U(27)
        x *= _U(0x94D049BB133111EB)
        x ^= x >> _U(31)
    return x


_KEPT: dict[Hashable, Any] = {}
_TRIM = getattr(ctypes.CDLL(None), "malloc_trim", None)


def release() -> None:
    """Give freed memory of Arrow's pool and of the C heap back to the system."""
    pa.default_memory_pool().release_unused()
    if _TRIM is not None:  # glibc alone has it
        _TRIM(0)


def kept(key: Hashable, make: Callable[[], Any]) -> Any:
    """What a worker keeps under `key` between tasks. There is one slot: another key takes its place."""
    if key not in _KEPT:
        start_task()
        _KEPT[key] = make()
    return _KEPT[key]


def start_task() -> None:
    """For the start of a task that keeps nothing: drop what the worker has kept for other operators."""
    if _KEPT:
        _KEPT.clear()
        release()


def pieces(column: pa.Array, limit: int = PIECE_BYTES) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(first row, bytes, offsets) of runs of rows whose texts hold about `limit` bytes; null reads as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.cast(pa.large_binary()).fill_null(b"")
    n = len(column)
    if not n:
        return
    _, offs, data = column.buffers()
    offsets = np.frombuffer(offs, np.int64, n + 1, column.offset * 8)
    whole = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    row = 0
    while row < n:
        last = max(row + 1, int(np.searchsorted(offsets, offsets[row] + limit, "right")) - 1)
        last = min(last, n)
        yield row, whole[offsets[row] : offsets[last]], offsets[row : last + 1] - offsets[row]
        row = last
    release()


def word_hashes(data: np.ndarray, offsets: np.ndarray, table: np.ndarray, fold: bool = True) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(hash, start byte, end byte) of each word, and for each document the index of its first word
    (one entry more than documents)."""
    if fold:
        data = FOLD[data]
    starts, ends = spans(data, offsets, table)
    first = np.searchsorted(starts, offsets)
    return span_hashes(data, starts, ends), starts, ends, first


def spans(data: np.ndarray, offsets: np.ndarray, table: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Start and end of each run of bytes that the table accepts; runs end with their document."""
    inside = table[data]
    before = np.zeros(len(data) + 1, bool)
    before[1:] = inside
    after = before[1:].copy()
    before = before[:-1]
    cuts = offsets[(offsets < len(data))]
    before[cuts] = False
    starts = np.flatnonzero(inside & ~before)
    after[:-1] = inside[1:]
    if len(after):
        after[-1] = False
    cuts = offsets[(offsets > 0) & (offsets <= len(data))] - 1
    after[cuts] = False
    return starts, np.flatnonzero(inside & ~after) + 1


def span_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Hash of each of the ascending, disjoint spans."""
    out = np.empty(len(starts), _U)
    i = 0
    with np.errstate(over="ignore"):
        while i < len(starts):
            j = max(i + 1, int(np.searchsorted(ends, starts[i] + _SEGMENT, "right")))
            a, b = int(starts[i]), int(ends[j - 1])
            if b - a > _SEGMENT:  # one span longer than a segment
                h = _U(0)
                for k in range(a, b, _SEGMENT):
                    part = data[k : min(b, k + _SEGMENT)].astype(_U) + _U(1)
                    h = h * _U(0xD6E8FEB86659FD93) + (part * _UP[: len(part)]).sum(dtype=_U)
                out[i] = h
            else:
                run = np.zeros(b - a + 1, _U)
                np.cumsum((data[a:b].astype(_U) + _U(1)) * _UP[: b - a], out=run[1:])
                s, e = starts[i:j] - a, ends[i:j] - a
                out[i:j] = (run[e] - run[s]) * _DOWN[s]
            i = j
        return mix(out + (ends - starts).astype(_U) * _U(0x9E3779B97F4A7C15))


def gram_hashes(words: np.ndarray, n: int) -> np.ndarray:
    """Hash of each run of n consecutive words (runs may cross documents; callers cut them)."""
    if len(words) < n:
        return np.zeros(0, _U)
    m = len(words) - n + 1
    with np.errstate(over="ignore"):
        out = np.full(m, _U(n))
        for k in range(n):
            out = out * _U(0xD1342543DE82EF95) + words[k : k + m]
    return mix(out)


def shingle_set(words: np.ndarray, n: int) -> np.ndarray:
    """Sorted distinct hashes of a document's n-word shingles; a shorter, non-empty document is one shingle."""
    if not len(words):
        return np.zeros(0, _U)
    return np.unique(gram_hashes(words, min(n, len(words))))
