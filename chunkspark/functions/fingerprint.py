"""Rabin fingerprints of every byte window, and boundary candidates.

A fingerprint is the remainder of the window, read as a polynomial over GF(2), modulo an irreducible
polynomial. It is linear, so a window of twice the length is the shifted fingerprint of its first half
xor that of its second half; a few table look-ups over whole arrays replace the loop over bytes."""

from __future__ import annotations

from functools import lru_cache

import numpy as np

from chunkspark.params import ChunkParams, irreducible


@lru_cache
def polynomial(degree: int) -> int:
    return irreducible(degree)


def shift(value: int, bits: int, degree: int) -> int:
    """value times x^bits, modulo the polynomial of that degree."""
    poly = polynomial(degree)
    for _ in range(bits):
        value <<= 1
        if value >> degree:
            value ^= poly
    return value


@lru_cache
def byte_tables(window: int, degree: int) -> tuple[tuple[int, ...], ...]:
    """For each distance from the window's end, what each byte value adds to the fingerprint."""
    out, basis = [], [shift(1, i, degree) for i in range(8)]
    for _ in range(window):
        out.append(tuple(_combine(basis, v) for v in range(256)))
        basis = [shift(b, 8, degree) for b in basis]
    return tuple(out)


def _combine(basis: list[int], value: int) -> int:
    out = 0
    for i, b in enumerate(basis):
        if value >> i & 1:
            out ^= b
    return out


def _linear(basis: list[int]) -> np.ndarray:
    table = np.zeros(1 << len(basis), np.uint32)
    for i, b in enumerate(basis):
        table[1 << i : 2 << i] = table[: 1 << i] ^ np.uint32(b)
    return table


@lru_cache
def _shift_tables(n_bytes: int, degree: int) -> tuple[np.ndarray, np.ndarray]:
    """Tables that shift a fingerprint by whole bytes: one for its low 16 bits, one for the rest."""
    basis = [shift(1, i, degree) for i in range(degree)]
    moved = [shift(b, 8 * n_bytes, degree) for b in basis]
    return _linear(moved[:16]), _linear(moved[16:])


@lru_cache
def _pair_table(degree: int) -> np.ndarray:
    return _linear([shift(1, i, degree) for i in range(16)])


def _append(first: np.ndarray, second: np.ndarray, n_bytes: int, degree: int) -> np.ndarray:
    """Fingerprints of two adjoining windows joined; n_bytes is the length of the second."""
    low, high = _shift_tables(n_bytes, degree)
    at = first.astype(np.intp)  # look-ups by native integers are several times faster
    return low.take(at & 0xFFFF) ^ high.take(at >> 16) ^ second


#: Windows per block, so that a block's arrays stay in a core's cache.
_BLOCK = 1 << 15


def rabin(data: np.ndarray, window: int, degree: int = 31) -> np.ndarray:
    """Fingerprint of each window of uint8 data; entry i covers data[i : i + window]."""
    n = max(0, len(data) - window + 1)
    out = np.empty(n, np.uint32)
    for a in range(0, n, _BLOCK):
        out[a : a + _BLOCK] = _windows(data[a : a + _BLOCK + window - 1], window, degree)
    return out


def _windows(data: np.ndarray, window: int, degree: int) -> np.ndarray:
    """One block, by doubling."""
    at = data.astype(np.intp)
    powers, m = {1: _pair_table(degree)[:256].take(at)}, 1
    while 2 * m <= window:
        h = powers[m]
        powers[2 * m] = _pair_table(degree).take(at[:-1] << 8 | at[1:]) if m == 1 else _append(h[:-m], h[m:], m, degree)
        m *= 2
    out, done = powers[m], m
    while done < window:
        m //= 2
        if window - done >= m:
            tail = powers[m][done:]
            out = _append(out[: len(tail)], tail, m, degree)
            done += m
    return out


def levels(hashes: np.ndarray, params: ChunkParams) -> tuple[np.ndarray, np.ndarray]:
    """(index, level) of the windows that match the pattern or a relaxed suffix of it; level counts the
    leading pattern bits that are given up.

    Only the shortest suffix is tested over all bytes; the few hits are refined by their trailing zeros."""
    relaxed = params.backup if params.backup is not None else params.levels
    least = np.uint32((1 << params.bits - relaxed) - 1)
    at = np.flatnonzero((hashes & least) == (np.uint32(params.pattern & 0xFFFFFFFF) & least))
    apart = (hashes[at] ^ np.uint32(params.pattern & 0xFFFFFFFF)) & np.uint32((1 << params.bits) - 1)
    lowest = apart & (~apart + np.uint32(1))
    matched = np.where(apart == 0, params.bits, np.log2(np.maximum(lowest, 1)).astype(np.int64))
    level = params.bits - matched
    return at, np.where(level > 0, 1, 0) if params.backup is not None else level
