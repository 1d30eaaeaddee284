"""From boundary candidates to cuts.

A candidate (position, level) allows a cut after `position` bytes. From a chunk's start s in n bytes:
within smin of the end the rest is one chunk (eof); else the first level-0 candidate at a distance of
smin..smax wins (full); else, if at most smax bytes are left, they are one chunk (eof); else the lowest
level wins, at its latest position (reg1, reg2, ...); else the cut is forced at smax."""

from __future__ import annotations

from bisect import bisect_left, bisect_right
from collections.abc import Iterable

import numpy as np

from chunkspark.params import ChunkParams

Cut = tuple[int, int, str, int]


def indexed(n: int, positions: np.ndarray, level: np.ndarray, params: ChunkParams) -> list[Cut]:
    """(offset, length, kind, level) of each chunk. positions ascend; each step is a few binary searches."""
    relaxed = 1 if params.backup is not None else params.levels
    by = [positions[level == i].tolist() for i in range(relaxed + 1)]
    out: list[Cut] = []
    s = 0
    smin, smax = params.smin, params.smax
    while s < n:
        if n - s <= smin:
            out.append((s, n - s, "eof", -1))
            break
        low = s + max(smin, 1)
        high = n if smax is None else min(n, s + smax)
        i = bisect_left(by[0], low)
        if i < len(by[0]) and by[0][i] <= high:
            out.append((s, by[0][i] - s, "full", 0))
            s = by[0][i]
            continue
        if smax is None or n - s <= smax:
            out.append((s, n - s, "eof", -1))
            break
        for k in range(1, relaxed + 1):
            i = bisect_right(by[k], high) - 1
            if i >= 0 and by[k][i] >= low:
                out.append((s, by[k][i] - s, f"reg{k}", k))
                s = by[k][i]
                break
        else:
            out.append((s, smax, "forced", -1))
            s += smax
    return out


class Walk:
    """The same cuts in one forward pass that remembers only the last position of each level, so candidates can come in
    parts and a file of any size takes constant memory."""

    def __init__(self, n: int, params: ChunkParams):
        self.n = n
        self.low = max(params.smin, 1)
        self.smin, self.smax = params.smin, params.smax if params.smax is not None else n + 1
        self.last = [0] * ((1 if params.backup is not None else params.levels) + 1)
        self.start = 0

    def _relax(self, upto: int, out: list[Cut]) -> None:
        """Cut as long as smax bytes have gone by before `upto` without a full match."""
        while upto > self.start + self.smax and self.n - self.start > self.smax:
            k = next((k for k in range(1, len(self.last)) if self.last[k] >= self.start + self.low), None)
            at = self.start + self.smax if k is None else self.last[k]
            out.append((self.start, at - self.start, "forced" if k is None else f"reg{k}", -1 if k is None else k))
            self.start = at

    def feed(self, candidates: Iterable[tuple[int, int]]) -> list[Cut]:
        """The cuts that these candidates, later than all before, decide. A repeated candidate changes nothing."""
        out: list[Cut] = []
        for p, level in candidates:
            if p > self.start + self.smax:
                self._relax(p, out)
            if level == 0 and p - self.start >= self.low and self.n - self.start > self.smin:
                out.append((self.start, p - self.start, "full", 0))
                self.start = p
            else:
                self.last[level] = p
        return out

    def finish(self) -> list[Cut]:
        """The cuts that are left at the end of the file."""
        out: list[Cut] = []
        self._relax(self.n + self.smax + 1, out)
        if self.start < self.n:
            out.append((self.start, self.n - self.start, "eof", -1))
            self.start = self.n
        return out


def streaming(n: int, candidates: list[tuple[int, int]], params: ChunkParams) -> list[Cut]:
    """The cuts of a whole list of candidates by `Walk`."""
    walk = Walk(n, params)
    return walk.feed(candidates) + walk.finish()
