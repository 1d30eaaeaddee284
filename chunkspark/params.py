"""Parameter objects. A wrong value raises ValueError naming the field."""

from __future__ import annotations

import math
from dataclasses import dataclass, field, replace


def _check(ok: bool, field_name: str, why: str) -> None:
    if not ok:
        raise ValueError(f"{field_name}: {why}")


def _irreducible(poly: int) -> bool:
    """Ben-Or's test over GF(2)."""

    def mod(a: int) -> int:
        while a.bit_length() >= poly.bit_length():
            a ^= poly << (a.bit_length() - poly.bit_length())
        return a

    def square(a: int) -> int:
        out = 0
        for i in range(a.bit_length()):
            out |= (a >> i & 1) << 2 * i
        return mod(out)

    def gcd(a: int, b: int) -> int:
        while b:
            while a.bit_length() >= b.bit_length() and a:
                a ^= b << (a.bit_length() - b.bit_length())
            a, b = b, a
        return a

    power = 2
    for _ in range((poly.bit_length() - 1) // 2):
        power = square(power)
        if gcd(poly, power ^ 2) != 1:
            return False
    return True


def irreducible(degree: int, seed: int = 0x5DEECE66D) -> int:
    """The first irreducible polynomial of a degree at or after the seed's low bits (bit i stands for x^i)."""
    poly = 1 << degree | seed & ((1 << degree) - 1) | 1
    while not _irreducible(poly):
        poly += 2
    return poly


@dataclass(frozen=True)
class ChunkParams:
    """Content-defined chunking. bits: length of the boundary pattern (2^bits bytes nominal); smin, smax: size limits (0 and
    None switch them off); levels: pattern bits that may be relaxed, one at a time; window: bytes that
    a fingerprint covers; backup: if set, one relaxed level that drops this many bits at once."""

    bits: int = 16
    pattern: int = 0x9E37_79B5
    smin: int = 32768
    smax: int | None = 131072
    levels: int = 4
    window: int = 48
    degree: int = 31
    backup: int | None = None

    def __post_init__(self) -> None:
        _check(8 <= self.degree <= 31, "degree", "must lie in 8..31")
        _check(1 <= self.bits < self.degree, "bits", "must lie in 1..degree-1")
        _check(self.window >= 1, "window", "must be positive")
        _check(self.smin == 0 or self.window <= self.smin, "smin", "must be 0 or at least the window")
        _check(self.smax is None or self.smin < self.smax, "smax", "must exceed smin")
        _check(self.smin <= 1 << self.bits and (self.smax is None or 1 << self.bits <= self.smax), "bits", "2^bits must lie between smin and smax")
        _check(0 <= self.levels < self.bits, "levels", "must lie in 0..bits-1")
        _check(self.levels == 0 or self.smax is not None, "levels", "relaxing needs a maximum size")
        _check(self.backup is None or 0 < self.backup < self.bits, "backup", "must lie in 1..bits-1")

    @classmethod
    def for_average(cls, size: int, **more) -> ChunkParams:
        """Pattern length for a nominal chunk size, with limits at half and twice that size."""
        bits = round(math.log2(size))
        return cls(**{"bits": bits, "smin": 1 << bits - 1, "smax": 1 << bits + 1, "window": min(48, 1 << bits - 1)} | more)

    def but(self, **changes) -> ChunkParams:
        return replace(self, **changes)

    @property
    def basic(self) -> ChunkParams:
        return self.but(levels=0, backup=None)


#: Named parameter sets.
PROD = ChunkParams()
SMALL = ChunkParams(bits=12, smin=2048, smax=8192)
TEST = ChunkParams(bits=8, smin=128, smax=512, window=16)
TINY = ChunkParams(bits=6, smin=32, smax=128, window=16)
WIDE = ChunkParams(bits=10, smin=512, smax=2048, window=16)
BY_BITS = {6: TINY, 8: TEST, 10: WIDE, 12: SMALL, 16: PROD}


@dataclass(frozen=True)
class IndexConfig:
    """A chunk index: `full` keeps hash and location in memory, `compact` a short signature and a log pointer."""

    kind: str = "compact"
    prefetch: int = 1000
    cache_entries: int = 100_000
    write_batch: int = 1000
    bucket_slots: int = 4
    max_kicks: int = 500

    def __post_init__(self) -> None:
        _check(self.kind in ("full", "compact"), "kind", "must be full or compact")
        for name in ("prefetch", "cache_entries", "write_batch", "bucket_slots", "max_kicks"):
            _check(getattr(self, name) >= 1, name, "must be positive")

    @property
    def entry_bytes(self) -> int:
        """Memory of one entry: 32-byte hash and 16-byte location, or 2-byte signature and 4-byte pointer."""
        return 48 if self.kind == "full" else 6


@dataclass(frozen=True)
class PartitionPlan:
    """perm: column of the permanent level; temp: column of the temporary level, used where a permanent
    partition's index exceeds ram_limit; count: a fixed number of bins instead of a limit."""

    perm: str = "server"
    temp: str | None = "file_type"
    ram_limit: int | None = None
    count: int | None = None
    entry_bytes: int = 6

    def __post_init__(self) -> None:
        _check(self.ram_limit is None or self.ram_limit >= self.entry_bytes, "ram_limit", "must hold one entry")
        _check(self.count is None or self.count >= 1, "count", "must be positive")
        _check(self.ram_limit is not None or self.count is not None, "ram_limit", "give a limit or a count")


@dataclass(frozen=True)
class ReconcileConfig:
    strategy: str = "shuffle_group"
    group: int = 1
    ram_limit: int | None = None
    entry_bytes: int = 6

    def __post_init__(self) -> None:
        _check(self.strategy in ("shuffle_group", "iterative_hash", "sort_merge"), "strategy", "is unknown")
        _check(self.group >= 1, "group", "must be positive")


@dataclass(frozen=True)
class PolicyConfig:
    """Which files qualify for deduplication."""

    min_age: str = "24 hours"
    include_types: tuple[str, ...] = ()
    exclude_types: tuple[str, ...] = ()
    min_bytes: int = 0
    path_excludes: tuple[str, ...] = ()


@dataclass(frozen=True)
class CompressConfig:
    codec: str | None = "zlib"
    level: int = 6
    min_gain: float = 0.0

    def __post_init__(self) -> None:
        _check(self.codec in (None, "zlib", "zstd"), "codec", "must be zlib, zstd or None")
        _check(0 <= self.min_gain < 1, "min_gain", "must lie in [0, 1)")


@dataclass(frozen=True)
class StoreConfig:
    root: str = ""
    container_bytes: int = 256 << 20
    min_live_ratio: float = 0.5
    compress: CompressConfig = field(default_factory=CompressConfig)

    def __post_init__(self) -> None:
        _check(self.container_bytes > 0, "container_bytes", "must be positive")
        _check(0 <= self.min_live_ratio <= 1, "min_live_ratio", "must lie in [0, 1]")


@dataclass(frozen=True)
class JobConfig:
    mode: str = "post"
    max_files_per_trigger: int = 1000
    pool: str = "background"

    def __post_init__(self) -> None:
        _check(self.mode in ("post", "inline"), "mode", "must be post or inline")
        _check(self.max_files_per_trigger >= 1, "max_files_per_trigger", "must be positive")
