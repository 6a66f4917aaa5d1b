"""Sizes of filters: capacity and error fix the fingerprint, load fixes the slots."""

from __future__ import annotations

import math
from dataclasses import asdict, dataclass, replace

DEFAULT_DELTA = 1 / 512
DEFAULT_LOAD = 0.95
#: Slots of one shard at most: a shard is one Arrow group, about 1.4 MB packed at r = 9 and some 100 MB while it is worked on.
SHARD_SLOTS = 1 << 20


def next_pow2(n: int) -> int:
    return 1 << max(0, (int(n) - 1).bit_length())


@dataclass(frozen=True)
class FilterSpec:
    p: int
    q: int
    shard_bits: int = 0
    flavour: str = "xx64"
    seed: int = 0
    counters: bool = True
    n: int = 0
    delta: float = DEFAULT_DELTA

    def __post_init__(self):
        if self.counters and self.r < 2:
            raise ValueError("counters need remainders of two bits or more")
        if self.flavour == "md5_60" and self.p > 60 or self.p > 63 or self.flavour == "murmur32" and self.p > 32:
            raise ValueError("fingerprint wider than its hash")
        if not 0 <= self.shard_bits <= self.q:
            raise ValueError("shards are parts of the quotient range")

    @property
    def r(self) -> int:
        return self.p - self.q

    def with_slots(self, slots: int, load: float = DEFAULT_LOAD) -> FilterSpec:
        """The same fingerprints over enough slots for this load."""
        q = min(max(math.ceil(math.log2(max(slots, 1) / load)), self.shard_bits, 0), self.p - (2 if self.counters else 0))
        return self.resized(q)

    def resized(self, q: int) -> FilterSpec:
        """The same fingerprints over 2^q slots, with as many shards as these need."""
        return replace(self, q=q, shard_bits=min(q, max(self.shard_bits, q - SHARD_SLOTS.bit_length() + 1)))

    def mergeable(self, other: FilterSpec) -> bool:
        return (self.p, self.flavour, self.seed) == (other.p, other.flavour, other.seed)

    def record(self) -> dict:
        return asdict(self) | {"r": self.r}


def spec_for(n: int, delta: float = DEFAULT_DELTA, load: float = DEFAULT_LOAD, shard_bits: int | None = None, flavour: str = "xx64", seed: int = 0, counters: bool = True) -> FilterSpec:
    """p = ceil(log2(n / delta)); q for n slots at this load; shards of SHARD_SLOTS at most."""
    p = math.ceil(math.log2(max(n, 1) / delta))
    q = max(0, min(math.ceil(math.log2(max(n, 1) / load)), p - 2))
    if shard_bits is None:
        shard_bits = max(0, q - SHARD_SLOTS.bit_length() + 1)
    return FilterSpec(p, q, min(shard_bits, q), flavour, seed, counters, n, delta)
