"""A minimal perfect hash over a fixed set of byte strings: n keys, n slots, one displacement per bucket."""

from __future__ import annotations

import numpy as np
import xxhash


class PerfectHash:
    """Hash-and-displace. Buckets of several keys are placed first, by trying displacements until all their
    keys fall into free slots; buckets of one key take what is left, stored as the negative of slot + 1."""

    def __init__(self, keys: list[bytes]):
        self.n = n = len(keys)
        self.n_buckets = max(1, n // 3)
        self.displace = np.zeros(self.n_buckets, np.int32)
        hashes = [xxhash.xxh64_intdigest(k) for k in keys]
        buckets: dict[int, list[int]] = {}
        for h in hashes:
            buckets.setdefault(h % self.n_buckets, []).append(h)
        free = bytearray(b"\1") * n
        for b, members in sorted(buckets.items(), key=lambda x: -len(x[1])):
            if len(members) == 1:
                continue
            d = 1
            while len(got := {self._slot(h, d) for h in members}) < len(members) or not all(free[s] for s in got):
                d += 1
            self.displace[b] = d
            for s in got:
                free[s] = 0
        left = iter([s for s in range(n) if free[s]])
        for b, members in buckets.items():
            if len(members) == 1:
                self.displace[b] = -next(left) - 1
        self.displace = self.displace.tolist()
        self.hashes = hashes

    def _slot(self, h: int, d: int) -> int:
        x = ((h ^ (d * 0x9E3779B97F4A7C15)) * 0xD6E8FEB86659FD93) & 0xFFFFFFFFFFFFFFFF
        return (x >> 29) % self.n

    def slot_of_hash(self, h: int) -> int:
        d = self.displace[h % self.n_buckets]
        return -d - 1 if d < 0 else self._slot(h, d)

    def slot(self, key: bytes) -> int:
        """The key's slot; of a byte string outside the set, some slot (compare what is stored there)."""
        return self.slot_of_hash(xxhash.xxh64_intdigest(key))
