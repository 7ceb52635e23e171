"""A minimal perfect hash of 64-bit keys: bucketed displacements, and a remap of the few slots past the end.

Keys hash to buckets of about ``per_bucket``; buckets, largest first, look for a displacement that sends all their keys
to free slots of a table a little larger than n. Keys beyond slot n - 1 are then sent to the slots still free below n,
so the n keys fill 0..n-1 exactly. A lookup reads one displacement (and at most one remap entry): constant time. A key
that isn't in the set also gets a slot; the caller compares what it stores there (a fingerprint or the key itself).
"""

from __future__ import annotations

import numpy as np

from .textkit import MASK, mix

_STEP = 0x9E3779B97F4A7C15


def _slots(keys: np.ndarray, pilot: np.ndarray | int, m: int) -> np.ndarray:
    x = mix(keys ^ (np.asarray(pilot, np.uint64) + np.uint64(1)) * np.uint64(_STEP))
    return ((x >> np.uint64(32)) * np.uint64(m) >> np.uint64(32)).astype(np.int64)


class PerfectHash:
    def __init__(self, n: int, m: int, pilots: np.ndarray, remap: np.ndarray):
        self.n, self.m, self.pilots, self.remap = n, m, pilots, remap

    @classmethod
    def build(cls, keys: np.ndarray, per_bucket: float = 4.0, load: float = 0.97) -> PerfectHash:
        """keys: distinct 64-bit keys, fewer than 2**31."""
        n = len(keys)
        m = max(n, int(np.ceil(n / load)))
        n_buckets = max(1, int(np.ceil(n / per_bucket)))
        bucket = (keys >> np.uint64(33)) % np.uint64(n_buckets)
        order = np.argsort(bucket, kind="stable")
        size = np.bincount(bucket.astype(np.int64), minlength=n_buckets)
        start = np.append(0, np.cumsum(size))
        pilots, taken = np.zeros(n_buckets, np.uint32), np.zeros(m, bool)
        slot_of = np.zeros(n, np.int64)
        for b in np.argsort(-size, kind="stable").tolist():
            if not size[b]:
                break
            own = order[start[b] : start[b + 1]]
            k, at = keys[own], 0
            while True:
                tries = np.arange(at, at + 32, dtype=np.uint64)
                s = _slots(k[None, :], tries[:, None], m)
                good = ~taken[s].any(axis=1)
                if len(own) > 1:
                    o = np.sort(s, axis=1)
                    good &= (o[:, 1:] != o[:, :-1]).all(axis=1)
                hit = np.flatnonzero(good)
                if len(hit):
                    pilots[b] = at + hit[0]
                    taken[s[hit[0]]] = True
                    slot_of[own] = s[hit[0]]
                    break
                at += 32
                if at > 1 << 24:
                    raise ValueError("keys are not distinct")
        remap = np.zeros(m - n, np.uint32)
        remap[np.flatnonzero(taken[n:])] = np.flatnonzero(~taken[:n])
        return cls(n, m, pilots, remap)

    def find_many(self, keys: np.ndarray) -> np.ndarray:
        if not self.n:
            return np.zeros(len(keys), np.int64)
        p = self.pilots[((keys >> np.uint64(33)) % np.uint64(len(self.pilots))).astype(np.int64)]
        s = _slots(keys, p, self.m)
        over = s >= self.n
        s[over] = self.remap[s[over] - self.n]
        return s

    def find(self, key: int) -> int:
        if not self.n:
            return 0
        p = int(self.pilots[(key >> 33) % len(self.pilots)])
        x = key ^ ((p + 1) * _STEP & MASK)
        x ^= x >> 30
        x = x * 0xBF58476D1CE4E5B9 & MASK
        x ^= x >> 27
        x = x * 0x94D049BB133111EB & MASK
        x ^= x >> 31
        s = (x >> 32) * self.m >> 32
        return s if s < self.n else int(self.remap[s - self.n])

    def to_bytes(self) -> bytes:
        return np.array([self.n, self.m, len(self.pilots)], "<i8").tobytes() + self.pilots.astype("<u4").tobytes() + self.remap.astype("<u4").tobytes()

    @classmethod
    def from_bytes(cls, b: bytes) -> PerfectHash:
        n, m, k = np.frombuffer(b, "<i8", 3).tolist()
        rest = np.frombuffer(b, "<u4", offset=24)
        return cls(n, m, rest[:k], rest[k:])
