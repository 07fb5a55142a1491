"""A cuckoo filter over 64-bit hashes, filled and probed in bulk."""

from __future__ import annotations

import numpy as np

SLOTS = 4
MAX_KICKS = 200


class CuckooFilter:
    """Multiset of 16-bit fingerprints in buckets of four; what finds no slot stays in a small exact stash.

    Every key is to be inserted once and deleted only when it is known to be in.
    """

    def __init__(self, capacity: int):
        self.buckets = 1 << max(2, int(np.ceil(np.log2(max(1, capacity) / (SLOTS * 0.8)))))
        self.cells = np.zeros((self.buckets, SLOTS), np.uint16)
        self.stash: dict[tuple[int, int], int] = {}
        self.used = 0

    def places(self, hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        hashes = hashes.astype(np.uint64, copy=False)
        mark = (hashes >> np.uint64(48)).astype(np.uint16)
        mark[mark == 0] = 1
        first = (hashes & np.uint64(self.buckets - 1)).astype(np.int64)
        return mark, first, self.other(first, mark)

    def other(self, bucket: np.ndarray, mark: np.ndarray) -> np.ndarray:
        step = (mark.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(20)
        return bucket ^ (step & np.uint64(self.buckets - 1)).astype(np.int64)

    def _settle(self, mark: np.ndarray, bucket: np.ndarray) -> np.ndarray:
        """Puts what fits into its bucket's free slots; returns which did not fit."""
        order = np.argsort(bucket, kind="stable")
        b = bucket[order]
        rank = np.arange(len(b)) - np.searchsorted(b, b)
        free = self.cells[b] == 0
        fits = rank < free.sum(1)
        slot = (free.cumsum(1) > rank[:, None]).argmax(1)
        self.cells[b[fits], slot[fits]] = mark[order][fits]
        rest = np.ones(len(b), bool)
        rest[order[fits]] = False
        return rest

    def insert(self, hashes: np.ndarray) -> None:
        mark, first, second = self.places(hashes)
        self.used += len(mark)
        for bucket in range(2):
            rest = self._settle(mark, second if bucket else first)
            mark, first, second = mark[rest], first[rest], second[rest]
        rng = np.random.default_rng(len(mark))
        for m, b in zip(mark.tolist(), second.tolist()):
            for _ in range(MAX_KICKS):
                row = self.cells[b]
                if not row.all():
                    row[int((row == 0).argmax())] = m
                    break
                k = int(rng.integers(SLOTS))
                m, row[k] = int(row[k]), m
                b = int(self.other(np.array([b]), np.array([m], np.uint16))[0])
            else:
                self.stash[m, b] = self.stash.get((m, b), 0) + 1

    def contains(self, hashes: np.ndarray) -> np.ndarray:
        mark, first, second = self.places(hashes)
        found = (self.cells[first] == mark[:, None]).any(1) | (self.cells[second] == mark[:, None]).any(1)
        if self.stash:
            for k in np.flatnonzero(~found):
                found[k] = (int(mark[k]), int(first[k])) in self.stash or (int(mark[k]), int(second[k])) in self.stash
        return found

    def delete(self, hashes: np.ndarray) -> None:
        for m, a, b in zip(*(x.tolist() for x in self.places(hashes))):
            self.used -= 1
            for bucket in (a, b):
                if self.stash.get((m, bucket)):
                    self.stash[m, bucket] -= 1
                    if not self.stash[m, bucket]:
                        del self.stash[m, bucket]
                    break
                if (hit := self.cells[bucket] == m).any():
                    self.cells[bucket][int(hit.argmax())] = 0
                    break

    def to_bytes(self) -> bytes:
        stash = np.array([(m, b, n) for (m, b), n in self.stash.items()], np.int64).reshape(-1, 3)
        return np.array([self.buckets, self.used, len(stash)], np.int64).tobytes() + stash.tobytes() + self.cells.tobytes()

    @classmethod
    def from_bytes(cls, blob: bytes) -> CuckooFilter:
        out = cls.__new__(cls)
        out.buckets, out.used, n = (int(x) for x in np.frombuffer(blob, np.int64, 3))
        stash = np.frombuffer(blob, np.int64, 3 * n, 24).reshape(-1, 3)
        out.stash = {(int(m), int(b)): int(c) for m, b, c in stash}
        out.cells = np.frombuffer(blob, np.uint16, offset=24 + 24 * n).reshape(-1, SLOTS).copy()
        return out
