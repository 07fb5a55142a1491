"""Suffixes of a buffer sorted by hash-compared common extensions, all in bulk."""

from __future__ import annotations

import numpy as np

BASE = 0x9E3779B97F4A7C15  # odd, so powers have inverses modulo 2**64


def powers(n: int, base: int = BASE) -> np.ndarray:
    out = np.full(n, base, np.uint64)
    out[:1] = 1
    return np.cumprod(out, dtype=np.uint64)


def prefix_hashes(data: np.ndarray, pw: np.ndarray) -> np.ndarray:
    """Polynomial hashes of all prefixes; those of substrings are differences."""
    out = np.zeros(len(data) + 1, np.uint64)
    np.cumsum((data.astype(np.uint64) + np.uint64(1)) * pw[: len(data)], out=out[1:])
    return out


class SuffixSorter:
    """Sorts chosen suffixes of a buffer by their first `depth` bytes.

    Two suffixes are compared at the end of their common extension, which a binary search finds by comparing hashes of
    substrings: about log2(depth) steps, however much they share.
    """

    def __init__(self, data: np.ndarray, depth: int):
        self.data = np.concatenate([data, np.zeros(depth + 8, np.uint8)])
        self.depth = depth
        self.pw = powers(len(self.data) + 1)
        self.prefix = prefix_hashes(self.data, self.pw)

    def hashes(self, at: np.ndarray, length: np.ndarray | int) -> np.ndarray:
        return (self.prefix[at + length] - self.prefix[at]) * self.pw[len(self.data) - at]

    def extension(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """How many of the first `depth` bytes at a and b agree (by their hashes)."""
        low, high = np.zeros(len(a), np.int64), np.full(len(a), self.depth, np.int64)
        while (open_ := low < high).any():
            mid = (low + high + 1) // 2
            same = self.hashes(a, mid) == self.hashes(b, mid)
            low = np.where(open_ & same, mid, low)
            high = np.where(open_ & ~same, mid - 1, high)
        return low

    def before(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Whether the suffix at a comes strictly before that at b."""
        out = np.zeros(len(a), bool)
        differ = np.flatnonzero(self.full[a] != self.full[b])
        if len(differ):
            x, y = a[differ], b[differ]
            n = self.extension(x, y)
            out[differ] = self.data[x + n] < self.data[y + n]
        return out

    def sort(self, starts: np.ndarray, group: np.ndarray) -> np.ndarray:
        """The order of starts by (group, suffix); equal suffixes keep their order.

        The first eight bytes are sorted as numbers. What they leave tied is merged in runs of growing width: each
        element's place is its own rank plus its rank in the run beside it.
        """
        self.full = np.zeros(len(self.data), np.uint64)
        self.full[starts] = self.hashes(starts, self.depth)
        head = np.zeros(len(starts), np.uint64)
        for k in range(8):
            head = head << np.uint64(8) | self.data[starts + k].astype(np.uint64)
        order = np.lexsort((head, group))
        g, h = group[order], head[order]
        first = np.flatnonzero(np.r_[True, (g[1:] != g[:-1]) | (h[1:] != h[:-1])]) if len(g) else np.zeros(0, np.int64)
        size = np.diff(np.r_[first, len(g)])
        tied = np.repeat(size > 1, size)
        if not tied.any():
            return order
        at = np.flatnonzero(tied)
        begin, count = np.repeat(first, size)[at], np.repeat(size, size)[at]
        items, width = order[at], 1
        local = at - begin  # place within the tie
        origin = at - local
        slot = np.searchsorted(at, origin)  # where the tie begins in items
        while width < count.max():
            run = local // width
            mate = run ^ 1
            lo = np.minimum(mate * width, count)
            hi = np.minimum(lo + width, count)
            n = hi - lo
            left = run < mate
            # rank among the mate's elements: those before it, and equal ones too if the mate is on the left
            a, b = np.zeros(len(items), np.int64), n.copy()
            while (live := np.flatnonzero(a < b)).size:
                mid = (a[live] + b[live]) // 2
                own, other = starts[items[live]], starts[items[slot[live] + lo[live] + mid]]
                goes = np.where(left[live], self.before(other, own), ~self.before(own, other))
                a[live] = np.where(goes, mid + 1, a[live])
                b[live] = np.where(goes, b[live], mid)
            pair = np.minimum(run, mate) * width
            place = pair + local % width + a
            moved = np.empty_like(items)
            moved[slot + place] = items
            items = moved
            width *= 2
        order = order.copy()
        order[at] = items
        return order


def repeated(data: np.ndarray, starts: np.ndarray, group: np.ndarray, depth: int) -> np.ndarray:
    """Which of the suffixes share their first `depth` bytes with another one of their group; neighbours are verified byte by byte."""
    if len(starts) < 2:
        return np.zeros(len(starts), bool)
    sorter = SuffixSorter(data, depth)
    order = sorter.sort(starts, group)
    a, b = order[:-1], order[1:]
    same = (group[a] == group[b]) & (sorter.full[starts[a]] == sorter.full[starts[b]])
    a, b = a[same], b[same]
    out = np.zeros(len(starts), bool)
    raw = data.tobytes()
    # pairs that go on from each other are one stretch, compared once
    by = np.lexsort((starts[a], starts[b] - starts[a]))
    a, b = a[by], b[by]
    x, y = starts[a], starts[b]
    breaks = np.flatnonzero(np.r_[True, (np.diff(x) != 1) | (np.diff(y) != 1)]) if len(x) else np.zeros(0, np.int64)
    for s, e in zip(breaks.tolist(), np.r_[breaks[1:], len(x)].tolist()):
        n = e - s - 1 + depth
        if raw[x[s] : x[s] + n] == raw[y[s] : y[s] + n]:
            out[a[s:e]] = out[b[s:e]] = True
        else:  # a collision: compare all that have this hash by their bytes
            suspects = np.flatnonzero(np.isin(sorter.full[starts], sorter.full[x[s:e]]))
            seen: dict = {}
            for k in suspects.tolist():
                seen.setdefault((int(group[k]), raw[starts[k] : starts[k] + depth]), []).append(k)
            for same_bytes in seen.values():
                out[same_bytes] |= len(same_bytes) > 1
    return out
