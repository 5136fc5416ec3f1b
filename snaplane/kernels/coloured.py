"""Triangles of one task's share of the edges: vertices have colours, a task has the edges among up to three of them."""

from __future__ import annotations

import numpy as np

#: Wedges looked up in one step, and table places per edge of the filter before the exact look-up.
WEDGES, PLACES = 1 << 20, 8


def colour(v: np.ndarray, colours: int) -> np.ndarray:
    x = v.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    return ((x >> np.uint64(33)) % np.uint64(colours)).astype(np.int64)


class Closing:
    """Whether (x, y) is an edge, and which: a table of hashes first, then a search in sorted keys."""

    def __init__(self, keys: np.ndarray):
        self.keys = keys
        self.shift = np.uint64(64 - max(10, int(len(keys) * PLACES).bit_length()))
        self.table = np.zeros(1 << (64 - int(self.shift)), bool)
        self.table[self._place(keys)] = True

    def _place(self, keys: np.ndarray) -> np.ndarray:
        return (keys.astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93)) >> self.shift

    def find(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Which of the keys there are, and their positions."""
        some = np.flatnonzero(self.table[self._place(keys)])
        at = np.searchsorted(self.keys, keys[some])
        hit = self.keys[np.minimum(at, len(self.keys) - 1)] == keys[some]
        return some[hit], at[hit]


def _numbered(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Vertices, and the positions of both ends among them; by a table where ids are dense."""
    low, high = min(int(a.min()), int(b.min())), max(int(a.max()), int(b.max()))
    if high - low < 8 * len(a) + 1024:
        seen = np.zeros(high - low + 1, bool)
        seen[a - low] = seen[b - low] = True
        at = np.cumsum(seen, dtype=np.int32) - np.int32(1)
        return np.flatnonzero(seen) + low, at[a - low], at[b - low]
    ids, both = np.unique(np.concatenate([a, b]), return_inverse=True)
    return ids, both[: len(a)].astype(np.int32), both[len(a) :].astype(np.int32)


def count(a: np.ndarray, b: np.ndarray, born: np.ndarray, mixed: int = 0, lists: bool = False) -> dict[int, int]:
    """Triangles by the latest born of their edges; with ``mixed`` colours those of one colour are left out.

    Edges run from lower to higher degree. Wedges pair two edges of one vertex and look for the third;
    ``lists`` goes along each edge and looks up its far end's list in its near end's.
    """
    out: dict[int, int] = {}
    if len(a) < 3:
        return out
    m = len(a)
    ids, a, b = _numbered(a, b)
    n = len(ids)
    rank = np.empty(n, np.int64)
    rank[np.argsort(np.bincount(a, minlength=n) + np.bincount(b, minlength=n), kind="stable")] = np.arange(n)
    a, b = rank[a], rank[b]
    keys = np.minimum(a, b) * n + np.maximum(a, b)
    del a, b
    bits = max(1, int(born.max()).bit_length())
    if int(born.min()) >= 0 and n * n < 1 << 62 - bits:  # one number an edge is sorted in place
        keys <<= bits
        keys |= born
        keys.sort()
        born = (keys & ((1 << bits) - 1)).astype(np.int32)
        keys >>= bits
    else:
        order = np.argsort(keys)
        keys, born = keys[order], born[order]
    low = keys // n
    high = keys - low * n
    closing = Closing(keys)
    hues = np.empty(n, np.int64)
    if mixed:
        hues[rank] = colour(ids, mixed)
    first = np.searchsorted(low, np.arange(n + 1))
    start = first[high] if lists else np.arange(1, m + 1)
    size = (first[high + 1] - start) if lists else first[low + 1] - start
    ends = np.cumsum(size)
    at = 0
    while at < m:
        done = ends[at - 1] if at else 0
        to = max(at + 1, int(np.searchsorted(ends, done + WEDGES, side="right")))
        one = np.repeat(np.arange(at, to), size[at:to])
        two = np.arange(len(one)) - np.repeat(ends[at:to] - size[at:to] - done, size[at:to]) + start[one]
        u, x, y = low[one], high[one], high[two]
        found, third = closing.find(u * n + y if lists else x * n + y)
        if mixed:
            keep = ~((hues[u[found]] == hues[x[found]]) & (hues[x[found]] == hues[y[found]]))
            found, third = found[keep], third[keep]
        late = np.maximum(np.maximum(born[one[found]], born[two[found]]), born[third])
        for k, c in zip(*(z.tolist() for z in np.unique(late, return_counts=True)), strict=True):
            out[k] = out.get(k, 0) + c
        at = to
    return out
