"""Large components of all lanes inside one task: what a pivot reaches and is reached from, one bit per lane.

Edges are held as two sorted lists of neighbours with small codes of lane sets, ten bytes an edge.
Pivots are taken by degree while their components are worth the search; edges of other vertices are handed on.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa

from snaplane.kernels.held_edges import unpack

#: Edges looked at in one step.
STEP = 1 << 20


def sort_edges(a: np.ndarray, b: np.ndarray, codes: np.ndarray, n: int, kinds: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Where each a starts, and b and codes by a."""
    low, high = max(1, int(kinds - 1).bit_length()), max(1, int(n).bit_length())
    heads, owners = np.empty(len(a), np.int32), np.empty_like(codes)
    if low + 2 * high <= 63:  # one number an edge is sorted in place
        keys = a.astype(np.int64)
        keys <<= high
        keys |= b
        keys <<= low
        keys |= codes
        keys.sort()
        for at in range(0, len(keys), STEP):
            part = keys[at : at + STEP]
            owners[at : at + STEP] = part & ((1 << low) - 1)
            heads[at : at + STEP] = (part >> low) & ((1 << high) - 1)
    else:
        order = np.argsort(a, kind="stable")
        heads[:], owners[:] = b[order], codes[order]
    return np.concatenate([[0], np.cumsum(np.bincount(a, minlength=n))]), heads, owners


def number(parts: list, opened: Callable = lambda part: part) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Ids, then positions of both ends and codes of lane sets of all edges, and the lane sets.

    ``parts``: (src, dst, mask) arrays, or what ``opened`` makes them from, one at a time; the list is emptied.
    """
    ids, m = np.zeros(0, np.int64), 0
    for held in range(0, len(parts), 16):
        some = [opened(p) for p in parts[held : held + 16]]
        m += sum(len(p[0]) for p in some)
        ids = np.unique(np.concatenate([ids, *(x for p in some for x in p[:2])]))
        del some
    low = int(ids[0]) if m else 0
    dense = bool(m) and int(ids[-1]) - low < m // 2 + 1024  # a table is faster than a search
    if dense:
        table = np.zeros(int(ids[-1]) - low + 1, np.int32)
        table[ids - low] = np.arange(len(ids))
    code: dict[int, int] = {}
    src, dst, codes = np.empty(m, np.int32), np.empty(m, np.int32), np.empty(m, np.uint8)
    at = 0
    parts.reverse()
    while parts:
        a, b, mask = opened(parts.pop())
        some, inverse = np.unique(mask, return_inverse=True)
        mine = np.array([code.setdefault(x, len(code)) for x in some.tolist()], np.int64)
        if len(code) > 256 and codes.dtype == np.uint8:
            codes = codes.astype(np.int32)
        to = at + len(a)
        src[at:to], dst[at:to] = (table[x - low] if dense else np.searchsorted(ids, x) for x in (a, b))
        codes[at:to] = mine[inverse]
        at = to
    return ids, src, dst, codes, np.array(list(code), np.int64).view(np.uint64)


class Peel:
    def __init__(self, parts: list[tuple[np.ndarray, np.ndarray, np.ndarray]]):
        """``parts``: (src, dst, mask) arrays; the list is emptied."""
        self.ids, src, dst, codes, self.kinds = number(parts)
        n = self.n = len(self.ids)
        self.out = sort_edges(src, dst, codes, n, len(self.kinds))
        self.into = sort_edges(dst, src, codes, n, len(self.kinds))
        self.settled = np.zeros(n, np.uint64)
        self.alive = np.zeros(n, np.uint64)
        for first, _, owners in (self.out, self.into):
            some = np.flatnonzero(first[1:] > first[:-1])
            for at in range(0, len(some), 1 << 16):
                v = some[at : at + (1 << 16)]
                a, b = int(first[v[0]]), int(first[v[-1] + 1])
                self.alive[v] |= np.bitwise_or.reduceat(self.kinds[owners[a:b]], first[v] - a)

    def reach(self, lists: tuple[np.ndarray, np.ndarray, np.ndarray], pivot: int, lanes: np.uint64) -> np.ndarray:
        """Lanes in which each vertex is reached along ``lists``, among what is not settled."""
        first, heads, owners = lists
        got, fresh = np.zeros(self.n, np.uint64), np.zeros(self.n, np.uint64)
        got[pivot] = fresh[pivot] = lanes
        front = np.array([pivot])
        while len(front):
            carried = fresh[front]
            fresh[front] = 0
            size = first[front + 1] - first[front]
            ends = np.cumsum(size)
            after, at = [], 0
            while at < len(front):
                done = int(ends[at - 1]) if at else 0
                to = max(at + 1, int(np.searchsorted(ends, done + STEP, side="right")))
                start = first[front[at:to]] - np.concatenate([[0], ends[at : to - 1] - done])
                edge = np.arange(int(ends[to - 1]) - done) + np.repeat(start, size[at:to])
                u = heads[edge]
                go = np.repeat(carried[at:to], size[at:to]) & self.kinds[owners[edge]] & ~(got[u] | self.settled[u])
                some = np.flatnonzero(go)
                if len(some):
                    u, go = u[some], go[some]
                    order = np.argsort(u)
                    u = u[order]
                    lead = np.flatnonzero(np.append(True, u[1:] != u[:-1]))
                    u, go = u[lead], np.bitwise_or.reduceat(go[order], lead)
                    got[u] |= go
                    fresh[u] |= go
                    after.append(u)
                at = to
            front = np.unique(np.concatenate(after)) if after else np.zeros(0, np.int64)
        return got

    def run(self) -> Iterator[tuple[np.ndarray, int, np.ndarray]]:
        """(vertices, smallest position of their component, lanes), as long as pivots settle much of what they search."""
        degree = np.minimum(np.diff(self.out[0]), np.diff(self.into[0]))
        for pivot in np.argsort(-degree, kind="stable").tolist():
            lanes = self.alive[pivot] & ~self.settled[pivot]
            if not lanes:
                continue
            ahead, behind = self.reach(self.out, pivot, lanes), self.reach(self.into, pivot, lanes)
            both = ahead & behind
            v = np.flatnonzero(both)
            mask, searched = both[v], int(np.bitwise_count(ahead).sum()) + int(np.bitwise_count(behind).sum())
            self.settled[v] |= mask
            least: dict[int, int] = {}
            for lane in range(64):
                if int(lanes) >> lane & 1:
                    own = int(v[np.argmax((mask >> np.uint64(lane)) & np.uint64(1))])  # v ascends
                    least[own] = least.get(own, 0) | 1 << lane
            for own, some in least.items():
                part = mask & np.uint64(some)
                yield v[part != 0], own, part[part != 0]
            if 8 * int(np.bitwise_count(mask).sum()) < searched or 4096 * len(v) < self.n:
                break

    def left(self) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """(src, dst, mask) of edges between vertices that are not settled; notes the lanes that have some in ``alive``."""
        first, heads, owners = self.out
        self.alive &= ~self.settled
        linked = np.zeros(self.n, np.uint64)
        at = 0
        while at < self.n:
            to = max(at + 1, int(np.searchsorted(first, first[at] + STEP, side="right")) - 1)
            a, b = int(first[at]), int(first[to])
            src, dst = np.repeat(np.arange(at, to), np.diff(first[at : to + 1])), heads[a:b]
            mask = self.kinds[owners[a:b]] & ~(self.settled[src] | self.settled[dst])
            some = np.flatnonzero(mask)
            if len(some):
                src, dst, mask = src[some], dst[some], mask[some]
                np.bitwise_or.at(linked, src, mask)
                np.bitwise_or.at(linked, dst, mask)
                yield src, dst, mask
            at = to
        self.alive &= ~linked


def peel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(packed) to (src, dst, mask, open): edges still open, and vertices with their component (as dst) and lanes."""
    work = Peel([unpack(x.as_py()) for batch in batches for x in batch.column("packed")])

    def rows(src: np.ndarray, dst: np.ndarray, mask: np.ndarray, is_open: bool) -> Iterator[pa.RecordBatch]:
        for at in range(0, len(src), STEP):
            a, b, k = (x[at : at + STEP] for x in (src, dst, mask))
            yield pa.RecordBatch.from_arrays([pa.array(work.ids[a]), pa.array(work.ids[b]), pa.array(k.view(np.int64)), pa.array(np.full(len(a), is_open))], names=["src", "dst", "mask", "open"])

    for v, own, mask in work.run():
        yield from rows(v, np.full(len(v), own), mask, False)
    for src, dst, mask in work.left():
        yield from rows(src, dst, mask, True)
    alone = np.flatnonzero(work.alive)
    yield from rows(alone, alone, work.alive[alone], False)
