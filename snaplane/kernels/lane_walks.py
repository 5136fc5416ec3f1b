"""Steps of the lockstep numbering from one walk a lane, inside a task that holds all edges.

In the lockstep numbering every lane goes its own depth-first way, and lanes share a step where they came to a
vertex by the same path. So the lanes are walked one after another, and their paths are compared afterwards: lanes
that have the same parent at a vertex and at all vertices above it entered that vertex together.
"""

from __future__ import annotations

import gc
from collections.abc import Iterator

import numpy as np
import pyarrow as pa

from snaplane.kernels.held_edges import unpack
from snaplane.kernels.lockstep_scc import Steps
from snaplane.kernels.peel import STEP, number, sort_edges


least_of = np.minimum.reduce


def walk(first: np.ndarray, heads: np.ndarray, alive: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """One lane's numbering and components: vertices as entered, parents (-1 of roots), where each vertex's subtree ends, labels.

    A vertex that is on the stack when its edge is read was either there when the reader was entered, or has a larger
    number than the reader; so the least number of an entered vertex's neighbours is taken once, when it is entered.
    """
    n, none = len(alive), len(alive)
    parent, ends, label, on_stack = np.full(n, -1, np.int32), np.zeros(n, np.int32), np.full(n, -1, np.int32), np.full(n, none, np.int32)
    above, end, least, number_of = memoryview(parent), memoryview(ends), memoryview(label), memoryview(on_stack)
    unseen, starts, order, held, path = bytearray(alive.tobytes()), memoryview(first), [], [], []
    is_unseen = np.frombuffer(unseen, bool)
    for root in np.flatnonzero(alive).tolist():
        if not unseen[root]:
            continue
        v, entering = root, True
        while True:
            if entering:
                mine = low = len(order)
                unseen[v], number_of[v] = 0, mine
                order.append(v)
                held.append(v)
                near = heads[starts[v] : starts[v + 1]]
                if len(near):
                    low = min(mine, int(least_of(on_stack.take(near))))
                ahead = iter(near.compress(is_unseen.take(near)).tolist())
            for u in ahead:
                if unseen[u]:
                    path.append((v, mine, low, ahead))
                    above[u] = v
                    v, entering = u, True
                    break
            else:  # v is left
                end[v] = len(order)
                if low == mine:
                    at = len(held) - 1
                    while held[at] != v:
                        at -= 1
                    members = held[at:]
                    del held[at:]
                    own = min(members)
                    for x in members:
                        number_of[x], least[x] = none, own
                if not path:
                    break
                below, entering = low, False
                v, mine, low, ahead = path.pop()
                if below < low:
                    low = below
    return np.array(order, np.int32), parent, ends, label


def together(order: np.ndarray, parent: np.ndarray, ends: np.ndarray, other: np.ndarray, same_alive: np.ndarray) -> np.ndarray:
    """Whether a vertex has the same path in another lane, whose parents are ``other``."""
    differs = ((parent != other) | ~same_alive)[order]
    edge = np.zeros(len(order) + 1, np.int32)
    at = np.flatnonzero(differs)
    edge[at] += 1
    np.subtract.at(edge, ends[order[at]], 1)
    out = np.zeros(len(parent), bool)
    out[order] = np.cumsum(edge[:-1]) == 0
    return out


class LaneWalks:
    def __init__(self, rows: list[bytes], width: int):
        """``rows``: packed edges; the list is emptied."""
        self.ids, src, dst, codes, self.kinds = number(rows, unpack)
        self.width, self.n = width, len(self.ids)
        self.first, self.heads, self.codes = sort_edges(src, dst, codes, self.n, len(self.kinds))
        self.labels: list[np.ndarray] | None = None

    def run(self, keep: bool = False) -> Steps:
        """Steps of all lanes; ``keep`` keeps each lane's labels."""
        steps, self.labels = Steps(), [] if keep else None
        alive = np.zeros((self.width, self.n), bool)
        parents = np.full((self.width, self.n), -1, np.int32)
        leader = np.full((self.width, self.n), 255, np.uint8)
        for lane in range(self.width):
            has = (self.kinds >> np.uint64(lane) & np.uint64(1)).astype(bool)[self.codes]
            heads = self.heads[has]
            first = np.concatenate([np.zeros(1, np.int64), np.cumsum(has, dtype=np.int64)])[self.first] if len(has) else self.first
            del has
            alive[lane, first[1:] > first[:-1]] = True
            alive[lane, heads] = True
            order, parents[lane], ends, label = walk(first, heads, alive[lane])
            if keep:
                self.labels.append(label)
            steps.entered_lanes += len(order)
            steps.read_lanes += len(heads)
            mine = leader[lane]
            mine[order] = lane
            for other in range(lane):
                led = leader[other] == other
                shared = led & together(order, parents[lane], ends, parents[other], alive[other] & alive[lane])
                mine[shared] = other
        del alive
        for lane in range(self.width):
            mask = self._frames(leader, lane)
            steps.entered += int(np.count_nonzero(mask))
        steps.read = self._reads(leader)
        steps.alone = self._alone(leader, parents)
        return steps

    def _frames(self, leader: np.ndarray, lane: int) -> np.ndarray:
        """Lanes that entered each vertex together, led by a lane."""
        mask = np.zeros(self.n, np.uint64)
        for other in range(lane, self.width):
            mask[leader[other] == lane] |= np.uint64(1 << other)
        return mask

    def _reads(self, leader: np.ndarray) -> int:
        total = 0
        for lane in range(self.width):
            mask, at = self._frames(leader, lane), 0
            while at < self.n:
                to = max(at + 1, int(np.searchsorted(self.first, self.first[at] + STEP, side="right")) - 1)
                a, b = int(self.first[at]), int(self.first[to])
                if mask[at:to].any():
                    total += int(np.count_nonzero(np.repeat(mask[at:to], np.diff(self.first[at : to + 1])) & self.kinds[self.codes[a:b]]))
                at = to
        return total

    def _alone(self, leader: np.ndarray, parents: np.ndarray) -> int:
        """Vertices entered below one that a lane had entered by itself."""
        total = 0
        for lane in range(self.width):
            mask = self._frames(leader, lane)
            by_itself = mask == np.uint64(1 << lane)
            up = parents[lane][parents[lane] >= 0]
            total += int(np.count_nonzero(by_itself[up]))
        return total


def counted(first: int, width: int, single: bool):
    """(packed) to one row of steps."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = [x.as_py() for batch in batches for x in batch.column("packed")]
        if not rows:
            return
        gc.disable()  # the walks hold no cycles, but as many small objects as vertices
        try:
            s = LaneWalks(rows, width).run()
        finally:
            gc.enable()
        s.alone *= single
        yield s.batch(first)

    return run
