"""Strongly connected components of all lanes in one depth-first numbering.

Lanes that stand at the same vertex take every step together: they read its neighbours once,
and those that have not seen a neighbour yet go down into it while the others wait. A group
that shrinks to one lane goes on by itself in plain numbers, without lane vectors.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa

from snaplane.kernels.dfs import lane_list


@dataclass
class Steps:
    """Vertices entered and edges read: once per group of lanes, and once per lane."""

    entered: int = 0
    entered_lanes: int = 0
    read: int = 0
    read_lanes: int = 0
    alone: int = 0

    def mean_lanes(self) -> float:
        """Lanes that shared a step, on average."""
        return (self.entered_lanes + self.read_lanes) / max(1, self.entered + self.read)

    def batch(self, first: int) -> pa.RecordBatch:
        """One row for a cohort from ``first``."""
        counts = ("entered", "entered_lanes", "read", "read_lanes", "alone")
        columns = [pa.array([first], pa.int32()), *(pa.array([getattr(self, c)], pa.int64()) for c in counts), pa.array([self.mean_lanes()])]
        return pa.RecordBatch.from_arrays(columns, names=["first", *counts, "mean_lanes"])


class Lockstep:
    def __init__(self, src: np.ndarray, dst: np.ndarray, mask: np.ndarray, width: int, single: bool = True):
        self.ids, both = np.unique(np.concatenate([src, dst]), return_inverse=True)
        n, m = len(self.ids), len(src)
        order = np.lexsort((both[m:], both[:m]))
        mask = mask.view(np.uint64)
        self.heads, self.owners = memoryview(both[m:][order].astype(np.int32)), memoryview(mask[order])
        self.first = np.searchsorted(both[:m][order], np.arange(n + 1)).tolist()
        alive = np.zeros(n, np.uint64)
        for ends in (both[:m], both[m:]):
            np.bitwise_or.at(alive, ends, mask)
        self.alive = alive.tolist()
        self.width, self.single, self.steps = width, single, Steps()
        self.number = np.full((n, width), -1, np.int32)
        self.low = np.zeros((n, width), np.int32)
        self.label = np.full((n, width), -1, np.int64)
        self.seen, self.held = [0] * n, [0] * n
        self.clock = np.zeros(width, np.int32)
        self.stacks: list[list[int]] = [[] for _ in range(width)]
        self._lanes: dict[int, np.ndarray] = {}

    def lanes(self, mask: int) -> np.ndarray:
        found = self._lanes.get(mask)
        if found is None:
            found = self._lanes[mask] = np.array(lane_list(mask), np.int64)
        return found

    def run(self) -> np.ndarray:
        """Label, the smallest position of the component, per vertex and lane; -1 where not alive."""
        for root in range(len(self.ids)):
            fresh = self.alive[root] & ~self.seen[root]
            if fresh:
                self._walk(root, fresh)
        return self.label

    def _enter(self, v: int, mask: int) -> None:
        at = self.lanes(mask)
        self.number[v, at] = self.low[v, at] = self.clock[at]
        self.clock[at] += 1
        self.seen[v] |= mask
        self.held[v] |= mask
        for lane in at.tolist():
            self.stacks[lane].append(v)
        self.steps.entered += 1
        self.steps.entered_lanes += len(at)

    def _walk(self, root: int, mask: int) -> None:
        self._enter(root, mask)
        path = [[root, mask, self.first[root]]]
        while path:
            frame = path[-1]
            v, mine, at = frame
            if self.single and not mine & (mine - 1):
                self._alone(v, mine.bit_length() - 1, at)
                frame[2] = self.first[v + 1]
                self._leave(path)
                continue
            if at == self.first[v + 1]:
                self._leave(path)
                continue
            frame[2] = at + 1
            go = mine & self.owners[at]
            if not go:
                continue
            u = self.heads[at]
            self.steps.read += 1
            self.steps.read_lanes += go.bit_count()
            fresh = go & ~self.seen[u]
            back = go & self.held[u] & ~fresh
            if back:
                on = self.lanes(back)
                self.low[v, on] = np.minimum(self.low[v, on], self.number[u, on])
            if fresh:
                self._enter(u, fresh)
                path.append([u, fresh, self.first[u]])

    def _leave(self, path: list[list[int]]) -> None:
        v, mine, _ = path.pop()
        at = self.lanes(mine)
        if path:
            up = path[-1][0]
            self.low[up, at] = np.minimum(self.low[up, at], self.low[v, at])
        for lane in at[self.low[v, at] == self.number[v, at]].tolist():
            self._settle(v, lane)

    def _settle(self, v: int, lane: int) -> None:
        stack, members = self.stacks[lane], []
        while True:
            u = stack.pop()
            members.append(u)
            self.held[u] &= ~(1 << lane)
            if u == v:
                break
        self.label[members if len(members) > 1 else v, lane] = min(members)

    def _alone(self, root: int, lane: int, at: int) -> None:
        """The rest of what one lane has below ``root``, by the ordinary algorithm."""
        bit, number, low = 1 << lane, memoryview(self.number[:, lane]), memoryview(self.low[:, lane])
        first, owners, heads, seen, held, stack = self.first, self.owners, self.heads, self.seen, self.held, self.stacks[lane]
        began = clock = int(self.clock[lane])
        path: list[tuple[int, int]] = []
        v, end, read = root, first[root + 1], 0
        while True:
            if at < end:
                edge, at = at, at + 1
                if not owners[edge] & bit:
                    continue
                u = heads[edge]
                read += 1
                if not seen[u] & bit:
                    number[u] = low[u] = clock
                    clock += 1
                    seen[u] |= bit
                    held[u] |= bit
                    stack.append(u)
                    path.append((v, at))
                    v, at, end = u, first[u], first[u + 1]
                elif held[u] & bit and number[u] < low[v]:
                    low[v] = number[u]
                continue
            if not path:  # the root itself is left by the caller
                break
            least, settled = low[v], low[v] == number[v]
            if settled:
                self._settle(v, lane)
            v, at = path.pop()
            end = first[v + 1]
            if least < low[v]:
                low[v] = least
        self.clock[lane] = clock
        self.steps.read += read
        self.steps.read_lanes += read
        self.steps.entered += clock - began
        self.steps.entered_lanes += clock - began
        self.steps.alone += clock - began
