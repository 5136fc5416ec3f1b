"""Stacks of vertices for many lanes: one shared stack with lane sets, or one stack per lane."""

from __future__ import annotations


class LaneStack:
    """Every entry holds a vertex once, with depth, parent, and the set of lanes it belongs to."""

    ENTRY_BYTES = 8 + 8 + 8 + 8

    def __init__(self) -> None:
        self.entries: list[list[int]] = []
        self.most = 0
        self.pushed = 0

    def push(self, v: int, depth: int, parent: int, lanes: int) -> None:
        """A like top entry that none of the lanes is in only gets the lanes added."""
        self.pushed += 1
        if self.entries:
            top = self.entries[-1]
            if top[0] == v and top[1] == depth and top[2] == parent and not top[3] & lanes:
                top[3] |= lanes
                return
        self.entries.append([v, depth, parent, lanes])
        self.most = max(self.most, len(self.entries))

    def pop(self, lanes: int) -> tuple[int, int, int, int] | None:
        """The topmost entry that any of the lanes owns, for those of them that own it."""
        for at in range(len(self.entries) - 1, -1, -1):
            entry = self.entries[at]
            mine = entry[3] & lanes
            if mine:
                entry[3] &= ~mine
                out = entry[0], entry[1], entry[2], mine
                if not entry[3]:
                    del self.entries[at]
                return out
        return None

    def size(self) -> int:
        return len(self.entries)

    def nbytes(self) -> int:
        return self.most * self.ENTRY_BYTES


class PrivateStacks:
    """The same interface over one ordinary stack per lane."""

    ENTRY_BYTES = 8 + 8 + 8

    def __init__(self, width: int) -> None:
        self.stacks: list[list[tuple[int, int, int]]] = [[] for _ in range(width)]
        self.most = 0
        self.now = 0

    def push(self, v: int, depth: int, parent: int, lanes: int) -> None:
        for lane, stack in enumerate(self.stacks):
            if lanes >> lane & 1:
                stack.append((v, depth, parent))
                self.now += 1
        self.most = max(self.most, self.now)

    def pop(self, lanes: int) -> tuple[int, int, int, int] | None:
        """The next entry of the lowest lane, for all lanes that have the same one on top."""
        first = next((lane for lane, s in enumerate(self.stacks) if lanes >> lane & 1 and s), None)
        if first is None:
            return None
        top, served = self.stacks[first][-1], 0
        for lane, stack in enumerate(self.stacks):
            if lanes >> lane & 1 and stack and stack[-1] == top:
                stack.pop()
                self.now -= 1
                served |= 1 << lane
        return *top, served

    def size(self) -> int:
        return self.now

    def nbytes(self) -> int:
        return self.most * self.ENTRY_BYTES


class LaneQueue:
    """Priority queue with one entry per (priority, value) and a lane set."""

    def __init__(self) -> None:
        import heapq

        self._heapq, self.heap, self.lanes = heapq, [], {}

    def push(self, priority: float, value: int, lanes: int) -> None:
        key = (priority, value)
        if key not in self.lanes:
            self._heapq.heappush(self.heap, key)
        self.lanes[key] = self.lanes.get(key, 0) | lanes

    def pop(self) -> tuple[float, int, int] | None:
        if not self.heap:
            return None
        key = self._heapq.heappop(self.heap)
        return *key, self.lanes.pop(key)


class LaneSet:
    """Set with one lane set per value."""

    def __init__(self) -> None:
        self.lanes: dict[int, int] = {}

    def add(self, value: int, lanes: int) -> int:
        """Lanes for which the value is new."""
        had = self.lanes.get(value, 0)
        self.lanes[value] = had | lanes
        return lanes & ~had

    def discard(self, value: int, lanes: int) -> None:
        left = self.lanes.get(value, 0) & ~lanes
        if left:
            self.lanes[value] = left
        else:
            self.lanes.pop(value, None)

    def __contains__(self, value: int) -> bool:
        return value in self.lanes
