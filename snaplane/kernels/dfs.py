"""Depth-limited depth-first search from one source, for all lanes of a cohort."""

from __future__ import annotations

from dataclasses import dataclass, field

from snaplane.kernels.lane_stack import LaneStack, PrivateStacks


@dataclass
class Search:
    """Visits (lane, vertex, ordinal, depth, parent), if they are kept, and what the search cost."""

    visits: list[tuple[int, int, int, int, int | None]] = field(default_factory=list)
    visited: int = 0
    bytes: int = 0
    pops: int = 0
    pop_lanes: int = 0
    reads: int = 0
    alone: int = 0


#: How often the search looks whether only one lane is left.
LOOK_EVERY = 64


def lane_list(mask: int) -> list[int]:
    out = []
    while mask:
        low = mask & -mask
        out.append(low.bit_length() - 1)
        mask ^= low
    return out


def search(near: dict[int, list[tuple[int, int]]], source: int, lanes: int, width: int, most_depth: int = 10, stack: str = "shared", single: bool = True, keep: bool = True) -> Search:
    """``near[v]``: (neighbour, lanes) by ascending neighbour. A vertex counts as visited when it is taken off. Without ``keep`` visits are only counted."""
    out = Search()
    if not (keep or single) and stack == "shared":
        return _counted(near, source, lanes, most_depth, out)
    held = LaneStack() if stack == "shared" else PrivateStacks(width)
    visited: dict[int, int] = {}
    ordinal = [0] * width
    if single and lanes and not lanes & (lanes - 1):
        return _plain(near, lanes, most_depth, out, [(source, 0, -1)], set(), 0, keep)
    held.push(source, 0, -1, lanes)
    while True:
        if single and stack == "shared" and out.pops % LOOK_EVERY == LOOK_EVERY - 1:
            left = 0
            for entry in held.entries:
                left |= entry[3]
            if left and not left & (left - 1):
                out.bytes = held.nbytes()
                seen = {v for v, owners in visited.items() if owners & left}
                return _plain(near, left, most_depth, out, [(v, depth, parent) for v, depth, parent, _ in held.entries], seen, ordinal[left.bit_length() - 1], keep)
        got = held.pop(lanes)
        if got is None:
            break
        out.pops += 1
        v, depth, parent, mine = got
        out.pop_lanes += mine.bit_count()
        new = mine & ~visited.get(v, 0)
        if not new:
            continue
        visited[v] = visited.get(v, 0) | new
        out.visited += new.bit_count()
        if keep:
            for lane in lane_list(new):
                out.visits.append((lane, v, ordinal[lane], depth, parent if parent >= 0 else None))
                ordinal[lane] += 1
        if depth < most_depth:
            edges = near.get(v, ())
            out.reads += len(edges)
            for u, owners in reversed(edges):
                go = owners & new & ~visited.get(u, 0)
                if go:
                    held.push(u, depth + 1, v, go)
    out.bytes = held.nbytes()
    return out


def _plain(near: dict[int, list[tuple[int, int]]], lanes: int, most_depth: int, out: Search, held: list[tuple[int, int, int]], seen: set[int], ordinal: int, keep: bool) -> Search:
    """The ordinary search, from where one lane is left."""
    lane = lanes.bit_length() - 1
    while held:
        v, depth, parent = held.pop()
        out.pops += 1
        out.pop_lanes += 1
        out.alone += 1
        if v in seen:
            continue
        seen.add(v)
        out.visited += 1
        if keep:
            out.visits.append((lane, v, ordinal, depth, parent if parent >= 0 else None))
            ordinal += 1
        if depth < most_depth:
            edges = near.get(v, ())
            out.reads += len(edges)
            held += [(u, depth + 1, v) for u, owners in reversed(edges) if owners & lanes and u not in seen]
        out.bytes = max(out.bytes, len(held) * PrivateStacks.ENTRY_BYTES)
    return out


def _counted(near: dict[int, list[tuple[int, int]]], source: int, lanes: int, most_depth: int, out: Search) -> Search:
    """The search with a shared stack, only counted. All entries are of the source's lanes, so the topmost is always next."""
    entries, visited, most = [(source, 0, -1, lanes)] if lanes else [], {}, 1
    get, take, put = visited.get, entries.pop, entries.append
    while entries:
        v, depth, _, mine = take()
        out.pops += 1
        out.pop_lanes += mine.bit_count()
        had = get(v, 0)
        new = mine & ~had
        if not new:
            continue
        visited[v] = had | new
        out.visited += new.bit_count()
        if depth < most_depth:
            edges = near.get(v, ())
            out.reads += len(edges)
            below, last = depth + 1, None
            for u, owners in reversed(edges):
                if (go := owners & new) and (go := go & ~get(u, 0)):
                    if u == last and not entries[-1][3] & go:  # of the same vertex, so of the same parent
                        go |= take()[3]
                    put((u, below, v, go))
                    last = u
            if len(entries) > most:
                most = len(entries)
    out.bytes = most * LaneStack.ENTRY_BYTES
    return out
