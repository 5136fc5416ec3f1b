"""PageRank of some lanes inside one task that holds all edges: rank vectors stay in memory from round to round."""

from __future__ import annotations

import numpy as np
import pyarrow as pa

from snaplane.kernels.held_edges import unpack

#: Edges added up in one step.
STEP = 1 << 18


class HeldRanks:
    """Edges by target and by which of the lanes hold them, one number an edge while they are sorted."""

    def __init__(self, packed: list[bytes], lanes: list[int], by: str):
        """``lanes``: snapshots where edges have a born, bits where they have a mask."""
        self.ids, values, m = np.zeros(0, np.int64), np.zeros(0, np.int64), 0
        for held in range(0, len(packed), 16):
            parts = [unpack(x) for x in packed[held : held + 16]]
            self.ids = np.unique(np.concatenate([self.ids, *(x for p in parts for x in p[:2])]))
            values = np.unique(np.concatenate([values, *(p[2] for p in parts)]))
            m += sum(len(p[0]) for p in parts)
        n, lane = len(self.ids), np.array(lanes, np.int64)
        on = values[:, None] <= lane if by == "born" else values[:, None] >> lane & 1 == 1
        self.kinds, kind = np.unique(on, axis=0, return_inverse=True)
        kind = kind.reshape(-1)
        ends, low = max(1, int(n).bit_length()), max(1, int(len(self.kinds)).bit_length())
        if low + 2 * ends > 63:
            raise ValueError("too many vertices for one task")
        keys, at = np.empty(m, np.int64), 0
        self.out = np.zeros((n, len(self.kinds)), np.int32)  # edges from each vertex by kind
        for x in packed:
            src, dst, value = unpack(x)
            src, k = np.searchsorted(self.ids, src), kind[np.searchsorted(values, value)]
            keys[at : at + len(src)] = ((np.searchsorted(self.ids, dst) << low | k) << ends) | src
            some, count = np.unique(src * len(self.kinds) + k, return_counts=True)
            self.out.reshape(-1)[some] += count.astype(np.int32)
            at += len(src)
        keys.sort()
        self.src, first = np.empty(m, np.int32), []
        for at in range(0, m, STEP):
            part = keys[at : at + STEP]
            self.src[at : at + STEP] = part & ((1 << ends) - 1)
            run = part >> ends
            before = keys[at - 1] >> ends if at else -1
            starts = np.flatnonzero(np.append(run[0] != before, run[1:] != run[:-1]))
            first.append(np.stack([at + starts, run[starts]]))
        del keys
        starts, run = np.concatenate(first, axis=1) if first else np.zeros((2, 0), np.int64)
        self.size = np.diff(np.append(starts, m)).astype(np.int32)
        self.dst, self.kind = (run >> low).astype(np.int32), (run & ((1 << low) - 1)).astype(np.int32)

    def run(self, lane: int, iters: int, damping: float, spread: bool, tol: float | None) -> tuple[np.ndarray, np.ndarray]:
        """Positions of the vertices alive in one lane, and their ranks."""
        n, on = len(self.ids), self.kinds[:, lane]
        size = self.size * on[self.kind]
        src = self.src[np.repeat(on[self.kind], self.size)]
        into = np.bincount(self.dst, size, n).astype(np.int64)
        got = np.flatnonzero(into)
        first = np.cumsum(into[got]) - into[got]
        degree = self.out @ on.astype(np.int64)
        alive = (degree > 0) | (into > 0)
        share = alive / max(1, int(alive.sum()))
        x = share.copy()
        for _ in range(iters):
            sent, new, at = np.divide(x, degree, out=np.zeros(n), where=degree > 0), np.zeros(n), 0
            while at < len(got):
                to = max(at + 1, int(np.searchsorted(first, first[at] + STEP)))
                a, b = int(first[at]), int(first[to]) if to < len(got) else len(src)
                new[got[at:to]] = damping * np.add.reduceat(sent[src[a:b]], first[at:to] - a)
                at = to
            new += share * (1 - damping + (damping * float(x[degree == 0].sum()) if spread else 0.0))
            change, x = np.abs(new - x).sum() if tol is not None else 0.0, new
            if tol is not None and change < tol:
                break
        v = np.flatnonzero(alive)
        return v, x[v]


def ranks(groups: list[list[int]], first: int, by: str, iters: int, damping: float, spread: bool, tol: float | None):
    """(task, packed) to (snap, v, rank) of the task's lanes."""

    def run(key: tuple, table: pa.Table) -> pa.Table:
        mine = groups[key[0].as_py()]
        work = HeldRanks([x.as_py() for x in table.column("packed")], [first + i for i in mine] if by == "born" else mine, by)
        found = [(first + i, *work.run(at, iters, damping, spread, tol)) for at, i in enumerate(mine)]
        snap, v, x = (np.concatenate(c) for c in zip(*[(np.full(len(v), s, np.int32), v, x) for s, v, x in found], strict=True))
        return pa.table({"snap": snap, "v": work.ids[v], "rank": x})

    return run
