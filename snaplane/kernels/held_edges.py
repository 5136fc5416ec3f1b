"""All edges of a graph inside one task: packed for the way there, then arrays of ends and small codes of lane sets."""

from __future__ import annotations

import zlib
from bisect import bisect_left
from collections.abc import Iterator

import numpy as np
import pyarrow as pa

#: Edges packed together.
PACKED = 1 << 18
FULL = (1 << 64) - 1


def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(src, dst, mask) to (packed): many edges to a row, by source and target, compressed."""

    def emit(held: list[np.ndarray]) -> pa.RecordBatch:
        rows = np.concatenate(held, axis=1)
        src, dst, mask = rows[:, np.lexsort((rows[1], rows[0]))]
        planes = np.concatenate([np.diff(src, prepend=0), dst, mask]).view(np.uint8).reshape(-1, 8).T.tobytes()
        return pa.RecordBatch.from_arrays([pa.array([zlib.compress(planes, 1)], pa.binary())], names=["packed"])

    held, n = [], 0
    for batch in batches:
        if batch.num_rows:
            held.append(np.stack([batch.column(c).to_numpy() for c in ("src", "dst", "mask")]))
            n += batch.num_rows
        if n >= PACKED:
            yield emit(held)
            held, n = [], 0
    if held:
        yield emit(held)


def unpack(packed: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    rows = np.ascontiguousarray(np.frombuffer(zlib.decompress(packed), np.uint8).reshape(8, -1).T).view(np.int64).reshape(3, -1)
    return np.cumsum(rows[0]), rows[1], rows[2]


class HeldEdges:
    """Up to ``n`` edges as they come: targets, codes into ``kinds`` (the lane sets there are), and where each run of a source starts."""

    def __init__(self, n: int):
        self.n, self.kinds, self._code = 0, [], {}
        self.dst, self.codes = np.zeros(n, np.int32), np.zeros(n, np.uint8)
        self.runs: list[np.ndarray] = []

    def add(self, src: np.ndarray, dst: np.ndarray, mask: np.ndarray) -> None:
        if not len(src):
            return
        if (src[1:] < src[:-1]).any():
            order = np.argsort(src, kind="stable")
            src, dst, mask = src[order], dst[order], mask[order]
        some, inverse = np.unique(mask, return_inverse=True)
        codes = np.array([self._code.setdefault(m & FULL, len(self._code)) for m in some.tolist()], np.int64)[inverse]
        self.kinds = list(self._code)
        if len(self.kinds) > 256 and self.codes.dtype == np.uint8:
            self.codes = self.codes.astype(np.uint32)
        if self.dst.dtype == np.int32 and (dst.min() < -(1 << 31) or dst.max() >= 1 << 31):
            self.dst = self.dst.astype(np.int64)
        at = slice(self.n, self.n + len(src))
        self.dst[at], self.codes[at] = dst, codes
        start = np.flatnonzero(np.append(True, src[1:] != src[:-1]))
        self.runs.append(np.stack([src[start], self.n + start, self.n + np.append(start[1:], len(src))]))
        self.n += len(src)


class Neighbours:
    """``get(v)``: (neighbour, lanes) by ascending neighbour, made from arrays when asked for."""

    def __init__(self, edges: HeldEdges):
        runs = np.concatenate(edges.runs, axis=1) if edges.runs else np.zeros((3, 0), np.int64)
        self.src, self.first, self.last = (memoryview(np.ascontiguousarray(x)) for x in runs[:, np.argsort(runs[0], kind="stable")])
        self.dst, self.codes, self.kinds = edges.dst, edges.codes, edges.kinds

    def get(self, v: int, default=()):
        at, out, kinds = bisect_left(self.src, v), [], self.kinds
        while at < len(self.src) and self.src[at] == v:
            a, b = self.first[at], self.last[at]
            out += zip(self.dst[a:b].tolist(), [kinds[c] for c in self.codes[a:b].tolist()], strict=True)
            at += 1
        out.sort()
        return out or default
