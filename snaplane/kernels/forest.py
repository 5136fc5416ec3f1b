"""Connected parts of edges that come in batches: what is held is one row a vertex."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

#: Edges taken in together.
HELD = 1 << 20


def stars(src: np.ndarray, dst: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Vertices, and the smallest vertex of the connected part of each."""
    ids, both = np.unique(np.concatenate([src, dst]), return_inverse=True)
    a, b = both[: len(src)], both[len(src) :]
    root = np.arange(len(ids))
    while len(a):
        np.minimum.at(root, np.maximum(a, b), np.minimum(a, b))
        while ((up := root[root]) != root).any():
            root = up
        a, b = root[a], root[b]
        apart = a != b
        a, b = a[apart], b[apart]
    return ids, ids[root] if len(ids) else ids


def contract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(src, dst) to (src, dst): each vertex once, with the smallest of its connected part among the rows of the task."""
    held, n, known = [], 0, (np.zeros(0, np.int64),) * 2
    for batch in batches:
        held.append(tuple(batch.column(c).to_numpy() for c in ("src", "dst")))
        n += batch.num_rows
        if n >= HELD:
            known = stars(*(np.concatenate(x) for x in zip(known, *held, strict=True)))
            held, n = [], 0
    src, dst = stars(*(np.concatenate(x) for x in zip(known, *held, strict=True)))
    for at in range(0, len(src), HELD):
        yield pa.RecordBatch.from_arrays([pa.array(src[at : at + HELD]), pa.array(dst[at : at + HELD])], names=["src", "dst"])
