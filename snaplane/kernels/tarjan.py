"""Strongly connected components of one lane by depth-first numbering, without recursion."""

from __future__ import annotations

import numpy as np
import pyarrow as pa


def components(src: np.ndarray, dst: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Vertices and, for each, the smallest id of its component."""
    ids, both = np.unique(np.concatenate([src, dst]), return_inverse=True)
    n, m = len(ids), len(src)
    order = np.argsort(both[:m], kind="stable")
    heads = memoryview(both[m:][order].astype(np.int32))
    first = np.searchsorted(both[:m][order], np.arange(n + 1)).tolist()
    number, low, label = [-1] * n, [0] * n, [-1] * n
    stack: list[int] = []
    clock = 0
    for root in range(n):
        if number[root] >= 0:
            continue
        number[root] = low[root] = clock
        clock += 1
        stack.append(root)
        path = [(root, first[root])]
        while path:
            v, at = path.pop()
            if at < first[v + 1]:
                path.append((v, at + 1))
                u = heads[at]
                if number[u] < 0:
                    number[u] = low[u] = clock
                    clock += 1
                    stack.append(u)
                    path.append((u, first[u]))
                elif label[u] < 0:
                    low[v] = min(low[v], number[u])
                continue
            if path:
                low[path[-1][0]] = min(low[path[-1][0]], low[v])
            if low[v] == number[v]:
                members = []
                while True:
                    u = stack.pop()
                    members.append(u)
                    if u == v:
                        break
                least = min(members)
                for u in members:
                    label[u] = least
    return ids, ids[np.array(label, np.int64)] if n else ids


def tarjan_table(key: tuple, table: pa.Table) -> pa.Table:
    ids, labels = components(table.column("src").to_numpy(), table.column("dst").to_numpy())
    return pa.Table.from_arrays([pa.array([key[0].as_py()] * len(ids), pa.int32()), pa.array(ids), pa.array(labels)], names=["snap", "v", "component"])
