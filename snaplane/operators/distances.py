"""Sums of distances from many sources, by searches whose states are sets of sources.

A task holds all edges (packed for the way there) and a share of the sources, 64 to a word. Graphs
of more than SET_EDGES edges need the search by joins, ``bfs.levels``.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from snaplane.kernels.wide_search import WideSearch

SET_EDGES = 10_000_000
#: Sources of one task at least, and tasks at most; a task takes more than one block of sources where there are many.
TASK_SOURCES, TASKS = 256, 64
SUMS = "snap int, v long, sum_dist long, reached long, inverse double, furthest int"


def _pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """One row a batch and snapshot: its edges, compressed."""
    for batch in batches:
        snap, src, dst, mask = (batch.column(c).to_numpy() for c in ("snap", "src", "dst", "mask"))
        kept = [(s, zlib.compress(np.stack([src[snap == s], dst[snap == s], mask[snap == s]]).tobytes(), 1)) for s in np.unique(snap).tolist()]
        yield pa.RecordBatch.from_arrays([pa.array([s for s, _ in kept], pa.int32()), pa.array([b for _, b in kept], pa.binary())], names=["snap", "packed"])


def _search(width: int):
    def run(key: tuple, table: pa.Table) -> pa.Table:
        first = key[0].as_py()
        packed = [np.frombuffer(zlib.decompress(b.as_py()), np.int64).reshape(3, -1) for chunk in table.column("packed").chunks for b in chunk if b.is_valid]
        sources = table.column("source").drop_null().to_numpy()
        src, dst, mask = np.concatenate(packed, axis=1) if packed else np.zeros((3, 0), np.int64)
        del packed
        parts = list(WideSearch(src, dst, mask.view(np.uint64), width).run(sources))
        lane, *rest = (np.concatenate([p[k] for p in parts]) for k in range(6)) if parts else [np.zeros(0)] * 6
        kinds = (pa.int64(), pa.int64(), pa.int64(), pa.float64(), pa.int32())
        return pa.Table.from_arrays([pa.array(lane + first, pa.int32()), *(pa.array(c, k) for c, k in zip(rest, kinds, strict=True))], names=["snap", "v", "sum_dist", "reached", "inverse", "furthest"])

    return run


def sums(edges: DataFrame, sources: DataFrame, width: int, n_sources: int) -> DataFrame:
    """(snap, src, dst, mask), lane 0 of a mask being snapshot ``snap``, to SUMS of every source in each lane that has it."""
    tasks = max(1, min(TASKS, -(-n_sources // TASK_SOURCES)))
    rows = edges.select(F.col("snap").cast("int").alias("snap"), "src", "dst", "mask").mapInArrow(_pack, "snap int, packed binary")
    each = F.explode(F.sequence(F.lit(0), F.lit(tasks - 1)))
    rows = rows.select("snap", each.alias("task"), F.lit(None).cast("long").alias("source"), "packed")
    share = F.pmod(F.xxhash64("source"), F.lit(tasks)).cast("int").alias("task")
    snaps = edges.select(F.col("snap").cast("int").alias("snap")).distinct()
    asked = snaps.crossJoin(sources.select(F.col("source").cast("long").alias("source")).distinct()).select("snap", share, "source", F.lit(None).cast("binary").alias("packed"))
    return rows.unionByName(asked).groupBy("snap", "task").applyInArrow(_search(width), SUMS)
