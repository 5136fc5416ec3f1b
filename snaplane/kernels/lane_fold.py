"""Sums of lane vectors in Arrow tasks."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def _fold(width: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        open_key, open_row = None, np.zeros(width)
        schema = pa.schema([("v", pa.int64()), ("x", pa.list_(pa.float64()))])

        def emit(keys: list[int], rows: np.ndarray) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(keys, pa.int64()), pa.array(list(np.cumsum(rows, axis=1)), pa.list_(pa.float64()))], schema=schema)

        for batch in batches:
            v, born, p = (batch.column(k).to_numpy() for k in ("v", "born", "p"))
            if not len(v):
                continue
            keys, inverse = np.unique(v, return_inverse=True)
            sums = np.bincount(inverse * width + born, p, len(keys) * width).reshape(-1, width)
            if open_key == keys[0]:
                sums[0] += open_row
            elif open_key is not None:
                yield emit([open_key], open_row[None])
            open_key, open_row = int(keys[-1]), sums[-1].copy()  # may go on in the next batch
            if len(keys) > 1:
                yield emit(keys[:-1].tolist(), sums[:-1])
        if open_key is not None:
            yield emit([open_key], open_row[None])

    return run


def fold_lanes(rows: DataFrame, width: int) -> DataFrame:
    """(v, born, p) to (v, x): element i of x adds p of all rows of v born by lane i.

    Rows are first added up per (v, born) on the JVM; sorted partitions then hold each v together.
    """
    partial = rows.groupBy("v", "born").agg(F.sum("p").alias("p")).where(F.col("born") < width)
    return partial.repartition("v").sortWithinPartitions("v").mapInArrow(_fold(width), "v long, x array<double>")


def _vectors(column: pa.Array, width: int) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).reshape(-1, width)


def _sum_vectors(width: int, by: str | None, first: int, held_rows: int = 1 << 16):
    """Add up vectors of equal v. With ``by`` the lanes an edge is not in, by its born or mask, count as zero."""

    def owned(batch: pa.RecordBatch) -> np.ndarray:
        x = _vectors(batch.column("x"), width)
        if by == "born":
            return np.where(np.arange(width) >= batch.column("born").to_numpy()[:, None] - first, x, 0.0)
        if by == "mask":
            return np.where(batch.column("mask").to_numpy()[:, None] >> np.arange(width) & 1, x, 0.0)
        return x

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, sums = np.zeros(0, np.int64), np.zeros((0, width))
        for batch in batches:
            if not batch.num_rows:
                continue
            v = np.concatenate([keys, batch.column("v").to_numpy()])
            x = np.concatenate([sums, owned(batch)])
            order = np.argsort(v, kind="stable")
            v = v[order]
            start = np.flatnonzero(np.append(True, v[1:] != v[:-1]))
            keys, sums = v[start], np.add.reduceat(x[order], start, axis=0)
            if len(keys) > held_rows:
                yield rows_of(keys[:-1], sums[:-1])
                keys, sums = keys[-1:], sums[-1:]  # in sorted input the last one may go on
        if len(keys):
            yield rows_of(keys, sums)

    def rows_of(keys: np.ndarray, sums: np.ndarray) -> pa.RecordBatch:
        offsets = pa.array(np.arange(len(keys) + 1, dtype=np.int32) * width)
        return pa.RecordBatch.from_arrays([pa.array(keys), pa.ListArray.from_arrays(offsets, pa.array(sums.ravel()))], names=["v", "x"])

    return run


def sum_vectors(rows: DataFrame, width: int, by: str | None = None, first: int = 0) -> DataFrame:
    """(v, x[, born|mask]) to (v, x): lane vectors added up before the shuffle and once more after it, any number of lanes."""
    partial = rows.mapInArrow(_sum_vectors(width, by, first), "v long, x array<double>")
    return partial.repartition("v").sortWithinPartitions("v").mapInArrow(_sum_vectors(width, None, first), "v long, x array<double>")
