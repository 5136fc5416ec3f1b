"""Shapes of results: lane columns, long rows, packed arrays."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from snaplane.plans.lanegraph import LaneGraph, Lineup


def to_long(wide: DataFrame, graph: LaneGraph, prefix: str, value: str, keys: tuple[str, ...] = ("v",), alive: bool = True) -> DataFrame:
    """Lane columns prefix0.. to rows (snap, keys, value); with ``alive`` only where the row's born/mask owns the lane."""
    cells = [F.struct(F.lit(graph.first + i).alias("snap"), (graph.on(i) if alive else F.lit(True)).alias("ok"), F.col(f"{prefix}{i}").alias(value)) for i in range(graph.width)]
    return wide.select(*keys, F.explode(F.array(*cells)).alias("c")).where("c.ok").select("c.snap", *keys, f"c.{value}")


def to_wide(long: DataFrame, n: int, value: str, key: str = "v") -> DataFrame:
    """One column per snapshot."""
    return long.groupBy(key).pivot("snap", list(range(n))).agg(F.first(value))


def to_packed(long: DataFrame, value: str, key: str = "v") -> DataFrame:
    """Per key the arrays of snapshots and values, in order of snapshot."""
    rows = long.groupBy(key).agg(F.sort_array(F.collect_list(F.struct("snap", value))).alias("s"))
    return rows.select(key, F.col("s.snap").alias("snaps"), F.col(f"s.{value}").alias("vals"))


def over_cohorts(lineup: Lineup, algorithm: Callable[[LaneGraph], DataFrame], width: int = 64) -> DataFrame:
    """Run an algorithm cohort after cohort and unite its long results."""
    return reduce(DataFrame.unionByName, [algorithm(c) for c in lineup.each(width)])
