"""One-hop visits, and finding a start vertex before a search."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from snaplane.functions import lanes
from snaplane.operators import bfs
from snaplane.plans.lanegraph import LaneGraph, Lineup
from snaplane.plans.results import over_cohorts


def visit_lanes(graph: LaneGraph, start: int) -> DataFrame:
    """(v, mask): the start and its neighbours, each with the lanes that visit it."""
    out = graph.masked(graph.edges).where(F.col("src") == start).select(F.col("dst").alias("v"), "mask")
    own = graph.masked(graph.vertices).where(F.col("v") == start).select("v", "mask")
    return out.unionByName(own).groupBy("v").agg(F.bit_or("mask").alias("mask")).where("mask <> 0")


def visit(lineup: Lineup, start: int, width: int = 64) -> DataFrame:
    """(snap, v)."""
    return over_cohorts(lineup, lambda g: lanes.explode_lanes(visit_lanes(g, start), "mask", g.width, "snap", g.first).select("snap", "v"), width)


def find_then_bfs(lineup: Lineup, candidates: DataFrame, best: Column, hops: int | None = None, width: int = 64) -> DataFrame:
    """Search from the vertex of ``candidates`` (with column v) that comes first by ``best``."""
    start = candidates.orderBy(best, "v").limit(1).select(F.col("v").alias("source"))
    return bfs.run(lineup, start, hops, "push", width)
