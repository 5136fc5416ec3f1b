"""Sum of a neighbour property per vertex, for all lanes of a cohort at once."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from snaplane.kernels.lane_fold import fold_lanes
from snaplane.plans.lanegraph import LaneGraph, Lineup
from snaplane.plans.results import over_cohorts, to_long


def _joined(graph: LaneGraph, prop: DataFrame, direction: str) -> DataFrame:
    edges = {"out": graph.edges, "in": graph.flipped(), "both": graph.both_ways()}[direction]
    return edges.join(prop.withColumnRenamed("v", "dst"), "dst")


def wide(graph: LaneGraph, prop: DataFrame, direction: str = "out") -> DataFrame:
    """``prop``: (v, p), equal in all lanes and so kept once. One column per lane; a lane adds what it owns."""
    sums = [F.sum(F.when(graph.on(i), F.col("p"))).alias(f"s{i}") for i in range(graph.width)]
    folded = _joined(graph, prop, direction).groupBy(F.col("src").alias("v")).agg(*sums)
    zero = {f"s{i}": 0.0 for i in range(graph.width)}
    return to_long(graph.vertices.join(folded, "v", "left").fillna(zero), graph, "s", "value")


def packed(graph: LaneGraph, prop: DataFrame, direction: str = "out") -> DataFrame:
    """Lane vectors folded by an Arrow kernel; for cohorts of more than 64 lanes of growth-only graphs."""
    rows = _joined(graph, prop, direction).select(F.col("src").alias("v"), F.greatest(F.col("born") - graph.first, F.lit(0)).alias("born"), F.col("p").cast("double").alias("p"))
    folded = fold_lanes(rows, graph.width)
    alive = graph.vertices.select("v", F.explode(F.sequence(F.greatest(F.col("born"), F.lit(graph.first)), F.lit(graph.first + graph.width - 1))).alias("snap"))
    values = folded.select("v", F.posexplode("x").alias("i", "value")).select((F.col("i") + graph.first).alias("snap"), "v", "value")
    return alive.join(values, ["snap", "v"], "left").fillna(0.0, ["value"])


def run(lineup: Lineup, prop: DataFrame, direction: str = "out", width: int = 16, layout: str = "wide") -> DataFrame:
    """(snap, v, value). Alive vertices without owned edges have 0."""
    body = wide if layout == "wide" else packed
    return over_cohorts(lineup, lambda g: body(g, prop, direction), width)
