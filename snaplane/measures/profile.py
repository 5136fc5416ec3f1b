"""The table of graph properties."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from snaplane.operators.bfs import levels
from snaplane.operators.distances import SET_EDGES, sums
from snaplane.plans.lanegraph import LaneGraph, vertex_masks
from snaplane.plans.snapshots import hash_order
from snaplane.plans.temporal import TemporalGraph
from snaplane.session import Scratch


def graph_profile(graph: TemporalGraph, name: str, distances: int | None = 0) -> DataFrame:
    """(graph, vertices, edges, mean_degree, directed, temporal[, diameter, mean_distance]).

    ``distances``: None for exact distances, k for k sources in hashed order, 0 for none.
    """
    edges = graph.edges.select("src", "dst").distinct()
    vertices = edges.select(F.explode(F.array("src", "dst")).alias("v")).distinct()
    row = vertices.agg(F.count(F.lit(1)).alias("vertices")).join(edges.agg(F.count(F.lit(1)).alias("edges")), F.lit(True))
    out = row.select(F.lit(name).alias("graph"), "vertices", "edges", (F.col("edges") / F.col("vertices")).alias("mean_degree"), F.lit(graph.directed).alias("directed"), F.lit(graph.timed).alias("temporal"))
    if distances == 0:
        return out
    born = edges.withColumn("born", F.lit(0))
    if not graph.directed:
        born = born.unionByName(born.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "born"))
    lane = LaneGraph(born, vertex_masks(born, "born"), 0, 1, "born", graph.directed)
    sources = lane.vertices.select(F.col("v").alias("source"))
    if distances:
        sources = sources.orderBy(hash_order("profile", "source"), "source").limit(distances)
    kept = Scratch(edges.sparkSession, "profile").save(lane.masked(born).select(F.lit(0).alias("snap"), "src", "dst", "mask"), "edges")
    if kept.count() <= SET_EDGES:
        found = sums(kept, sources, 1, sources.count()).where("reached > 0").agg(F.max("furthest").alias("diameter"), (F.sum("sum_dist") / F.sum("reached")).alias("mean_distance"))
    else:
        found = levels(lane, sources, None, "push", "profile").where("hop > 0").agg(F.max("hop").alias("diameter"), F.avg("hop").alias("mean_distance"))
    return out.join(found, F.lit(True))
