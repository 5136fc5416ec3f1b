"""Degrees, their distribution, and density of every snapshot."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from snaplane.plans.lanegraph import LaneGraph, Lineup
from snaplane.plans.results import over_cohorts, to_long


def lanes(graph: LaneGraph, kind: str = "out") -> DataFrame:
    rows = {"out": graph.edges, "in": graph.flipped(), "both": graph.both_ways()}[kind]
    counts = rows.groupBy(F.col("src").alias("v")).agg(*[F.count_if(graph.on(i)).alias(f"d{i}") for i in range(graph.width)])
    return to_long(graph.vertices.join(counts, "v", "left").fillna(0), graph, "d", "degree")


def run(lineup: Lineup, kind: str = "out", width: int = 64) -> DataFrame:
    """(snap, v, degree) of alive vertices."""
    return over_cohorts(lineup, lambda g: lanes(g, kind), width)


def distribution(lineup: Lineup, kind: str = "out", width: int = 64) -> DataFrame:
    return run(lineup, kind, width).groupBy("snap", "degree").agg(F.count(F.lit(1)).alias("vertices"))


def density(lineup: Lineup, width: int = 64) -> DataFrame:
    """(snap, n_v, n_e, density): density over ordered pairs for directed graphs, else unordered ones."""

    def one(g: LaneGraph) -> DataFrame:
        def sizes(rows: DataFrame, name: str) -> DataFrame:
            cells = F.array(*[F.struct(F.lit(g.first + i).alias("snap"), F.count_if(g.on(i)).alias(name)) for i in range(g.width)])
            return rows.agg(cells.alias("c")).select(F.explode("c").alias("c")).select("c.*")

        both = sizes(g.vertices, "n_v").join(sizes(g.edges, "n_e"), "snap")
        pairs = F.col("n_v") * (F.col("n_v") - 1) / (1 if g.directed else 2)
        return both.withColumn("density", F.when(F.col("n_v") > 1, F.col("n_e") / pairs))

    return over_cohorts(lineup, one, width)
