"""Evolving graphs: edges with life spans, and the graph at one point of time."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from snaplane.schema import require_columns


@dataclass(frozen=True)
class TemporalGraph:
    """Edges (src, dst, t_add, t_del) in microseconds; without deletes an edge has one row and t_del is null."""

    edges: DataFrame
    directed: bool = True
    spans: bool = False
    timed: bool = True

    def both_ways(self) -> DataFrame:
        """Edges in both directions."""
        flipped = self.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), *[c for c in self.edges.columns if c not in ("src", "dst")])
        return self.edges.unionByName(flipped)


def micros(column: Column) -> Column:
    """Microseconds since the epoch of a time with or without zone (read as UTC)."""
    return F.unix_micros(column.cast("timestamp"))


def temporal_graph(df: DataFrame, src: str = "src", dst: str = "dst", t_add: str | None = "t_add", t_del: str | None = None, directed: bool = True, loops: bool = False) -> TemporalGraph:
    """Canonical edges: parallel edges become one with the earliest time (or keep their spans), loops go.

    Undirected edges are stored once, smaller id first. Without ``t_add`` the graph is not timed.
    """
    require_columns(df, src, dst)
    a, b = F.col(src).cast("long"), F.col(dst).cast("long")
    add = micros(F.col(t_add)) if t_add else F.lit(None).cast("long")
    gone = micros(F.col(t_del)) if t_del else F.lit(None).cast("long")
    rows = df.select(a.alias("src") if directed else F.least(a, b).alias("src"), b.alias("dst") if directed else F.greatest(a, b).alias("dst"), add.alias("t_add"), gone.alias("t_del"))
    rows = rows.where("src is not null and dst is not null")
    if not loops:
        rows = rows.where("src <> dst")
    if t_del:
        edges = rows.where("t_add < t_del or t_del is null").distinct()
    else:
        edges = rows.groupBy("src", "dst").agg(F.min("t_add").alias("t_add")).withColumn("t_del", F.lit(None).cast("long"))
    return TemporalGraph(edges, directed, bool(t_del), t_add is not None)


def snapshot_at(graph: TemporalGraph, at: int) -> tuple[DataFrame, DataFrame]:
    """Vertices and edges alive at a time in microseconds; the filter reaches the scan."""
    alive = graph.edges.where((F.col("t_add") <= at) & (F.col("t_del").isNull() | (F.col("t_del") > at))).select("src", "dst").distinct()
    vertices = alive.select(F.explode(F.array("src", "dst")).alias("v")).distinct()
    return vertices, alive
