"""A graph prepared for one cohort of lanes."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from snaplane.functions import lanes
from snaplane.plans.snapshots import SnapshotPlan, cohorts, with_born, with_spans
from snaplane.plans.temporal import TemporalGraph
from snaplane.session import Scratch


@dataclass(frozen=True)
class LaneGraph:
    """Edges (src, dst, born) or (src, dst, mask), vertices (v, born) or (v, mask), of lanes first .. first+width-1."""

    edges: DataFrame
    vertices: DataFrame
    first: int
    width: int
    encoding: str
    directed: bool = True

    def on(self, lane: int, column: str | Column | None = None) -> Column:
        """Whether a row belongs to a lane of the cohort."""
        if self.encoding == "born":
            return (F.col("born") if column is None else _col(column)) <= self.first + lane
        return lanes.has(F.col("mask") if column is None else _col(column), lane)

    def masked(self, df: DataFrame) -> DataFrame:
        """Rows with a ``mask`` column in place of ``born``."""
        if self.encoding == "mask":
            return df
        return df.withColumn("mask", lanes.mask_from_born(F.col("born"), self.first, self.width)).drop("born")

    def both_ways(self) -> DataFrame:
        key = "born" if self.encoding == "born" else "mask"
        return self.edges.unionByName(self.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), key))

    def flipped(self) -> DataFrame:
        key = "born" if self.encoding == "born" else "mask"
        return self.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), key)


def _col(column: str | Column) -> Column:
    return F.col(column) if isinstance(column, str) else column


def vertex_masks(edges: DataFrame, encoding: str) -> DataFrame:
    """A vertex is alive where one of its edges is."""
    ends = edges.select(F.explode(F.array("src", "dst")).alias("v"), encoding)
    return ends.groupBy("v").agg(F.min("born").alias("born") if encoding == "born" else F.bit_or("mask").alias("mask"))


class Lineup:
    """An evolving graph with its plan: read and keyed once, then cut into cohorts."""

    def __init__(self, graph: TemporalGraph, plan: SnapshotPlan, keep: bool = True):
        self.graph, self.plan = graph, plan
        self.encoding = "mask" if graph.spans else "born"
        edges = with_spans(graph, plan) if graph.spans else with_born(graph, plan)
        self.work = Scratch(graph.edges.sparkSession, "lanes")
        self.edges = self.work.save(edges, "edges") if keep else edges

    def cohort(self, first: int = 0, width: int | None = None) -> LaneGraph:
        """Only edges that exist somewhere in the cohort are read."""
        width = self.plan.n - first if width is None else width
        if width > 64 and self.encoding == "mask":
            raise ValueError("graphs with deletes run in cohorts of up to 64 lanes")
        if self.encoding == "born":
            edges = self.edges.where(F.col("born") < first + width)
        else:
            live = self.edges.where((F.col("lo") < first + width) & (F.col("hi") > first))
            spans = live.select("src", "dst", lanes.mask_from_span(F.col("lo"), F.col("hi"), first, width).alias("mask"))
            edges = spans.groupBy("src", "dst").agg(F.bit_or("mask").alias("mask")).where("mask <> 0")
        return LaneGraph(edges, vertex_masks(edges, self.encoding), first, width, self.encoding, self.graph.directed)

    def each(self, width: int = 64) -> list[LaneGraph]:
        return [self.cohort(a, w) for a, w in cohorts(self.plan.n, width)]

    def single(self, snap: int) -> DataFrame:
        """(src, dst) of one snapshot, for baselines."""
        if self.encoding == "born":
            return self.edges.where(F.col("born") <= snap).select("src", "dst")
        return self.edges.where((F.col("lo") <= snap) & (F.col("hi") > snap)).select("src", "dst").distinct()

    def long_edges(self) -> DataFrame:
        """(snap, src, dst): every edge once per snapshot that holds it."""
        if self.encoding == "born":
            return self.edges.select(F.explode(F.sequence(F.col("born"), F.lit(self.plan.n - 1))).alias("snap"), "src", "dst")
        return self.edges.select(F.explode(F.sequence(F.col("lo"), F.col("hi") - 1)).alias("snap"), "src", "dst").distinct()
