"""Connected components of every lane by least labels; directions are ignored."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from snaplane.plans.lanegraph import LaneGraph, Lineup
from snaplane.plans.results import over_cohorts, to_long
from snaplane.session import Scratch


def lanes(graph: LaneGraph, steps: int = 2) -> DataFrame:
    """One label column per lane. A round passes labels along edges ``steps`` times, then to label's label."""
    work = Scratch(graph.edges.sparkSession, "components")
    w, key = range(graph.width), graph.encoding
    edges = work.save(graph.both_ways(), "edges")
    state = work.save(graph.vertices.select("v", key, *[F.when(graph.on(i), F.col("v")).alias(f"c{i}") for i in w]), "state-0")
    for r in range(1, 10_000):
        now = state
        for _ in range(steps):
            sent = edges.join(now.select(F.col("v").alias("src"), *[f"c{i}" for i in w]), "src")
            least = sent.groupBy(F.col("dst").alias("v")).agg(*[F.min(F.when(graph.on(i), F.col(f"c{i}"))).alias(f"m{i}") for i in w])
            now = now.join(least, "v", "left").select("v", key, *[F.least(f"c{i}", f"m{i}").alias(f"c{i}") for i in w])
        new = work.save(now, f"state-{r}")
        olds = state.select("v", *[F.col(f"c{i}").alias(f"o{i}") for i in w])
        moved = new.join(olds, "v").where(" or ".join(f"not (c{i} <=> o{i})" for i in w)).take(1)
        work.free(f"state-{r - 1}")
        state = new
        if not moved:
            break
    return to_long(state, graph, "c", "component")


def run(lineup: Lineup, width: int = 64) -> DataFrame:
    """(snap, v, component): the smallest id of the component."""
    return over_cohorts(lineup, lanes, width)
