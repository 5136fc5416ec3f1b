"""Shortest paths and betweenness over lanes, by sharing frontier rows between lanes."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from snaplane.plans.lanegraph import LaneGraph, Lineup
from snaplane.plans.results import over_cohorts, to_long
from snaplane.session import Scratch


def sssp_lanes(graph: LaneGraph, source: int, weights: DataFrame) -> DataFrame:
    """(v, born|mask, x0..): least path weight from ``source`` per lane; ``weights``: (src, dst, w >= 0), alike in all lanes.

    Rounds relax all edges of vertices that changed until no lane changes.
    """
    w, key = range(graph.width), graph.encoding
    work = Scratch(graph.edges.sparkSession, "sssp")
    edges = work.save(graph.edges.join(weights, ["src", "dst"]).select("src", "dst", key, "w"), "edges")
    start = [F.when((F.col("v") == source) & graph.on(i), F.lit(0.0)).alias(f"x{i}") for i in w]
    state = work.save(graph.vertices.select("v", key, *start, (F.col("v") == source).alias("fresh")), "state-0")
    for r in range(1, 10_000):
        front = state.where("fresh").select(F.col("v").alias("src"), *[f"x{i}" for i in w])
        best = edges.join(front, "src").groupBy(F.col("dst").alias("v")).agg(*[F.min(F.when(graph.on(i), F.col(f"x{i}") + F.col("w"))).alias(f"m{i}") for i in w])
        joined = state.drop("fresh").join(best, "v", "left")
        better = reduce(lambda a, b: a | b, [F.coalesce(F.col(f"m{i}") < F.coalesce(f"x{i}", F.lit(float("inf"))), F.lit(False)) for i in w])
        state = work.save(joined.select("v", key, *[F.least(f"x{i}", f"m{i}").alias(f"x{i}") for i in w], better.alias("fresh")), f"state-{r}")
        work.free(f"state-{r - 1}")
        if not state.where("fresh").take(1):
            break
    return state


def sssp(lineup: Lineup, source: int, weights: DataFrame, width: int = 64) -> DataFrame:
    """(snap, v, dist) of reached vertices."""
    return over_cohorts(lineup, lambda g: to_long(sssp_lanes(g, source, weights), g, "x", "dist").where("dist is not null"), width)


def betweenness_lanes(graph: LaneGraph, sources: DataFrame) -> DataFrame:
    """(v, born|mask, b0..): dependency sums of shortest paths from ``sources``.

    Forward, path counts per lane go level by level; backward, dependencies return along the
    same edges. One row per (source, vertex, level) carries all lanes.
    """
    w, key = range(graph.width), graph.encoding
    work = Scratch(graph.edges.sparkSession, "betweenness")
    edges = work.save(graph.edges.select("src", "dst", key), "edges")
    level = sources.join(graph.vertices, sources["source"] == graph.vertices["v"]).select("source", "v", *[F.when(graph.on(i), F.lit(1.0)).alias(f"s{i}") for i in w])
    level = work.save(level, "level-0")
    seen = work.save(level.select("source", "v", *[F.col(f"s{i}").isNotNull().alias(f"k{i}") for i in w]), "seen-0")
    levels = [level]
    while True:
        n = len(levels)
        sent = levels[-1].select("source", F.col("v").alias("src"), *[f"s{i}" for i in w]).join(edges, "src")
        got = sent.groupBy("source", F.col("dst").alias("v")).agg(*[F.sum(F.when(graph.on(i), F.col(f"s{i}"))).alias(f"s{i}") for i in w])
        fresh = got.join(seen, ["source", "v"], "left").select("source", "v", *[F.when(~F.coalesce(f"k{i}", F.lit(False)), F.col(f"s{i}")).alias(f"s{i}") for i in w])
        fresh = work.save(fresh.where(reduce(lambda a, b: a | b, [F.col(f"s{i}").isNotNull() for i in w])), f"level-{n}")
        if not fresh.take(1):
            break
        marks = seen.unionByName(fresh.select("source", "v", *[F.col(f"s{i}").isNotNull().alias(f"k{i}") for i in w]))
        seen = work.save(marks.groupBy("source", "v").agg(*[F.max(f"k{i}").alias(f"k{i}") for i in w]), f"seen-{n}")
        levels.append(fresh)
    later = None
    parts = []
    for n in range(len(levels) - 1, 0, -1):
        here = levels[n]
        if later is None:
            told = here.select("source", "v", *[f"s{i}" for i in w], *[F.when(F.col(f"s{i}").isNotNull(), F.lit(0.0)).alias(f"d{i}") for i in w])
        else:
            told = here.join(later, ["source", "v"], "left").select("source", "v", *[f"s{i}" for i in w], *[F.when(F.col(f"s{i}").isNotNull(), F.coalesce(f"d{i}", F.lit(0.0))).alias(f"d{i}") for i in w])
        told = work.save(told, f"told-{n}")
        parts.append(told.select("v", *[F.coalesce(f"d{i}", F.lit(0.0)).alias(f"d{i}") for i in w]))
        up = told.select("source", F.col("v").alias("dst"), *[((1 + F.col(f"d{i}")) / F.col(f"s{i}")).alias(f"q{i}") for i in w]).join(edges, "dst")
        back = up.groupBy("source", F.col("src").alias("v")).agg(*[F.sum(F.when(graph.on(i), F.col(f"q{i}"))).alias(f"q{i}") for i in w])
        later = back.join(levels[n - 1], ["source", "v"]).select("source", "v", *[(F.col(f"q{i}") * F.col(f"s{i}")).alias(f"d{i}") for i in w])
    if not parts:
        return graph.vertices.select("v", key, *[F.lit(0.0).alias(f"b{i}") for i in w])
    sums = reduce(DataFrame.unionByName, parts).groupBy("v").agg(*[F.sum(f"d{i}").alias(f"b{i}") for i in w])
    return graph.vertices.join(sums, "v", "left").fillna(0.0, [f"b{i}" for i in w])


def betweenness(lineup: Lineup, sources: DataFrame, width: int = 64) -> DataFrame:
    """(snap, v, betweenness) summed over the given sources."""
    return over_cohorts(lineup, lambda g: to_long(betweenness_lanes(g, sources), g, "b", "betweenness"), width)
