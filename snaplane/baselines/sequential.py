"""One snapshot after another: the ordinary, time-unaware algorithms, run once for each snapshot."""

from __future__ import annotations

from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from snaplane.operators.triangles import coloured_counts
from snaplane.plans.lanegraph import LaneGraph, Lineup
from snaplane.session import Scratch


def ends(edges: DataFrame) -> DataFrame:
    return edges.select(F.explode(F.array("src", "dst")).alias("v")).distinct()


def neighbor_sum(edges: DataFrame, prop: DataFrame) -> DataFrame:
    sums = edges.join(prop.withColumnRenamed("v", "dst"), "dst").groupBy(F.col("src").alias("v")).agg(F.sum("p").alias("value"))
    return ends(edges).join(sums, "v", "left").fillna(0.0, ["value"])


def pagerank(edges: DataFrame, iters: int = 20, damping: float = 0.85, keep_every: int = 1) -> DataFrame:
    work = Scratch(edges.sparkSession, "single-pagerank")
    edges = work.save(edges, "edges")
    degree = edges.groupBy(F.col("src").alias("v")).agg(F.count(F.lit(1)).alias("d"))
    state = work.save(ends(edges).join(degree, "v", "left"), "vertices")
    n = max(1, state.count())
    state = state.withColumn("rank", F.lit(1.0 / n))
    for r in range(1, iters + 1):
        sent = state.where("d > 0").select(F.col("v").alias("src"), (F.col("rank") / F.col("d")).alias("c"))
        got = edges.join(sent, "src").groupBy(F.col("dst").alias("v")).agg(F.sum("c").alias("m"))
        state = state.join(got, "v", "left").select("v", "d", (F.lit((1 - damping) / n) + damping * F.coalesce("m", F.lit(0.0))).alias("rank"))
        if r % keep_every == 0:
            state = work.save(state, f"state-{r}")
    return state.select("v", "rank")


def triangles(edges: DataFrame) -> DataFrame:
    """Oriented from lower to higher degree, as the aligned count is."""
    pairs = edges.select(F.lit(0).alias("snap"), F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b"), F.lit(0).alias("born")).where("a <> b").distinct()
    return coloured_counts(pairs).agg(F.coalesce(F.sum("n"), F.lit(0)).cast("long").alias("triangles"))


def bfs(edges: DataFrame, sources: DataFrame, hops: int | None = 4) -> DataFrame:
    work = Scratch(edges.sparkSession, "single-bfs")
    edges = work.save(edges, "edges")
    front = seen = work.save(ends(edges).join(sources, F.col("v") == F.col("source")).select("source", "v", F.lit(0).alias("dist")), "0")
    hop = 0
    while hops is None or hop < hops:
        hop += 1
        new = front.select("source", F.col("v").alias("src")).join(edges, "src").select("source", F.col("dst").alias("v")).distinct().join(seen.select("source", "v"), ["source", "v"], "left_anti")
        front = work.save(new.withColumn("dist", F.lit(hop)), str(hop))
        if not front.take(1):
            break
        seen = seen.unionByName(front)
    return seen


def closeness(edges: DataFrame, sources: DataFrame | None = None) -> DataFrame:
    from snaplane.operators.closeness import from_edges, summarise

    edges = Scratch(edges.sparkSession, "single-closeness").save(edges.select("src", "dst"), "edges")
    found = from_edges(edges.select(F.lit(0).alias("snap"), "src", "dst", F.lit(1).cast("long").alias("mask")), sources, 1)
    if found is not None:
        return found.drop("snap")
    every = ends(edges).select(F.col("v").alias("source")) if sources is None else sources
    return summarise(bfs(edges, every, None).select(F.lit(0).alias("snap"), F.col("source").alias("s"), "dist")).drop("snap")


def run(lineup: Lineup, algorithm: Callable[[DataFrame], DataFrame], threads: int = 1) -> DataFrame:
    """``algorithm`` over (src, dst) of every snapshot; ``threads`` jobs at a time on disjoint slots."""

    def one(snap: int) -> DataFrame:
        return algorithm(lineup.single(snap)).withColumn("snap", F.lit(snap))

    if threads > 1:
        with ThreadPoolExecutor(threads) as pool:
            parts = list(pool.map(one, range(lineup.plan.n)))
    else:
        parts = [one(s) for s in range(lineup.plan.n)]
    return reduce(DataFrame.unionByName, parts)


def run_lanes(lineup: Lineup, algorithm: Callable[[LaneGraph], DataFrame]) -> DataFrame:
    """``algorithm`` over cohorts of one lane: searches and components by their ordinary, single-lane kernels."""
    return reduce(DataFrame.unionByName, [algorithm(lineup.cohort(s, 1)) for s in range(lineup.plan.n)])
