"""All snapshots side by side in one job: every edge is copied to each snapshot that holds it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from snaplane.operators.triangles import coloured_counts
from snaplane.plans.lanegraph import Lineup
from snaplane.session import Scratch


def _parts(lineup: Lineup, work: Scratch) -> tuple[DataFrame, DataFrame]:
    edges = work.save(lineup.long_edges(), "edges")
    return edges, edges.select("snap", F.explode(F.array("src", "dst")).alias("v")).distinct()


def neighbor_sum(lineup: Lineup, prop: DataFrame) -> DataFrame:
    edges, vertices = _parts(lineup, Scratch(lineup.edges.sparkSession, "keyed"))
    sums = edges.join(prop.withColumnRenamed("v", "dst"), "dst").groupBy("snap", F.col("src").alias("v")).agg(F.sum("p").alias("value"))
    return vertices.join(sums, ["snap", "v"], "left").fillna(0.0, ["value"])


def pagerank(lineup: Lineup, iters: int = 20, damping: float = 0.85, keep_every: int = 1) -> DataFrame:
    work = Scratch(lineup.edges.sparkSession, "keyed-pagerank")
    edges, vertices = _parts(lineup, work)
    degree = edges.groupBy("snap", F.col("src").alias("v")).agg(F.count(F.lit(1)).alias("d"))
    sizes = vertices.groupBy("snap").agg(F.count(F.lit(1)).alias("n"))
    state = work.save(vertices.join(degree, ["snap", "v"], "left").join(sizes, "snap").withColumn("rank", 1.0 / F.col("n")), "state-0")
    for r in range(1, iters + 1):
        sent = state.where("d > 0").select("snap", F.col("v").alias("src"), (F.col("rank") / F.col("d")).alias("c"))
        got = edges.join(sent, ["snap", "src"]).groupBy("snap", F.col("dst").alias("v")).agg(F.sum("c").alias("m"))
        state = state.join(got, ["snap", "v"], "left").select("snap", "v", "d", "n", ((1 - damping) / F.col("n") + damping * F.coalesce("m", F.lit(0.0))).alias("rank"))
        if r % keep_every == 0:
            state = work.save(state, f"state-{r}")
    return state.select("snap", "v", "rank")


def triangles(lineup: Lineup) -> DataFrame:
    """Each snapshot's pairs in tasks of their own, oriented by degree there."""
    pairs = lineup.long_edges().select("snap", F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).where("a <> b").distinct()
    counts = coloured_counts(pairs.withColumn("born", F.lit(0))).select("snap", F.col("n").alias("triangles"))
    every = lineup.edges.sparkSession.range(lineup.plan.n).select(F.col("id").cast("int").alias("snap"))
    return every.join(counts, "snap", "left").fillna(0, ["triangles"])


def bfs(lineup: Lineup, sources: DataFrame, hops: int | None = 4) -> DataFrame:
    """(snap, source, v, dist): one frontier row per snapshot, source and vertex."""
    work = Scratch(lineup.edges.sparkSession, "keyed-bfs")
    edges, vertices = _parts(lineup, work)
    front = seen = work.save(vertices.join(sources, F.col("v") == F.col("source")).select("snap", "source", "v", F.lit(0).alias("dist")), "0")
    hop = 0
    while hops is None or hop < hops:
        hop += 1
        new = front.select("snap", "source", F.col("v").alias("src")).join(edges, ["snap", "src"]).select("snap", "source", F.col("dst").alias("v")).distinct()
        front = work.save(new.join(seen.select("snap", "source", "v"), ["snap", "source", "v"], "left_anti").withColumn("dist", F.lit(hop)), str(hop))
        if not front.take(1):
            break
        seen = seen.unionByName(front)
    return seen


def closeness(lineup: Lineup) -> DataFrame:
    """Tasks of one snapshot's edges and a share of the sources; larger graphs by frontier rows."""
    from snaplane.operators.closeness import from_edges, summarise

    edges = Scratch(lineup.edges.sparkSession, "keyed-closeness").save(lineup.long_edges().withColumn("mask", F.lit(1).cast("long")), "edges")
    found = from_edges(edges, None, 1)
    if found is not None:
        return found
    every = lineup.edges.select(F.explode(F.array("src", "dst")).alias("source")).distinct()
    return summarise(bfs(lineup, every, None).select("snap", F.col("source").alias("s"), "dist"))
