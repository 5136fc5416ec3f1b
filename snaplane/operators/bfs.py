"""Breadth-first search over lanes: one row per (source, vertex) carries the lanes that got there.

A level pushes from the frontier or pulls into what is unseen. The choice can be fixed, made
by every lane for itself (the level then runs once for each choice made), or made once for
the whole cohort from sums over its lanes.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from snaplane.functions import lanes
from snaplane.plans.lanegraph import LaneGraph, Lineup
from snaplane.plans.results import over_cohorts
from snaplane.plans.snapshots import hash_order
from snaplane.session import Scratch

#: Published practice of direction-optimising search: leave push when the frontier's edges exceed the unseen side's over ALPHA, return when the frontier is smaller than V over BETA.
ALPHA, BETA = 14, 24
#: That ALPHA counts on a pull that stops at the first hit; a join reads all in-edges, so here a pull pays only where less
#: is unseen than the frontier holds, and the state then has most pairs anyway.
JOIN_ALPHA = 1


def pick_sources(lineup: Lineup, k: int = 40, seed: str = "bfs") -> DataFrame:
    """The first k vertices with out-edges in a hashed order."""
    return lineup.edges.select(F.col("src").alias("source")).distinct().orderBy(hash_order(seed, "source"), "source").limit(k)


def _masked(graph: LaneGraph) -> tuple[DataFrame, DataFrame]:
    return graph.masked(graph.edges), graph.masked(graph.vertices)


def _push(state: DataFrame, edges: DataFrame, lanes_of: int) -> DataFrame:
    front = state.where("front <> 0").select("source", F.col("v").alias("src"), F.col("front").bitwiseAND(F.lit(lanes_of).cast("long")).alias("front")).where("front <> 0")
    return front.join(edges, "src").select("source", F.col("dst").alias("v"), F.col("front").bitwiseAND(F.col("mask")).alias("m")).where("m <> 0")


def _pull(state: DataFrame, edges: DataFrame, vertices: DataFrame, sources: DataFrame, lanes_of: int) -> DataFrame:
    """Unseen (source, vertex) pairs look along their in-edges for a frontier vertex."""
    pairs = vertices.withColumn("source", F.explode(F.array(*[F.lit(s) for s in _source_list(sources)])))
    unseen = pairs.join(state.select("source", "v", "seen"), ["source", "v"], "left")
    need = unseen.select("source", "v", lanes.minus(F.col("mask"), F.coalesce("seen", F.lit(0).cast("long"))).bitwiseAND(F.lit(lanes_of).cast("long")).alias("need")).where("need <> 0")
    front = state.where("front <> 0").select("source", F.col("v").alias("src"), "front")
    asked = need.join(edges.select("src", F.col("dst").alias("v"), "mask"), "v").join(front, ["source", "src"])
    return asked.select("source", "v", F.col("need").bitwiseAND(F.col("mask")).bitwiseAND(F.col("front")).alias("m")).where("m <> 0")


def _source_list(sources: DataFrame) -> list[int]:
    rows = [r[0] for r in sources.select("source").limit(MAX_PULL_SOURCES + 1).collect()]
    if len(rows) > MAX_PULL_SOURCES:
        raise ValueError("pulling lists unseen pairs of every source; search in blocks of sources")
    return rows


MAX_PULL_SOURCES = 4096


def statistics(state: DataFrame, degrees: DataFrame, graph: LaneGraph, totals: list[int], n_sources: int) -> dict[str, list[int]]:
    """Per lane: out-edges and size of the frontier, out-edges of the unseen side (all sources together)."""
    joined = state.join(degrees, "v", "left")
    w = range(graph.width)
    row = joined.agg(
        *[F.sum(F.when(lanes.has(F.col("front"), i), F.coalesce(F.col("d")[i], F.lit(0))).otherwise(0)).alias(f"f{i}") for i in w],
        *[F.count_if(lanes.has(F.col("front"), i)).alias(f"n{i}") for i in w],
        *[F.sum(F.when(lanes.has(F.col("seen"), i), F.coalesce(F.col("d")[i], F.lit(0))).otherwise(0)).alias(f"s{i}") for i in w],
    ).first()
    return {"front_edges": [row[f"f{i}"] or 0 for i in w], "front": [row[f"n{i}"] or 0 for i in w], "unseen_edges": [totals[i] * n_sources - (row[f"s{i}"] or 0) for i in w]}


def joint_statistics(state: DataFrame, degrees: DataFrame, total: int, n_sources: int) -> dict[str, int]:
    """The same for all lanes together, a vertex's out-edges in any lane counting for each: three sums for any width."""
    row = state.join(degrees, "v", "left").select("front", "seen", F.coalesce("d", F.lit(0)).alias("d"))
    row = row.agg(F.sum(F.bit_count("front") * F.col("d")).alias("f"), F.sum(F.bit_count("front")).alias("n"), F.sum(F.bit_count("seen") * F.col("d")).alias("s")).first()
    return {"front_edges": row["f"] or 0, "front": row["n"] or 0, "unseen_edges": total * n_sources - (row["s"] or 0)}


def decide(pushing: bool, front_edges: int, unseen_edges: int, front: int, vertices: int, alpha: int = ALPHA) -> bool:
    """Whether the next level pushes."""
    if pushing:
        return front_edges <= unseen_edges / alpha
    return front < vertices / BETA


def levels(graph: LaneGraph, sources: DataFrame, hops: int | None = 4, direction: str = "cohort", block: str = "bfs") -> DataFrame:
    """(source, v, hop, mask): the lanes whose distance from source to v is hop."""
    spark = graph.edges.sparkSession
    work = Scratch(spark, block)
    edges, vertices = _masked(graph)
    edges = work.save(edges, "edges")
    vertices = work.save(vertices, "vertices")
    state = sources.join(vertices, sources["source"] == vertices["v"]).select("source", "v", F.col("mask").alias("seen"), F.col("mask").alias("front"))
    state = work.save(state, "state-0")
    found = [state.select("source", "v", F.lit(0).alias("hop"), F.col("front").alias("mask"))]
    adaptive = direction in ("per_lane", "cohort")
    pushing = [direction != "pull"] * graph.width
    if adaptive:
        w, n_sources = range(graph.width), sources.count()
        out = edges.groupBy(F.col("src").alias("v"))
        if direction == "per_lane":
            degrees = work.save(out.agg(F.array(*[F.count_if(lanes.has(F.col("mask"), i)) for i in w]).alias("d")), "degrees")
            totals = list(edges.agg(*[F.count_if(lanes.has(F.col("mask"), i)) for i in w]).first())
            sizes = list(vertices.agg(*[F.count_if(lanes.has(F.col("mask"), i)) for i in w]).first())
        else:
            degrees = work.save(out.agg(F.count(F.lit(1)).alias("d")), "degrees")
            total = vertices.join(degrees, "v").agg(F.sum(F.bit_count("mask") * F.col("d"))).first()[0] or 0
            size = vertices.agg(F.sum(F.bit_count("mask"))).first()[0] or 0
    hop = 0
    while hops is None or hop < hops:
        if adaptive:
            if direction == "per_lane":
                s = statistics(state, degrees, graph, totals, n_sources)
                pushing = [decide(pushing[i], s["front_edges"][i], s["unseen_edges"][i], s["front"][i], sizes[i] * n_sources, JOIN_ALPHA) for i in w]
            else:
                s = joint_statistics(state, degrees, total, n_sources)
                pushing = [decide(pushing[0], s["front_edges"], s["unseen_edges"], s["front"], size * n_sources, JOIN_ALPHA)] * graph.width
        push_lanes = reduce(lambda m, i: m | lanes.bit(i), [i for i in range(graph.width) if pushing[i]], 0)
        pull_lanes = reduce(lambda m, i: m | lanes.bit(i), [i for i in range(graph.width) if not pushing[i]], 0)
        parts = ([_push(state, edges, push_lanes)] if push_lanes else []) + ([_pull(state, edges, vertices, sources, pull_lanes)] if pull_lanes else [])
        reached = reduce(DataFrame.unionByName, parts).groupBy("source", "v").agg(F.bit_or("m").alias("m"))
        joined = state.drop("front").join(reached, ["source", "v"], "full")
        seen = F.coalesce("seen", F.lit(0).cast("long"))
        front = lanes.minus(F.coalesce("m", F.lit(0).cast("long")), seen)
        state = work.save(joined.select("source", "v", lanes.or_(seen, front).alias("seen"), front.alias("front")), f"state-{hop + 1}")
        hop += 1
        new = state.where("front <> 0").select("source", "v", F.lit(hop).alias("hop"), F.col("front").alias("mask"))
        if not new.take(1):
            break
        found.append(new)
    return reduce(DataFrame.unionByName, found)


def run(lineup: Lineup, sources: DataFrame, hops: int | None = 4, direction: str = "cohort", width: int = 64) -> DataFrame:
    """(snap, source, v, dist) of reached vertices."""

    def one(g: LaneGraph) -> DataFrame:
        rows = lanes.explode_lanes(levels(g, sources, hops, direction), "mask", g.width, "snap", g.first)
        return rows.select("snap", "source", "v", F.col("hop").alias("dist"))

    return over_cohorts(lineup, one, width)


def run_born(lineup: Lineup, sources: DataFrame, hops: int | None = 4) -> DataFrame:
    """Same result on growth-only graphs from one integer per pair, for any number of snapshots.

    The label of (source, v) after h hops is the earliest snapshot that reaches v within h; a
    path exists from its latest edge on, so labels combine by greatest and least.
    """
    if lineup.encoding != "born":
        raise ValueError("earliest-snapshot labels need a graph without deletes")
    work = Scratch(lineup.edges.sparkSession, "bfs-born")
    graph = lineup.cohort(0, lineup.plan.n)
    state = sources.join(graph.vertices, sources["source"] == graph.vertices["v"]).select("source", "v", F.col("born").alias("label"), F.lit(True).alias("fresh"))
    state = work.save(state, "state-0")
    found, hop = [state.select("source", "v", F.lit(0).alias("hop"), "label", F.lit(lineup.plan.n).alias("before"))], 0
    while hops is None or hop < hops:
        front = state.where("fresh").select("source", F.col("v").alias("src"), "label")
        reached = front.join(graph.edges, "src").groupBy("source", F.col("dst").alias("v")).agg(F.min(F.greatest("label", "born")).alias("new"))
        joined = state.select("source", "v", "label").join(reached, ["source", "v"], "full")
        old = F.coalesce("label", F.lit(lineup.plan.n))
        better = F.coalesce(F.col("new") < old, F.lit(False))
        state = work.save(joined.select("source", "v", F.when(better, F.col("new")).otherwise(F.col("label")).alias("label"), better.alias("fresh"), old.alias("before")), f"state-{hop + 1}")
        hop += 1
        new = state.where("fresh").select("source", "v", F.lit(hop).alias("hop"), "label", "before")
        if not new.take(1):
            break
        found.append(new)
    rows = reduce(DataFrame.unionByName, found)
    spread = F.explode(F.sequence(F.col("label"), F.col("before") - 1)).alias("snap")
    return rows.select(spread, "source", "v", F.col("hop").alias("dist"))
