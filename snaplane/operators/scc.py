"""Strongly connected components: all lanes of a cohort in lockstep, each lane by itself, or classes by reach.

Lockstep takes one task a cohort, the kernel per lane one task a lane. Of more than TASK_EDGES edges, and up to
FOREST_EDGES, one task first holds all of them packed and settles large components by what pivots reach, all lanes in
one word. What is left open, or larger, is cut into its connected parts, directions ignored, and tasks take one part or
several small ones; components never span two. A part of more than KERNEL_EDGES is divided by reach until what is left
fits a task. Classes by reach have no bound.

The count of steps walks graphs of up to FOREST_EDGES edges lane by lane in one task that holds all edges, and compares
the paths of the lanes, which gives the counts of the lockstep. It cuts larger ones, and those of more than WALK_ENDS
ends, into parts; it raises an error where the parts of more than KERNEL_EDGES have more than FOREST_EDGES together.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from snaplane.functions import lanes as lane_functions
from snaplane.kernels.forest import contract
from snaplane.kernels.held_edges import pack
from snaplane.kernels.lane_walks import counted
from snaplane.kernels.lockstep_scc import Lockstep
from snaplane.kernels.peel import peel
from snaplane.kernels.tarjan import tarjan_table
from snaplane.operators import components
from snaplane.plans.lanegraph import LaneGraph, Lineup, vertex_masks
from snaplane.plans.results import over_cohorts, to_long
from snaplane.session import Scratch

KERNEL_EDGES = 8_000_000
#: Edges that are worth cutting into parts, and edges that one task holds packed or whose parts it finds, with one row a vertex held.
TASK_EDGES, FOREST_EDGES = 400_000, 64_000_000
#: Ends of edges, sources and targets counted apart, of a graph that one task walks lane by lane.
WALK_ENDS = 8_000_000


STEPS = "first int, entered long, entered_lanes long, read long, read_lanes long, alone long, mean_lanes double"


def _lockstep(first: int, width: int, single: bool, cost: bool):
    """A lane that is left alone takes the same steps in plain numbers, so costs are counted there whether or not ``single``."""

    def run(table: pa.Table) -> pa.Table:
        work = Lockstep(*(table.column(c).to_numpy() for c in ("src", "dst", "mask")), width, single or cost)
        label = work.run()
        if cost:
            work.steps.alone *= single
            return pa.Table.from_batches([work.steps.batch(first)])
        v, lane = np.nonzero(label >= 0)
        return pa.table({"snap": pa.array(lane + first, pa.int32()), "v": work.ids[v], "component": work.ids[label[v, lane]]})

    return run


def _parts(graph: LaneGraph) -> tuple[DataFrame, DataFrame | None]:
    """(part, src, dst, mask) that fit tasks by part, and (src, dst, mask) of what does not."""
    work = Scratch(graph.edges.sparkSession, "scc-parts")
    edges = work.save(graph.masked(graph.edges).select("src", "dst", "mask"), "edges")
    most, n = min(TASK_EDGES, KERNEL_EDGES), edges.count()
    if n <= most:
        return edges.withColumn("part", F.lit(0).cast("long")), None
    if n <= FOREST_EDGES:
        pairs = "src long, dst long"
        roots = edges.select("src", "dst").mapInArrow(contract, pairs).repartition(1).mapInArrow(contract, pairs).withColumnRenamed("dst", "root")
    else:
        whole = edges.select("src", "dst", F.lit(0).alias("born"))
        whole = LaneGraph(whole, vertex_masks(whole, "born"), 0, 1, "born")
        roots = components.lanes(whole).select(F.col("v").alias("src"), F.col("component").alias("root"))
    roots = work.save(roots, "roots")
    rooted = work.save(edges.join(roots, "src").select("root", "src", "dst", "mask"), "rooted")
    work.free("edges")
    sizes = rooted.groupBy("root").agg(F.count(F.lit(1)).alias("n"))
    # Small parts share tasks: bins are filled to an eighth on average, and none of their parts is above a 64th.
    small = F.col("n") <= most // 64
    total = sizes.where(small).agg(F.sum("n")).first()[0] or 0
    bins = max(1, -(-8 * total // most))
    part = F.when(small, -1 - F.pmod(F.xxhash64("root"), F.lit(bins))).otherwise(F.col("root"))
    dealt = work.save(rooted.join(sizes.select("root", part.alias("part"), (F.col("n") > KERNEL_EDGES).alias("large")), "root").drop("root"), "parts", "large")
    work.free("rooted")
    large = dealt.where("large").select("src", "dst", "mask")
    return dealt.where("not large").select("part", "src", "dst", "mask"), large if large.take(1) else None


def _by_kernel(graph: LaneGraph, kernel: Callable[[LaneGraph, DataFrame], DataFrame]) -> DataFrame:
    """Components from a kernel, after large ones of large graphs are settled in one task."""
    edges = graph.masked(graph.edges).select("src", "dst", "mask")
    if not TASK_EDGES < edges.count() <= FOREST_EDGES:
        return _by_parts(graph, kernel)
    packed = edges.mapInArrow(pack, "packed binary").repartition(1)
    rows = Scratch(edges.sparkSession, "scc-peel").save(packed.mapInArrow(peel, "src long, dst long, mask long, open boolean"), "rows", "open")
    settled = rows.where("not open").select(F.col("src").alias("v"), F.col("dst").alias("component"), "mask")
    found = lane_functions.explode_lanes(settled, "mask", graph.width, "snap", graph.first).select("snap", "v", "component")
    edges = rows.where("open").select("src", "dst", "mask")
    if not edges.take(1):
        return found
    return found.unionByName(_by_parts(LaneGraph(edges, vertex_masks(edges, "mask"), graph.first, graph.width, "mask", graph.directed), kernel))


def _by_parts(graph: LaneGraph, kernel: Callable[[LaneGraph, DataFrame], DataFrame]) -> DataFrame:
    """Components from a kernel that takes edges by part."""
    fitting, large = _parts(graph)
    found = kernel(graph, fitting)
    if large is None:
        return found
    rest = LaneGraph(large, vertex_masks(large, "mask"), graph.first, graph.width, "mask", graph.directed)
    return found.unionByName(by_reach(rest, finish=kernel))


def _walk_lockstep(single: bool) -> Callable[[LaneGraph, DataFrame], DataFrame]:
    return lambda g, edges: edges.groupBy("part").applyInArrow(_lockstep(g.first, g.width, single, False), "snap int, v long, component long")


def _walk_tarjan(g: LaneGraph, edges: DataFrame) -> DataFrame:
    rows = lane_functions.explode_lanes(edges.select("part", "src", "dst", "mask"), "mask", g.width, "snap", g.first)
    return rows.groupBy("snap", "part").applyInArrow(tarjan_table, "snap int, v long, component long")


def by_lockstep(graph: LaneGraph, single: bool = True) -> DataFrame:
    """All lanes in one numbering; lanes at the same vertex share its steps."""
    return _by_kernel(graph, _walk_lockstep(single))


def steps(lineup: Lineup, width: int = 64, single: bool = False) -> DataFrame:
    """Divergence: steps of each cohort, and how many lanes shared one."""

    def walked(graph: LaneGraph, edges: DataFrame) -> DataFrame:
        return edges.mapInArrow(pack, "packed binary").repartition(1).mapInArrow(counted(graph.first, graph.width, single), STEPS)

    def one(graph: LaneGraph) -> DataFrame:
        edges = graph.masked(graph.edges).select("src", "dst", "mask")
        if min(TASK_EDGES, KERNEL_EDGES) < edges.count() <= FOREST_EDGES and sum(edges.agg(*[F.approx_count_distinct(c) for c in ("src", "dst")]).first()) <= WALK_ENDS:
            found = walked(graph, edges)
        else:
            fitting, large = _parts(graph)
            found = fitting.groupBy("part").applyInArrow(_lockstep(graph.first, graph.width, single, True), STEPS)
            if large is not None:
                if large.count() > FOREST_EDGES:
                    raise ValueError(f"connected parts of more than {FOREST_EDGES} edges do not fit a task")
                found = found.unionByName(walked(graph, large))
        counts = ("entered", "entered_lanes", "read", "read_lanes", "alone")
        sums = found.groupBy("first").agg(*[F.sum(c).alias(c) for c in counts])
        mean = (F.col("entered_lanes") + F.col("read_lanes")) / F.greatest(F.col("entered") + F.col("read"), F.lit(1))
        return sums.select("first", *counts, mean.alias("mean_lanes"))

    return over_cohorts(lineup, one, width)


def by_tarjan(graph: LaneGraph) -> DataFrame:
    """Side by side: each lane's edges in one task, nothing shared."""
    return _by_kernel(graph, _walk_tarjan)


def by_reach(graph: LaneGraph, steps: int = 2, finish: Callable[[LaneGraph, DataFrame], DataFrame] | None = None) -> DataFrame:
    """Least ids are spread forwards and backwards inside classes; vertices where both agree are settled.

    Two vertices of one component reach, and are reached from, the same least ids, so edges
    between vertices whose pairs of ids differ can be cut; what is left is spread again. The
    least vertex of every class settles with its component in each pass, so all end. ``finish`` is
    a kernel that takes over as soon as the edges left fit a task.
    """
    work = Scratch(graph.edges.sparkSession, "scc")
    w, key = range(graph.width), graph.encoding
    edges = work.save(graph.edges.select("src", "dst", key), "edges")
    state = graph.vertices.select("v", key, *[F.lit(None).cast("long").alias(f"r{i}") for i in w], *[F.lit(0).cast("long").alias(f"k{i}") for i in w])
    state = work.save(state, "state")
    for turn in range(1, 10_000):
        # Edges that lie inside a class of unsettled vertices, one flag per lane.
        left = state.select(F.col("v").alias("src"), *[F.col(f"k{i}").alias(f"a{i}") for i in w], *[F.col(f"r{i}").isNull().alias(f"p{i}") for i in w])
        right = state.select(F.col("v").alias("dst"), *[F.col(f"k{i}").alias(f"b{i}") for i in w], *[F.col(f"r{i}").isNull().alias(f"q{i}") for i in w])
        flags = [(graph.on(i) & F.col(f"p{i}") & F.col(f"q{i}") & (F.col(f"a{i}") == F.col(f"b{i}"))).alias(f"e{i}") for i in w]
        inside = edges.join(left, "src").join(right, "dst").select("src", "dst", *flags).where(" or ".join(f"e{i}" for i in w))
        inside = work.save(inside, f"inside-{turn}")
        if finish is not None and inside.count() <= KERNEL_EDGES:
            left = reduce(lane_functions.or_, [F.when(F.col(f"e{i}"), F.lit(lane_functions.bit(i)).cast("long")).otherwise(F.lit(0)) for i in w])
            found = finish(graph, inside.select(F.lit(0).cast("long").alias("part"), "src", "dst", left.alias("mask"))).withColumnRenamed("component", "walked")
            return to_long(state, graph, "r", "component").join(found, ["snap", "v"], "left").select("snap", "v", F.coalesce("component", "walked", "v").alias("component"))
        spread = work.save(state.select("v", *[F.when(graph.on(i) & F.col(f"r{i}").isNull(), F.col("v")).alias(f"f{i}") for i in w], *[F.when(graph.on(i) & F.col(f"r{i}").isNull(), F.col("v")).alias(f"b{i}") for i in w]), f"spread-{turn}-0")
        for r in range(1, 10_000):
            now = spread
            for _ in range(steps):
                names = [f"{s}{i}" for s in "fb" for i in w]
                ahead = inside.join(now.select(F.col("v").alias("src"), *[f"f{i}" for i in w]), "src").select(F.col("dst").alias("v"), *[F.when(F.col(f"e{i}"), F.col(f"f{i}")).alias(f"nf{i}") for i in w], *[F.lit(None).cast("long").alias(f"nb{i}") for i in w])
                behind = inside.join(now.select(F.col("v").alias("dst"), *[f"b{i}" for i in w]), "dst").select(F.col("src").alias("v"), *[F.lit(None).cast("long").alias(f"nf{i}") for i in w], *[F.when(F.col(f"e{i}"), F.col(f"b{i}")).alias(f"nb{i}") for i in w])
                best = ahead.unionByName(behind).groupBy("v").agg(*[F.min(f"n{x}").alias(f"n{x}") for x in names])
                now = now.join(best, "v", "left").select("v", *[F.least(x, f"n{x}").alias(x) for x in names])
            new = work.save(now, f"spread-{turn}-{r}")
            total = [F.sum(F.col(f"{s}{i}").cast("decimal(38,0)")) for s in "fb" for i in w]
            same = new.agg(*total).first() == spread.agg(*total).first()
            work.free(f"spread-{turn}-{r - 1}")
            spread = new
            if same:
                break
        joined = state.join(spread, "v")
        settled = [F.coalesce(f"r{i}", F.when(F.col(f"f{i}") == F.col(f"b{i}"), F.col(f"f{i}"))).alias(f"r{i}") for i in w]
        state = work.save(joined.select("v", key, *settled, *[F.xxhash64(f"k{i}", f"f{i}", f"b{i}").alias(f"k{i}") for i in w]), f"state-{turn}")
        work.free(f"inside-{turn}")
        if not state.where(" or ".join(f"(r{i} is null and {_alive(graph, i)})" for i in w)).take(1):
            break
    return to_long(state, graph, "r", "component")


def _alive(graph: LaneGraph, lane: int) -> str:
    return f"born <= {graph.first + lane}" if graph.encoding == "born" else f"getbit(mask, {lane}) = 1"


METHODS = {"lockstep": by_lockstep, "tarjan": by_tarjan, "reach": by_reach}


def lanes(graph: LaneGraph, method: str = "lockstep") -> DataFrame:
    return METHODS[method](graph)


def run(lineup: Lineup, method: str = "lockstep", width: int = 64) -> DataFrame:
    """(snap, v, component): smallest id of the component."""
    return over_cohorts(lineup, lambda g: lanes(g, method), width)
