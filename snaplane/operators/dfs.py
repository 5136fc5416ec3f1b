"""Depth-limited depth-first search from several sources.

A search is serial, so each source is one task's work. A task holds all edges, packed for the way there,
and a share of the sources. Of graphs of more than HELD_EDGES edges it holds the ball of edges that one
source can touch, found for all lanes by breadth-first search.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from snaplane.kernels.dfs import Search, search
from snaplane.kernels.held_edges import FULL, HeldEdges, Neighbours, pack, unpack
from snaplane.operators.bfs import levels
from snaplane.plans.lanegraph import LaneGraph, Lineup
from snaplane.plans.results import over_cohorts
from snaplane.session import Scratch

HELD_EDGES, TASKS = 64_000_000, 8
BALL_EDGES = 64_000_000
#: Visits of a batch.
BATCH = 1 << 16
VISITS = "snap int, source long, v long, ord long, depth int, parent long"
COST = "source long, stack string, visits long, pops long, pop_lanes long, reads long, bytes long"


def _rows(source: int, graph_first: int, stack: str, found: Search, cost: bool) -> Iterator[pa.RecordBatch]:
    if cost:
        yield pa.RecordBatch.from_pylist([{"source": source, "stack": stack, "visits": found.visited, "pops": found.pops, "pop_lanes": found.pop_lanes, "reads": found.reads, "bytes": found.bytes}], pa.schema([("source", pa.int64()), ("stack", pa.string()), ("visits", pa.int64()), ("pops", pa.int64()), ("pop_lanes", pa.int64()), ("reads", pa.int64()), ("bytes", pa.int64())]))
        return
    for at in range(0, len(found.visits), BATCH):
        lanes, v, order, depth, parent = zip(*found.visits[at : at + BATCH], strict=True)
        yield pa.RecordBatch.from_arrays(
            [pa.array([graph_first + i for i in lanes], pa.int32()), pa.array([source] * len(v), pa.int64()), pa.array(v, pa.int64()), pa.array(order, pa.int64()), pa.array(depth, pa.int32()), pa.array(parent, pa.int64())],
            names=["snap", "source", "v", "ord", "depth", "parent"],
        )


def _walk(graph_first: int, width: int, most_depth: int, stacks: tuple[str, ...], single: bool, cost: bool, edges: int):
    """Rows with ``packed`` edges or of single edges, and rows of sources with the lanes that have them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, sources = HeldEdges(edges), {}
        for batch in batches:
            if "packed" in batch.schema.names:
                for row in batch.column("packed").drop_null():
                    held.add(*unpack(row.as_py()))
            else:
                held.add(*(x.to_numpy() for x in batch.filter(batch.column("dst").is_valid()).select(["src", "dst", "mask"]).columns))
            asked = batch.filter(batch.column("alive").is_valid())
            sources |= dict(zip(asked.column("source").to_pylist(), asked.column("alive").to_pylist(), strict=True))
        near = Neighbours(held)
        del held
        for source, alive in sources.items():
            for stack in stacks:
                yield from _rows(source, graph_first, stack, search(near, source, alive & FULL, width, most_depth, stack, single, not cost), cost)

    return run


def _tasks(graph: LaneGraph, sources: DataFrame, most_depth: int, guard: int, walk, schema: str) -> DataFrame:
    spark = graph.edges.sparkSession
    work = Scratch(spark, "dfs")
    edges = work.save(graph.masked(graph.edges).select("src", "dst", "mask"), "edges")
    n = edges.count()
    if n > HELD_EDGES:
        ball, largest = _balls(graph, sources, most_depth, guard, work, edges)
        return ball.groupBy("source").applyInArrow(_grouped(walk(largest)), schema)
    packed = work.save(edges.repartition("src").sortWithinPartitions("src", "dst").mapInArrow(pack, "packed binary"), "packed")
    work.free("edges")
    asked = sources.select("source").distinct().join(graph.masked(graph.vertices), F.col("source") == F.col("v")).select("source", F.col("mask").alias("alive"))
    asked = work.save(asked, "asked")
    tasks = max(1, min(TASKS, asked.count()))
    nth = F.row_number().over(Window.orderBy("source")) - 1  # some tens of sources
    rows = packed.select(F.explode(F.sequence(F.lit(0), F.lit(tasks - 1))).alias("task"), "packed", F.lit(None).cast("long").alias("source"), F.lit(None).cast("long").alias("alive"))
    dealt = asked.select((nth % tasks).alias("task"), F.lit(None).cast("binary").alias("packed"), "source", "alive")
    return rows.unionByName(dealt).groupBy("task").applyInArrow(_grouped(walk(n)), schema)


def _grouped(run):
    def of_group(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from run(batches)

    of_group.__annotations__ = {"batches": Iterator[pa.RecordBatch], "return": Iterator[pa.RecordBatch]}
    return of_group


def _balls(graph: LaneGraph, sources: DataFrame, most_depth: int, guard: int, work: Scratch, edges: DataFrame) -> tuple[DataFrame, int]:
    """(source, src, dst, mask, alive), and the most edges of a source."""
    inside = work.save(levels(graph, sources, most_depth - 1, "push", "dfs-ball").groupBy("source", F.col("v").alias("src")).agg(F.bit_or("mask").alias("lanes")), "inside")
    none = F.lit(None).cast("long")
    reach = inside.join(edges, "src").select("source", "src", "dst", F.col("mask").bitwiseAND(F.col("lanes")).alias("mask"), none.alias("alive")).where("mask <> 0")
    starts = inside.where("src = source").select("source", "src", none.alias("dst"), none.alias("mask"), F.col("lanes").alias("alive"))
    ball = work.save(reach.unionByName(starts), "ball")
    largest = ball.groupBy("source").count().agg(F.max("count")).first()[0] or 0
    if largest > guard:
        raise ValueError(f"a ball of {largest} edges does not fit a task; use fewer hops or a breadth-first search")
    return ball, largest


def lanes(graph: LaneGraph, sources: DataFrame, most_depth: int = 10, stack: str = "shared", single: bool = True, guard: int = BALL_EDGES) -> DataFrame:
    return _tasks(graph, sources, most_depth, guard, lambda n: _walk(graph.first, graph.width, most_depth, (stack,), single, False, n), VISITS)


def cost(graph: LaneGraph, sources: DataFrame, most_depth: int = 10, guard: int = BALL_EDGES, stacks: tuple[str, ...] = ("shared", "private")) -> DataFrame:
    """(source, stack, visits, pops, pop_lanes, reads, bytes) of the shared stack and of private stacks."""
    return _tasks(graph, sources, most_depth, guard, lambda n: _walk(graph.first, graph.width, most_depth, stacks, False, True, n), COST)


def run(lineup: Lineup, sources: DataFrame, most_depth: int = 10, stack: str = "shared", single: bool = True, width: int = 64) -> DataFrame:
    """(snap, source, v, ord, depth, parent): children by ascending id."""
    return over_cohorts(lineup, lambda g: lanes(g, sources, most_depth, stack, single), width)
