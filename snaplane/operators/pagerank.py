"""PageRank by pulling, for all lanes of a cohort at once: one join and one fold per round.

Up to COLUMN_LANES lanes are columns of generated code. More lanes are one vector a vertex. Up to HELD_EDGES edges
go packed, once, to each of at most TASKS tasks, which keep the vectors of their lanes from round to round; of larger
graphs the vectors sent along edges are added up in Arrow tasks, so that 64 or 256 lanes share a pass.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from snaplane.kernels.held_edges import pack
from snaplane.kernels.held_ranks import ranks
from snaplane.kernels.lane_fold import sum_vectors
from snaplane.plans.lanegraph import LaneGraph, Lineup
from snaplane.plans.results import over_cohorts, to_long
from snaplane.session import Scratch


COLUMN_LANES = 16
#: Edges that a task can hold, and tasks that get all of them.
HELD_EDGES, TASKS = 64_000_000, 8


def lane_counts(graph: LaneGraph) -> list[int]:
    """Alive vertices per lane: one row reaches the driver."""
    return list(graph.vertices.agg(*[F.count_if(graph.on(i)) for i in range(graph.width)]).first())


def initial(graph: LaneGraph, counts: list[int], start: DataFrame | None, work: Scratch) -> DataFrame:
    """(v, born|mask, d, b, x0..): lane arrays of out-degree and teleport share, and a rank column per lane.

    What no aggregate touches stays packed, so that the lane columns of a stage fit generated code.
    """
    w = range(graph.width)
    counted = F.array(*[F.count_if(graph.on(i)) for i in w]).alias("d")
    state = graph.vertices.join(graph.edges.groupBy(F.col("src").alias("v")).agg(counted), "v", "left")
    if start is None:
        shares = [F.when(graph.on(i), F.lit(1.0 / max(1, counts[i]))).otherwise(0.0) for i in w]
    else:
        state = state.join(start.select("v", F.lit(True).alias("chosen")).distinct(), "v", "left")
        totals = state.agg(*[F.count_if(F.col("chosen") & graph.on(i)) for i in w]).first()
        shares = [F.when(F.col("chosen") & graph.on(i), F.lit(1.0 / max(1, totals[i]))).otherwise(0.0) for i in w]
    none = F.array_repeat(F.lit(0).cast("long"), graph.width)
    state = state.select("v", graph.encoding, F.coalesce("d", none).alias("d"), F.array(*shares).alias("b"))
    return work.save(state.select("*", *[F.col("b")[i].alias(f"x{i}") for i in w]), "state-0")


def sent(state: DataFrame, lanes: list[int]) -> DataFrame:
    """(src, c0..): what each vertex passes along every out-edge."""
    return state.select(F.col("v").alias("src"), *[F.when(F.col("d")[i] > 0, F.col(f"x{i}") / F.col("d")[i]).otherwise(0.0).alias(f"c{i}") for i in lanes])


def lanes(graph: LaneGraph, iters: int = 20, damping: float = 0.85, dangling: str = "drop", tol: float | None = None, start: DataFrame | None = None, keep_every: int = 1) -> tuple[DataFrame, list[int]]:
    """Final state and the number of rounds each lane took.

    With ``tol`` a lane leaves when its ranks change by less in sum; its column is then frozen.
    ``dangling='spread'`` gives the rank of vertices without out-edges to all teleport targets.
    """
    w = range(graph.width)
    work = Scratch(graph.edges.sparkSession, "pagerank")
    state = initial(graph, lane_counts(graph), start, work)
    live, rounds, saved = set(w), [0] * graph.width, "state-0"
    for r in range(1, iters + 1):
        if not live:
            break
        loose = [0.0] * graph.width
        if dangling == "spread":
            loose = [x or 0.0 for x in state.agg(*[F.sum(F.when(F.col("d")[i] == 0, F.col(f"x{i}"))) for i in w]).first()]
        parts = sent(state, sorted(live))
        pulled = graph.edges.join(parts, "src").groupBy(F.col("dst").alias("v")).agg(*[F.sum(F.when(graph.on(i), F.col(f"c{i}"))).alias(f"m{i}") for i in sorted(live)])
        new = {f"x{i}": F.when(graph.on(i), F.col("b")[i] * (1 - damping + damping * loose[i]) + damping * F.coalesce(F.col(f"m{i}"), F.lit(0.0))).otherwise(0.0) for i in sorted(live)}
        joined = state.join(pulled, "v", "left")
        if tol is not None:
            joined = joined.withColumns({f"o{i}": F.col(f"x{i}") for i in sorted(live)})
        nxt = joined.withColumns(new).drop(*[f"m{i}" for i in w])
        for i in live:
            rounds[i] = r
        if tol is not None:
            nxt = work.save(nxt, f"state-{r}")
            change = nxt.agg(*[F.sum(F.abs(F.col(f"x{i}") - F.col(f"o{i}"))).alias(f"r{i}") for i in sorted(live)]).first()
            live -= {i for i in set(live) if (change[f"r{i}"] or 0.0) < tol}
            nxt = nxt.drop(*[f"o{i}" for i in w])
            work.free(saved)
            saved = f"state-{r}"
        elif r % keep_every == 0 or dangling == "spread":
            nxt = work.save(nxt, f"state-{r}")
            work.free(saved)
            saved = f"state-{r}"
        state = nxt
    return state, rounds


def lane_totals(rows: DataFrame, width: int) -> list[float]:
    """Sums of a vector column ``x`` by lane."""
    found = {r["i"]: r["s"] for r in rows.select(F.posexplode("x").alias("i", "value")).groupBy("i").agg(F.sum("value").alias("s")).collect()}
    return [found.get(i) or 0.0 for i in range(width)]


def vectors(graph: LaneGraph, iters: int = 20, damping: float = 0.85, dangling: str = "drop", tol: float | None = None, start: DataFrame | None = None) -> tuple[DataFrame, list[int]]:
    """As ``lanes``, with ranks in one array ``x`` a vertex."""
    w, work = range(graph.width), Scratch(graph.edges.sparkSession, "pagerank")
    ones = graph.edges.select(F.col("src").alias("v"), F.array_repeat(F.lit(1.0), graph.width).alias("x"), graph.encoding)
    degrees = sum_vectors(ones, graph.width, graph.encoding, graph.first).withColumnRenamed("x", "d")
    state = graph.vertices.select("v", graph.encoding).join(degrees, "v", "left")
    if start is not None:
        state = state.join(start.select("v", F.lit(True).alias("chosen")).distinct(), "v", "left")
    chosen = F.lit(True) if start is None else F.coalesce("chosen", F.lit(False))
    lane = F.transform(F.sequence(F.lit(0), F.lit(graph.width - 1)), lambda i: F.when(_owned(graph, i) & chosen, F.lit(1.0)).otherwise(0.0))
    state = work.save(state.select("v", graph.encoding, F.coalesce("d", F.array_repeat(F.lit(0.0), graph.width)).alias("d"), lane.alias("x")), "marks")
    totals = F.array(*[F.lit(max(1.0, t)) for t in lane_totals(state, graph.width)])
    state = work.save(state.withColumn("x", F.zip_with("x", totals, lambda x, t: x / t)).withColumn("b", F.col("x")), "state-0")
    edges = work.save(graph.edges.select("src", F.col("dst").alias("v"), graph.encoding), "edges")
    work.free("marks")
    live, rounds = set(w), [0] * graph.width
    for r in range(1, iters + 1):
        if not live:
            break
        loose = [0.0] * graph.width
        if dangling == "spread":
            loose = lane_totals(state.select(F.zip_with("x", "d", lambda x, d: F.when(d == 0, x).otherwise(0.0)).alias("x")), graph.width)
        sent = state.select(F.col("v").alias("src"), F.zip_with("x", "d", lambda x, d: F.when(d > 0, x / d).otherwise(0.0)).alias("x"))
        pulled = sum_vectors(edges.join(sent, "src").select("v", "x", graph.encoding), graph.width, graph.encoding, graph.first).withColumnRenamed("x", "m")
        base, going = F.array(*[F.lit(1 - damping + damping * x) for x in loose]), F.array(*[F.lit(i in live) for i in w])
        joined = state.join(pulled, "v", "left").withColumn("m", F.coalesce("m", F.array_repeat(F.lit(0.0), graph.width)))
        new = F.transform("x", lambda x, i: F.when(~going[i], x).when(_owned(graph, i), F.col("b")[i] * base[i] + damping * F.col("m")[i]).otherwise(0.0))
        state = work.save(joined.select("v", graph.encoding, "d", "b", new.alias("x"), F.col("x").alias("old")), f"state-{r}")
        for i in live:
            rounds[i] = r
        if tol is not None:
            change = lane_totals(state.select(F.zip_with("x", "old", lambda x, y: F.abs(x - y)).alias("x")), graph.width)
            live -= {i for i in live if change[i] < tol}
        state = state.drop("old")
        work.free(f"state-{r - 1}")
    return state, rounds


def _owned(graph: LaneGraph, lane: Column) -> Column:
    if graph.encoding == "born":
        return F.col("born") <= lane + graph.first
    return F.getbit("mask", lane) == 1


def _vector_rows(graph: LaneGraph, state: DataFrame) -> DataFrame:
    rows = state.select("v", graph.encoding, F.posexplode("x").alias("lane", "rank")).where(_owned(graph, F.col("lane")))
    return rows.select((F.col("lane") + graph.first).alias("snap"), "v", "rank")


def held(graph: LaneGraph, iters: int = 20, damping: float = 0.85, dangling: str = "drop", tol: float | None = None) -> DataFrame:
    """(snap, v, rank) by tasks that hold all edges and some of the lanes each."""
    tasks = min(TASKS, graph.width, max(2, graph.edges.sparkSession.sparkContext.defaultParallelism))
    groups = [list(range(graph.width * t // tasks, graph.width * (t + 1) // tasks)) for t in range(tasks)]
    packed = graph.edges.select("src", "dst", F.col(graph.encoding).cast("long").alias("mask")).mapInArrow(pack, "packed binary")
    dealt = packed.withColumn("task", F.explode(F.sequence(F.lit(0), F.lit(tasks - 1))))
    fold = ranks(groups, graph.first, graph.encoding, iters, damping, dangling == "spread", tol)
    return dealt.groupBy("task").applyInArrow(fold, "snap int, v long, rank double")


def run(lineup: Lineup, iters: int = 20, damping: float = 0.85, dangling: str = "drop", tol: float | None = None, start: DataFrame | None = None, width: int = 64, layout: str = "auto") -> DataFrame:
    """(snap, v, rank). ``layout``: columns, vectors, or by the cohort's width and edges."""

    def one(graph: LaneGraph) -> DataFrame:
        if layout == "columns" or (layout == "auto" and graph.width <= COLUMN_LANES):
            return to_long(lanes(graph, iters, damping, dangling, tol, start)[0], graph, "x", "rank")
        if layout == "auto" and start is None and graph.edges.count() <= HELD_EDGES:
            return held(graph, iters, damping, dangling, tol)
        return _vector_rows(graph, vectors(graph, iters, damping, dangling, tol, start)[0])

    return over_cohorts(lineup, one, width)
