"""Registry: one query per method, variant, baseline, measure and workload, with its oracle."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from snaplane import oracles as sql
from snaplane.baselines import generic_sql, parallel, positional, scatter_gather, sequential
from snaplane.functions import lanes, sqlfuncs
from snaplane.measures import access, profile, similarity
from snaplane.operators import bfs, closeness, components, degrees, dfs, neighbor_sum, onehop, pagerank, paths, relational, scc, trends, triangles
from snaplane.plans.lanegraph import Lineup
from snaplane.plans.results import over_cohorts, to_packed
from snaplane.plans.snapshots import plan_snapshots
from snaplane.session import Scratch, ship_package
from snaplane.sources import graphs
from snaplane.sources.tables import load

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}

N = 4
RANK = "round({0}, 10) AS rank"
OPEN_TIMES = ("1994-01-01", "1995-01-01", "1996-01-01", "1997-01-01")


def query(oracle: str | None = None) -> Callable[[Query], Query]:
    def add(fn: Query) -> Query:
        def run(spark: SparkSession, sf_dir: str) -> DataFrame:
            ship_package(spark)
            return fn(spark, sf_dir)

        run.__name__, run.__doc__ = fn.__name__, fn.__doc__
        QUERIES[fn.__name__] = run
        if oracle:
            ORACLES[fn.__name__] = oracle
        return fn

    return add


def with_(*parts: str, recursive: bool = False) -> str:
    return f"WITH {'RECURSIVE ' if recursive else ''}{', '.join(p for p in parts if p)} "


def micros_of(day: str) -> int:
    from datetime import datetime, timezone

    return int(datetime.fromisoformat(day).replace(tzinfo=timezone.utc).timestamp()) * 1_000_000


def buyers(spark: SparkSession, sf_dir: str, n: int = N, quantity: int | None = None, base: float = 0.8) -> Lineup:
    graph = graphs.succession(spark, sf_dir, quantity)
    return _line(graph, n, base)


def _kept(graph):
    from snaplane.plans.temporal import TemporalGraph

    kept = Scratch(graph.edges.sparkSession, "graph").save(graph.edges, "edges")
    return TemporalGraph(kept, graph.directed, graph.spans, graph.timed)


def _line(graph, n: int, base: float = 0.8, **options) -> Lineup:
    graph = _kept(graph)
    Scratch(graph.edges.sparkSession, "graph").drop_shuffles()
    return Lineup(graph, plan_snapshots(graph, n, base, **options))


def handoffs(spark: SparkSession, sf_dir: str, n: int = N, kind: str | None = None) -> Lineup:
    return _line(graphs.handoff(spark, sf_dir, kind), n)


def traders(spark: SparkSession, sf_dir: str, n: int = N) -> Lineup:
    return _line(graphs.trade(spark, sf_dir), n)


def openings(spark: SparkSession, sf_dir: str) -> Lineup:
    return _line(graphs.open_orders(spark, sf_dir), len(OPEN_TIMES), mode="at", times=[micros_of(t) for t in OPEN_TIMES])


def balances(spark: SparkSession, sf_dir: str, scale: int = 1) -> DataFrame:
    return load(spark, sf_dir, "customer").select((F.col("c_custkey") * scale).alias("v"), F.col("c_acctbal").alias("p"))


SUCC, HAND = sql.succession(), sql.handoff()


# Snapshot and lane foundations


@query(with_(SUCC, sql.timed(64)) + "SELECT born, count(*) AS edges FROM b GROUP BY born")
def snap_plan_time(spark, sf_dir):
    """Edges per first snapshot of an equal-time plan."""
    return buyers(spark, sf_dir, 64).edges.groupBy("born").agg(F.count(F.lit(1)).alias("edges"))


@query(with_(SUCC, sql.counted(8)) + "SELECT src, dst, born FROM b")
def snap_plan_count(spark, sf_dir):
    """First snapshot of every edge when edges come in a hashed order, equal numbers a step."""
    return _line(graphs.succession(spark, sf_dir), 8, mode="count").edges.select("src", "dst", "born")


@query(
    with_(SUCC)
    + "SELECT CAST(d AS INTEGER) AS snap, count(*) AS edges FROM (SELECT t, min(t) OVER () AS lo, max(t) OVER () AS hi FROM e) x JOIN range(0, 200) r(d) ON t <= lo + d * 31536000000000 AND lo + d * 31536000000000 < hi + 31536000000000 GROUP BY 1"
)
def snap_plan_calendar(spark, sf_dir):
    """Edges of yearly snapshots."""
    lineup = _line(graphs.succession(spark, sf_dir), 0, mode="every", step=365 * 86_400_000_000)
    return similarity.sizes(lineup)


@query(with_(SUCC, sql.timed(8)) + "SELECT snap, src, dst FROM se")
def snapshot_edges(spark, sf_dir):
    """Every snapshot's edges, unpacked from one table of first snapshots."""
    return buyers(spark, sf_dir, 8).long_edges()


@query(with_(SUCC, sql.timed(8)) + "SELECT src, dst, CAST(sum(CAST(power(2, snap) AS BIGINT)) AS BIGINT) AS mask, count(*) AS lanes FROM se GROUP BY 1, 2")
def lane_masks(spark, sf_dir):
    """Lane masks of edges."""
    g = buyers(spark, sf_dir, 8).cohort()
    return g.masked(g.edges).select("src", "dst", "mask", lanes.size(F.col("mask")).cast("long").alias("lanes"))


@query(with_(SUCC, sql.timed(8)) + "SELECT v, CAST(sum(CAST(power(2, snap) AS BIGINT)) AS BIGINT) AS mask FROM sv GROUP BY 1")
def vertex_masks(spark, sf_dir):
    """Lane masks of vertices: alive where an edge is."""
    g = buyers(spark, sf_dir, 8).cohort()
    return g.masked(g.vertices).select("v", "mask")


@query(with_(SUCC, sql.timed(130)) + "SELECT snap, count(*) AS edges FROM se GROUP BY 1")
def wide_masks(spark, sf_dir):
    """130 lanes in arrays of words, counted per lane."""
    g = buyers(spark, sf_dir, 130).cohort()
    words = lanes.words_from_born(F.col("born"), 0, 130)
    return g.edges.select(F.explode(lanes.words_members(words, 130)).alias("snap")).groupBy("snap").agg(F.count(F.lit(1)).alias("edges"))


@query(with_(SUCC, sql.timed(8)) + "SELECT v, list(snap ORDER BY snap) AS snaps, list(d ORDER BY snap) AS vals FROM (SELECT snap, src AS v, count(*) AS d FROM se GROUP BY 1, 2) GROUP BY v")
def packed_results(spark, sf_dir):
    """Out-degrees of all snapshots as one row per vertex."""
    return to_packed(degrees.run(buyers(spark, sf_dir, 8)).where("degree > 0"), "degree")


@query(with_(sql.open_at(OPEN_TIMES)) + "SELECT snap, src, dst FROM se")
def snapshot_edges_deletes(spark, sf_dir):
    """Snapshots of a graph whose edges come and go."""
    return openings(spark, sf_dir).long_edges()


# Structure and similarity

_PROFILE = "SELECT '{name}' AS graph, count(*) AS vertices, (SELECT count(*) FROM e) AS edges, (SELECT count(*) FROM e) / count(*)::DOUBLE AS mean_degree, {directed} AS directed, true AS temporal FROM (SELECT src FROM e UNION SELECT dst FROM e)"


@query(
    " UNION ALL ".join(
        f"(WITH {cte} {_PROFILE.format(name=name, directed=directed)})"
        for name, cte, directed in (("succession", SUCC, "true"), ("handoff", HAND, "true"), ("trade", sql.trade(), "false"), ("basket", sql.basket(), "false"))
    )
)
def graph_profile(spark, sf_dir):
    """Size and mean degree of the derived graphs."""
    made = [
        (graphs.succession(spark, sf_dir), "succession"), (graphs.handoff(spark, sf_dir), "handoff"),
        (graphs.trade(spark, sf_dir), "trade"), (graphs.basket(spark, sf_dir), "basket"),
    ]
    parts = [profile.graph_profile(g, name) for g, name in made]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


@query(
    with_(HAND, "se AS (SELECT 0 AS snap, src, dst FROM e), sv AS (SELECT 0 AS snap, src AS v FROM e UNION SELECT 0, dst FROM e), src AS (SELECT v AS source FROM sv)", sql.bfs(12), recursive=True)
    + "SELECT 'handoff' AS graph, max(dist) AS diameter, round(avg(dist), 8) AS mean_distance FROM dist WHERE dist > 0"
)
def graph_distances(spark, sf_dir):
    """Diameter and mean distance by searches from all vertices."""
    found = profile.graph_profile(graphs.handoff(spark, sf_dir), "handoff", None)
    return found.select("graph", "diameter", F.round("mean_distance", 8).alias("mean_distance"))


@query(with_(SUCC, sql.timed(8)) + "SELECT sv.snap, sv.v, count(se.dst) AS degree FROM sv LEFT JOIN se ON se.snap = sv.snap AND se.src = sv.v GROUP BY 1, 2")
def degree_series(spark, sf_dir):
    """Out-degree of every alive vertex in every snapshot."""
    return degrees.run(buyers(spark, sf_dir, 8))


@query(
    with_(SUCC, sql.timed(8), "nv AS (SELECT snap, count(*) AS n_v FROM sv GROUP BY 1), ne AS (SELECT snap, count(*) AS n_e FROM se GROUP BY 1)")
    + "SELECT snap, n_v, n_e, round(n_e / (n_v * (n_v - 1))::DOUBLE, 10) AS density FROM nv JOIN ne USING (snap)"
)
def density_series(spark, sf_dir):
    """Vertices, edges and density over time."""
    return degrees.density(buyers(spark, sf_dir, 8)).withColumn("density", F.round("density", 10))


@query(
    with_(sql.open_at(OPEN_TIMES), "sz AS (SELECT snap, count(*) AS n FROM se GROUP BY 1), bo AS (SELECT a.snap, count(*) AS n FROM se a JOIN se b ON a.snap = b.snap + 1 AND a.src = b.src AND a.dst = b.dst GROUP BY 1)")
    + "SELECT a.snap, round(coalesce(bo.n, 0) / (a.n + b.n - coalesce(bo.n, 0))::DOUBLE, 10) AS similarity FROM sz a JOIN sz b ON a.snap = b.snap + 1 LEFT JOIN bo ON bo.snap = a.snap"
)
def similarity_series(spark, sf_dir):
    """Jaccard similarity of consecutive snapshots of a graph with deletes."""
    return similarity.pairs(openings(spark, sf_dir)).withColumn("similarity", F.round("similarity", 10))


@query(
    with_(sql.open_at(OPEN_TIMES))
    + "SELECT s.snap, (SELECT count(*) FROM (SELECT src, dst FROM se WHERE snap = s.snap EXCEPT SELECT src, dst FROM se WHERE snap = s.snap - 1)) AS added, (SELECT count(*) FROM (SELECT src, dst FROM se WHERE snap = s.snap - 1 EXCEPT SELECT src, dst FROM se WHERE snap = s.snap)) AS removed FROM snaps s WHERE s.snap > 0"
)
def edge_delta_series(spark, sf_dir):
    """Edges added and removed from snapshot to snapshot."""
    return similarity.deltas(openings(spark, sf_dir))


@query(with_(SUCC, sql.timed(64), sql.positional(64)) + "SELECT * FROM acc")
def access_sharing(spark, sf_dir):
    """Neighbour reads: independent, in lockstep by position, aligned by element."""
    return access.counts(buyers(spark, sf_dir, 64))


@query(" UNION ALL ".join(f"(WITH {SUCC}, {sql.timed(16, base)}, {sql.positional(16)} SELECT CAST({base} AS DOUBLE) AS base, independent, \"positional\", aligned FROM acc)" for base in (0.25, 0.5, 0.8, 0.95)))
def base_share_sweep(spark, sf_dir):
    """Reads as a function of how much of the graph the first snapshot holds."""
    out, graph = None, _kept(graphs.succession(spark, sf_dir))
    for base in (0.25, 0.5, 0.8, 0.95):
        part = access.counts(Lineup(graph, plan_snapshots(graph, 16, base), keep=False)).select(F.lit(base).alias("base"), "independent", "positional", "aligned")
        out = part if out is None else out.unionByName(part)
    return out


@query(with_(SUCC, sql.timed(16)) + "SELECT round(avg(c) / 16, 10) AS occupancy FROM (SELECT count(*) AS c FROM se GROUP BY src, dst)")
def mask_occupancy(spark, sf_dir):
    """Mean share of lanes that own an edge."""
    return access.occupancy(buyers(spark, sf_dir, 16).cohort()).select(F.round("occupancy", 10).alias("occupancy"))


# One hop and neighbour sums


@query(with_(SUCC, sql.timed(8)) + "SELECT DISTINCT snap, v FROM (SELECT snap, dst AS v FROM se WHERE src = 1 UNION SELECT snap, v FROM sv WHERE v = 1)")
def one_hop(spark, sf_dir):
    """A vertex and its neighbours in every snapshot."""
    return onehop.visit(buyers(spark, sf_dir, 8), 1)


_NSUM = "SELECT sv.snap, sv.v, round(coalesce(sum(c_acctbal), 0), 2) AS value FROM sv LEFT JOIN se ON se.snap = sv.snap AND se.src = sv.v LEFT JOIN customer ON c_custkey{scale} = se.dst GROUP BY 1, 2"


def _money(df: DataFrame) -> DataFrame:
    return df.select("snap", "v", F.round("value", 2).alias("value"))


_NSUM8 = with_(SUCC, sql.timed(8)) + _NSUM.format(scale="")


@query(_NSUM8)
def neighbor_sum_aligned(spark, sf_dir):
    """Sum of neighbours' balances, all lanes in one pass."""
    return _money(neighbor_sum.run(buyers(spark, sf_dir, 8), balances(spark, sf_dir)))


@query(_NSUM8)
def neighbor_sum_packed(spark, sf_dir):
    """The same from lane vectors folded in Arrow tasks."""
    return _money(neighbor_sum.run(buyers(spark, sf_dir, 8), balances(spark, sf_dir), layout="packed"))


@query(_NSUM8)
def neighbor_sum_cohorts(spark, sf_dir):
    """The same in cohorts of three lanes."""
    return _money(neighbor_sum.run(buyers(spark, sf_dir, 8), balances(spark, sf_dir), width=3))


@query(_NSUM8)
def neighbor_sum_sequential(spark, sf_dir):
    """The same, one snapshot after another."""
    prop = balances(spark, sf_dir)
    return _money(sequential.run(buyers(spark, sf_dir, 8), lambda e: sequential.neighbor_sum(e, prop)))


@query(_NSUM8)
def neighbor_sum_parallel(spark, sf_dir):
    """The same, snapshots side by side."""
    return _money(parallel.neighbor_sum(buyers(spark, sf_dir, 8), balances(spark, sf_dir)))


@query(_NSUM8)
def neighbor_sum_positional(spark, sf_dir):
    """The same in lockstep by position."""
    return _money(positional.neighbor_sum(buyers(spark, sf_dir, 8), balances(spark, sf_dir)))


@query(_NSUM8)
def neighbor_sum_rewritten(spark, sf_dir):
    """The same from the single-snapshot program, rewritten lane-wise and lowered."""
    from snaplane.ir import lower, programs, rules

    tree = rules.rewrite(programs.neighbor_sum())
    found = lower.run(tree, buyers(spark, sf_dir, 8), {"p": balances(spark, sf_dir).withColumnRenamed("p", "value")})
    return _money(found["r"])


@query(with_(sql.open_at(OPEN_TIMES)) + "SELECT sv.snap, sv.v, count(se.dst) AS value FROM sv LEFT JOIN se ON se.snap = sv.snap AND se.src = sv.v GROUP BY 1, 2")
def neighbor_sum_deletes(spark, sf_dir):
    """Neighbour sum of ones on a graph with deletes."""
    lineup = openings(spark, sf_dir)
    ones = lineup.edges.select(F.explode(F.array("src", "dst")).alias("v")).distinct().withColumn("p", F.lit(1.0))
    return neighbor_sum.run(lineup, ones).select("snap", "v", F.col("value").cast("long").alias("value"))


_RICHEST = "src AS (SELECT c_custkey AS source FROM customer WHERE c_mktsegment = 'BUILDING' AND c_custkey IN (SELECT v FROM sv) ORDER BY c_acctbal DESC, c_custkey LIMIT 1)"


@query(with_(SUCC, sql.timed(N), _RICHEST, sql.bfs(3), recursive=True) + "SELECT snap, source, v, dist FROM dist")
def find_then_bfs(spark, sf_dir):
    """The richest customer of a segment, then a search from it."""
    lineup = buyers(spark, sf_dir)
    alive = lineup.cohort().vertices.select("v")
    rich = load(spark, sf_dir, "customer").where("c_mktsegment = 'BUILDING'").select(F.col("c_custkey").alias("v"), "c_acctbal").join(alive, "v", "left_semi")
    return onehop.find_then_bfs(lineup, rich, F.col("c_acctbal").desc(), 3)


# PageRank

ITERS = 20
_PR = with_(SUCC, sql.timed(N), sql.pagerank(ITERS)) + f"SELECT snap, v, {RANK.format('rank')} FROM x{ITERS}"


def _ranks(df: DataFrame) -> DataFrame:
    return df.select("snap", "v", F.round("rank", 10).alias("rank"))


@query(_PR)
def pagerank_aligned(spark, sf_dir):
    """PageRank of all snapshots in one pass."""
    return _ranks(pagerank.run(buyers(spark, sf_dir), ITERS))


@query(with_(SUCC, sql.timed(64), sql.pagerank(ITERS)) + f"SELECT snap, v, {RANK.format('rank')} FROM x{ITERS}")
def pagerank64_aligned(spark, sf_dir):
    """64 snapshots in one pass, ranks as lane vectors."""
    return _ranks(pagerank.run(buyers(spark, sf_dir, 64), ITERS))


@query(with_(sql.open_at(OPEN_TIMES), sql.pagerank(10)) + f"SELECT snap, v, {RANK.format('rank')} FROM x10")
def pagerank_vectors_deletes(spark, sf_dir):
    """Lane vectors on a graph with deletes."""
    return _ranks(pagerank.run(openings(spark, sf_dir), 10, layout="vectors"))


@query(_PR)
def pagerank_sequential(spark, sf_dir):
    """One snapshot after another."""
    return _ranks(sequential.run(buyers(spark, sf_dir), lambda e: sequential.pagerank(e, ITERS)))


@query(_PR)
def pagerank_parallel(spark, sf_dir):
    """Snapshots side by side, every edge copied to each."""
    return _ranks(parallel.pagerank(buyers(spark, sf_dir), ITERS))


@query(_PR)
def pagerank_scatter_gather(spark, sf_dir):
    """Supersteps with written messages."""
    return _ranks(scatter_gather.run(buyers(spark, sf_dir), "pagerank", iters=ITERS))


_PR5 = with_(SUCC, sql.timed(N), sql.pagerank(5)) + f"SELECT snap, v, {RANK.format('rank')} FROM x5"


@query(_PR5)
def pagerank_generic_sql(spark, sf_dir):
    """Plain SQL per snapshot; five rounds, since each round nests the text of all before it."""
    return _ranks(generic_sql.pagerank(buyers(spark, sf_dir), 5))


@query(_PR)
def pagerank_jobs(spark, sf_dir):
    """Snapshots as jobs at the same time on disjoint slots."""
    return _ranks(sequential.run(buyers(spark, sf_dir), lambda e: sequential.pagerank(e, ITERS), threads=4))


@query(with_(SUCC, sql.timed(N), sql.pagerank(ITERS, spread=True)) + f"SELECT snap, v, {RANK.format('rank')} FROM x{ITERS}")
def pagerank_spread(spark, sf_dir):
    """Rank of vertices without out-edges is given to all."""
    return _ranks(pagerank.run(buyers(spark, sf_dir), ITERS, dangling="spread"))


@query(with_(SUCC, sql.timed(N), sql.pagerank_tol(ITERS, 0.001)) + f"SELECT snap, v, {RANK.format('rank')} FROM final")
def pagerank_tol(spark, sf_dir):
    """Every lane stops when its own ranks have settled."""
    return _ranks(pagerank.run(buyers(spark, sf_dir), ITERS, tol=0.001))


@query(with_(sql.open_at(OPEN_TIMES), sql.pagerank(10)) + f"SELECT snap, v, {RANK.format('rank')} FROM x10")
def pagerank_deletes(spark, sf_dir):
    """PageRank on a graph with deletes."""
    return _ranks(pagerank.run(openings(spark, sf_dir), 10))


@query(_PR5)
def pagerank_rewritten(spark, sf_dir):
    """PageRank from the single-snapshot program, rewritten and lowered."""
    from snaplane.ir import lower, programs, rules

    tree = rules.rewrite(programs.pagerank(5))
    return _ranks(lower.run(tree, buyers(spark, sf_dir), {})["x"].withColumnRenamed("value", "rank"))


# Triangles

_TRI = with_(sql.trade(), sql.timed(16), sql.closed_born()) + "SELECT snap, (SELECT count(*) FROM tb WHERE born <= snap) AS triangles FROM snaps"


@query(_TRI)
def triangles_global(spark, sf_dir):
    """Triangles of every snapshot by and-ed masks."""
    return triangles.count(traders(spark, sf_dir, 16))


@query(_TRI)
def triangles_born(spark, sf_dir):
    """The same from when each triangle comes into being."""
    return triangles.count(traders(spark, sf_dir, 16), method="born")


@query(_TRI)
def triangles_list(spark, sf_dir):
    """The same from sorted neighbour lists."""
    return triangles.count(traders(spark, sf_dir, 16), method="lists")


_TRI4 = with_(SUCC, sql.timed(N), sql.closed_born()) + "SELECT snap, (SELECT count(*) FROM tb WHERE born <= snap) AS triangles FROM snaps"


@query(_TRI4)
def triangles_scatter_gather(spark, sf_dir):
    """Neighbour lists sent along every edge."""
    return scatter_gather.run(buyers(spark, sf_dir), "triangles")


@query(_TRI4)
def triangles_sequential(spark, sf_dir):
    """One snapshot after another."""
    return sequential.run(buyers(spark, sf_dir), sequential.triangles)


@query(_TRI4)
def triangles_parallel(spark, sf_dir):
    """Snapshots side by side."""
    return parallel.triangles(buyers(spark, sf_dir))


@query(_TRI4)
def triangles_generic_sql(spark, sf_dir):
    """Plain SQL per snapshot."""
    return generic_sql.triangles(buyers(spark, sf_dir))


@query(with_(SUCC, sql.timed(N), sql.closed_born()) + "SELECT snap, v, count(*) AS triangles FROM (SELECT unnest([i, j, k]) AS v, born FROM tb) JOIN snaps ON born <= snap GROUP BY 1, 2")
def triangles_vertex(spark, sf_dir):
    """Triangles through every vertex."""
    return triangles.count(buyers(spark, sf_dir), "vertex")


@query(with_(sql.open_at(OPEN_TIMES), sql.closed()) + "SELECT snap, (SELECT count(*) FROM tri t WHERE t.snap = s.snap) AS triangles FROM snaps s")
def triangles_deletes(spark, sf_dir):
    """A bipartite graph with deletes has none."""
    return triangles.count(openings(spark, sf_dir))


# Searches

_BFS = with_(SUCC, sql.timed(8), sql.sources(40), sql.bfs(4), recursive=True) + "SELECT snap, source, v, dist FROM dist"


def _search(spark, sf_dir, direction):
    lineup = buyers(spark, sf_dir, 8)
    return bfs.run(lineup, bfs.pick_sources(lineup, 40), 4, direction)


@query(_BFS)
def bfs4_push(spark, sf_dir):
    """Four hops from 40 sources, pushing."""
    return _search(spark, sf_dir, "push")


@query(_BFS)
def bfs4_pull(spark, sf_dir):
    """The same, pulling."""
    return _search(spark, sf_dir, "pull")


@query(_BFS)
def bfs4_switch(spark, sf_dir):
    """One decision for all lanes on each level."""
    return _search(spark, sf_dir, "cohort")


@query(_BFS)
def bfs4_per_lane(spark, sf_dir):
    """Every lane decides for itself."""
    return _search(spark, sf_dir, "per_lane")


@query(_BFS)
def bfs_born_labels(spark, sf_dir):
    """Earliest-snapshot labels in place of masks."""
    lineup = buyers(spark, sf_dir, 8)
    return bfs.run_born(lineup, bfs.pick_sources(lineup, 40), 4)


@query(_BFS)
def bfs4_sequential(spark, sf_dir):
    """One snapshot after another."""
    lineup = buyers(spark, sf_dir, 8)
    start = bfs.pick_sources(lineup, 40)
    return sequential.run(lineup, lambda e: sequential.bfs(e, start, 4))


@query(_BFS)
def bfs4_parallel(spark, sf_dir):
    """Snapshots side by side."""
    lineup = buyers(spark, sf_dir, 8)
    return parallel.bfs(lineup, bfs.pick_sources(lineup, 40), 4)


@query(with_(SUCC, sql.timed(8), sql.sources(1), sql.bfs(3), recursive=True) + "SELECT sv.snap, sv.v, coalesce(d.dist, 1000000) AS dist FROM sv LEFT JOIN dist d ON d.snap = sv.snap AND d.v = sv.v")
def bfs_rewritten(spark, sf_dir):
    """Levels of one source from the single-snapshot program, rewritten lane-wise and lowered; what is out of reach is far."""
    from snaplane.ir import lower, programs, rules

    lineup = buyers(spark, sf_dir, 8)
    tree = rules.rewrite(programs.reach(bfs.pick_sources(lineup, 1).first()["source"], 3))
    return lower.run(tree, lineup, {})["d"].select("snap", "v", F.col("value").cast("long").alias("dist"))


@query(with_(HAND, sql.timed(N), sql.sources(40), sql.bfs(12), recursive=True) + "SELECT snap, source, v, dist FROM dist")
def bfs_unbounded(spark, sf_dir):
    """Searches until nothing new is found."""
    lineup = handoffs(spark, sf_dir)
    return bfs.run(lineup, bfs.pick_sources(lineup, 40), None, "push")


@query(with_(sql.open_at(OPEN_TIMES), sql.sources(10, "bfs", "spans"), sql.bfs(2), recursive=True) + "SELECT snap, source, v, dist FROM dist")
def bfs_deletes(spark, sf_dir):
    """Searches on a graph with deletes."""
    lineup = openings(spark, sf_dir)
    start = graphs.open_orders(spark, sf_dir).edges.select(F.col("src").alias("source")).distinct()
    from snaplane.plans.snapshots import hash_order

    return bfs.run(lineup, start.orderBy(hash_order("bfs", "source"), "source").limit(10), 2, "push")


_CLOSE = "SELECT snap, source AS v, CAST(sum(dist) AS BIGINT) AS sum_dist, count(*) FILTER (WHERE dist > 0) AS reached, round(CASE WHEN count(*) FILTER (WHERE dist > 0) > 0 THEN sum(dist) / (count(*) FILTER (WHERE dist > 0))::DOUBLE END, 10) AS closeness FROM dist {where} GROUP BY 1, 2"
_CLOSE_ALL = with_(HAND, sql.timed(N), "src AS (SELECT DISTINCT v AS source FROM sv)", sql.bfs(12), recursive=True) + _CLOSE.format(where="")


def _rounded(df: DataFrame) -> DataFrame:
    return df.withColumn("closeness", F.round("closeness", 10))


@query(_CLOSE_ALL)
def closeness_aligned(spark, sf_dir):
    """Mean distance to all vertices reached, all lanes at once."""
    return _rounded(closeness.run(handoffs(spark, sf_dir)))


@query(_CLOSE_ALL)
def closeness_scatter_gather(spark, sf_dir):
    """The same in supersteps with written messages."""
    return _rounded(scatter_gather.run(handoffs(spark, sf_dir), "closeness"))


@query(_CLOSE_ALL)
def closeness_sequential(spark, sf_dir):
    """The same, one snapshot after another."""
    return _rounded(sequential.run(handoffs(spark, sf_dir), sequential.closeness))


@query(_CLOSE_ALL)
def closeness_parallel(spark, sf_dir):
    """The same, snapshots side by side."""
    return _rounded(parallel.closeness(handoffs(spark, sf_dir)))


@query(with_(HAND, sql.timed(N), "src AS (SELECT DISTINCT v AS source FROM sv ORDER BY md5('closeness|' || v), v LIMIT 20)", sql.bfs(12), recursive=True) + _CLOSE.format(where=""))
def closeness_sampled(spark, sf_dir):
    """Closeness of 20 vertices in hashed order."""
    return _rounded(closeness.run(handoffs(spark, sf_dir), sample=20))


DFS_SQL = with_(SUCC, sql.timed(N), sql.sources(40, "dfs"), sql.dfs(10), recursive=True) + "SELECT snap, source, v, ord, depth, parent FROM done"


def _deep(spark, sf_dir, stack):
    lineup = buyers(spark, sf_dir)
    return dfs.run(lineup, bfs.pick_sources(lineup, 40, "dfs"), 10, stack)


@query()
def dfs10_shared(spark, sf_dir):
    """Ten hops depth-first with one stack for all lanes. SQL takes minutes for whole tables: DFS_SQL checks it in tests."""
    return _deep(spark, sf_dir, "shared")


@query()
def dfs10_private(spark, sf_dir):
    """The same with one stack per lane."""
    return _deep(spark, sf_dir, "private")


@query()
def dfs10_sequential(spark, sf_dir):
    """The same, one snapshot after another by the ordinary search."""
    lineup = buyers(spark, sf_dir)
    start = bfs.pick_sources(lineup, 40, "dfs")
    return sequential.run_lanes(lineup, lambda g: dfs.lanes(g, start, 10))


@query()
def stack_footprint(spark, sf_dir):
    """Bytes and steps of both kinds of stack."""
    lineup = buyers(spark, sf_dir)
    return dfs.cost(lineup.cohort(), bfs.pick_sources(lineup, 40, "dfs"))


_SCC = "SELECT x.snap, x.a AS v, min(x.b) AS component FROM reach x JOIN reach y ON x.snap = y.snap AND x.a = y.b AND x.b = y.a GROUP BY 1, 2"


@query(with_(SUCC, sql.timed(N), sql.closure(), recursive=True) + _SCC)
def scc_lockstep(spark, sf_dir):
    """Strongly connected components of all lanes in one numbering."""
    return scc.run(buyers(spark, sf_dir), "lockstep")


@query(with_(HAND, sql.timed(16), sql.closure(), recursive=True) + _SCC)
def scc_tarjan(spark, sf_dir):
    """The same side by side: a task per lane, nothing shared."""
    return scc.run(handoffs(spark, sf_dir, 16), "tarjan")


@query(with_(HAND, sql.timed(N), sql.closure(), recursive=True) + _SCC)
def scc_sequential(spark, sf_dir):
    """The same, one snapshot after another."""
    return sequential.run_lanes(handoffs(spark, sf_dir), lambda g: scc.lanes(g, "tarjan"))


@query(with_(sql.trade(), sql.timed(N)) + "SELECT snap, v, v AS component FROM sv")
def scc_trade_directed(spark, sf_dir):
    """An undirected graph read as directed, without back edges: customers buy parts, parts have suppliers, none leads back."""
    return scc.run(traders(spark, sf_dir), "lockstep")


@query(with_(SUCC, sql.timed(16)) + "SELECT 0 AS first, CAST((SELECT count(*) FROM se) AS BIGINT) AS read_lanes, CAST((SELECT count(*) FROM sv) AS BIGINT) AS entered_lanes")
def scc_divergence(spark, sf_dir):
    """What all lanes do in the lockstep numbering, each edge and vertex once per lane; ``scc.steps`` adds how few steps they took."""
    return scc.steps(buyers(spark, sf_dir, 16)).select("first", "read_lanes", "entered_lanes")


@query()
def divergence(spark, sf_dir):
    """Steps shared by lanes of the depth-first algorithms: mean lanes a step, of 16."""
    lineup = buyers(spark, sf_dir, 16)
    deep = dfs.cost(lineup.cohort(), bfs.pick_sources(lineup, 40, "dfs"), stacks=("shared",))
    deep = deep.agg(F.lit("dfs").alias("algorithm"), F.sum("pops").alias("steps"), F.sum("pop_lanes").alias("lane_steps"))
    strong = scc.steps(lineup).select(F.lit("scc").alias("algorithm"), (F.col("entered") + F.col("read")).alias("steps"), (F.col("entered_lanes") + F.col("read_lanes")).alias("lane_steps"))
    return deep.unionByName(strong).withColumn("mean_lanes", F.round(F.col("lane_steps") / F.col("steps"), 6))


@query(with_(HAND, sql.timed(N), sql.closure(), recursive=True) + _SCC)
def scc_reach(spark, sf_dir):
    """The same by spreading least ids both ways, all lanes at once."""
    return scc.run(handoffs(spark, sf_dir), "reach")


@query()
def scc_reach_succession(spark, sf_dir):
    """The same on the whole succession graph."""
    return scc.run(buyers(spark, sf_dir), "reach")


_SPREAD = ", ".join(
    ["both_ways AS MATERIALIZED (SELECT snap, src, dst FROM se UNION SELECT snap, dst, src FROM se)", "c0 AS MATERIALIZED (SELECT snap, v, v AS c FROM sv)"]
    + [f"c{k} AS MATERIALIZED (SELECT snap, v, min(c) AS c FROM (SELECT * FROM c{k - 1} UNION ALL SELECT w.snap, w.dst, x.c FROM c{k - 1} x JOIN both_ways w ON w.snap = x.snap AND w.src = x.v) GROUP BY 1, 2)" for k in range(1, 21)]
)


@query(with_(SUCC, sql.timed(N), _SPREAD) + "SELECT snap, v, c AS component FROM c20")
def components_series(spark, sf_dir):
    """Connected components of every snapshot."""
    return components.run(buyers(spark, sf_dir))


@query(
    with_(SUCC, "u AS (SELECT DISTINCT least(src, dst) AS a, greatest(src, dst) AS b FROM e), d AS (SELECT v, count(*) AS k FROM (SELECT a AS v FROM u UNION ALL SELECT b FROM u) GROUP BY v)")
    + "SELECT 0 AS superstep, CAST(sum(k) AS BIGINT) AS messages, CAST(sum(k * (20 + 12 * k)) AS BIGINT) AS bytes FROM d"
)
def message_stats(spark, sf_dir):
    """Messages and bytes per superstep of the triangle count: every vertex sends its list along every edge."""
    return scatter_gather.message_stats(buyers(spark, sf_dir), "triangles")


# Trends

_DEG = with_(SUCC, sql.timed(8), "d AS (SELECT snap, src AS v, count(*) AS degree FROM se GROUP BY 1, 2)")


def _degree(spark, sf_dir) -> DataFrame:
    return degrees.run(buyers(spark, sf_dir, 8)).where("degree > 0")


@query(_DEG + "SELECT snap, v, degree, CAST(row_number() OVER (PARTITION BY snap ORDER BY degree DESC, v) AS INTEGER) AS place FROM d")
def rank_series(spark, sf_dir):
    """Rank of every vertex in every snapshot."""
    return trends.rank_series(_degree(spark, sf_dir), "degree")


@query(_DEG + "SELECT snap, v, degree, degree - lag(degree) OVER w AS delta, degree - first_value(degree) OVER w AS since_first FROM d WINDOW w AS (PARTITION BY v ORDER BY snap)")
def delta_series(spark, sf_dir):
    """Changes of degree."""
    return trends.delta_series(_degree(spark, sf_dir), "degree")


@query(with_(SUCC, sql.timed(N), sql.pagerank(10)) + "SELECT v, round(old, 10) AS old, round(new, 10) AS new, round(new - old, 10) AS gain FROM (SELECT v, max(CASE WHEN snap = 0 THEN rank END) AS old, max(CASE WHEN snap = 3 THEN rank END) AS new FROM x10 GROUP BY v) WHERE old IS NOT NULL AND new IS NOT NULL ORDER BY new - old DESC, v LIMIT 10")
def risers(spark, sf_dir):
    """Whose PageRank rose most."""
    found = trends.risers(pagerank.run(buyers(spark, sf_dir), 10), "rank", 10, 0, N - 1)
    return found.select("v", *[F.round(c, 10).alias(c) for c in ("old", "new", "gain")])


@query(with_(SUCC, sql.timed(8), sql.pagerank(ITERS)) + ", r AS (SELECT snap, v, round(rank, 11) AS rank FROM x20) SELECT * FROM (SELECT snap, v, rank, CAST(row_number() OVER (PARTITION BY snap ORDER BY rank DESC, v) AS INTEGER) AS place FROM r) WHERE place <= 50")
def importance_places(spark, sf_dir):
    """The fifty vertices of highest PageRank in every snapshot."""
    ranks = pagerank.run(buyers(spark, sf_dir, 8), ITERS).withColumn("rank", F.round("rank", 11))
    return trends.rank_series(ranks, "rank").where("place <= 50")


@query(_DEG + "SELECT v, count(*) AS times FROM (SELECT snap, v, row_number() OVER (PARTITION BY snap ORDER BY degree DESC, v) AS place FROM d) WHERE place <= 20 GROUP BY v HAVING count(*) >= 8")
def always_top(spark, sf_dir):
    """Vertices among the first 20 in all snapshots."""
    return trends.always_top(_degree(spark, sf_dir), "degree", 20)


@query(_DEG + "SELECT v, round(regr_slope(degree, snap), 8) AS slope FROM d GROUP BY v HAVING count(*) > 1")
def trend_fit(spark, sf_dir):
    """Slope of every vertex's degree."""
    rows = _degree(spark, sf_dir)
    return trends.trend_fit(rows, "degree").where("slope is not null").select("v", F.round("slope", 8).alias("slope"))


@query(_DEG + "SELECT snap, v, degree, round(avg(degree) OVER w, 8) AS mean, round(stddev_pop(degree) OVER w, 8) AS spread FROM d WINDOW w AS (PARTITION BY v ORDER BY snap ROWS BETWEEN 2 PRECEDING AND CURRENT ROW)")
def smooth_series(spark, sf_dir):
    """Moving mean over three snapshots."""
    return trends.smooth(_degree(spark, sf_dir), "degree", 3).select("snap", "v", "degree", F.round("mean", 8).alias("mean"), F.round("spread", 8).alias("spread"))


@query(_DEG + ", s AS (SELECT snap, avg(degree) AS m, stddev_pop(degree) AS sd FROM d GROUP BY 1) SELECT d.snap, v, degree, round((degree - m) / sd, 6) AS z FROM d JOIN s USING (snap) WHERE abs((degree - m) / sd) >= 2")
def outliers(spark, sf_dir):
    """Vertices far from their snapshot's mean."""
    return trends.outliers(_degree(spark, sf_dir), "degree", 2.0).withColumn("z", F.round("z", 6))


_DIMS = "dims AS (SELECT c_custkey AS v, r_name, n_name FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)"


def _geography(spark, sf_dir) -> DataFrame:
    nations = load(spark, sf_dir, "nation").join(load(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return load(spark, sf_dir, "customer").join(F.broadcast(nations), F.col("c_nationkey") == F.col("n_nationkey")).select(F.col("c_custkey").alias("v"), "r_name", "n_name")


@query(_DEG + f", {_DIMS} SELECT snap, r_name, n_name, CAST(sum(degree) AS BIGINT) AS total, count(*) AS vertices FROM d JOIN dims USING (v) GROUP BY ROLLUP (snap, r_name, n_name) HAVING snap IS NOT NULL")
def rollup_series(spark, sf_dir):
    """Degrees by region and nation, with subtotals."""
    return trends.rollup_series(_degree(spark, sf_dir), _geography(spark, sf_dir), "degree", "r_name", "n_name")


@query(_DEG + f", {_DIMS} SELECT snap, r_name, n_name, CAST(sum(degree) AS BIGINT) AS total, count(*) AS vertices, CAST(grouping_id(snap, r_name, n_name) AS BIGINT) AS level FROM d JOIN dims USING (v) GROUP BY CUBE (snap, r_name, n_name) HAVING snap IS NOT NULL")
def cube_series(spark, sf_dir):
    """Degrees by every subset of the dimensions."""
    return trends.cube_series(_degree(spark, sf_dir), _geography(spark, sf_dir), "degree", "r_name", "n_name")


@query()
def cluster_series(spark, sf_dir):
    """Clusters of degree series."""
    return trends.cluster_series(_degree(spark, sf_dir), "degree", 8, 4)


@query(
    with_(SUCC, sql.timed(8), "marks AS (SELECT CAST(range AS INTEGER) AS snap, TIMESTAMP '2024-01-03' + INTERVAL (range * 4) DAY AS ts FROM range(7))")
    + "SELECT event_id, (SELECT max(snap) FROM marks m WHERE m.ts <= ev.ts) AS snap FROM events ev"
)
def as_of_snapshots(spark, sf_dir):
    """Each event with the latest of seven marks before it."""
    marks = spark.range(7).select(F.col("id").cast("int").alias("snap"), F.timestamp_micros(F.lit(micros_of("2024-01-03")) + F.col("id") * 4 * 86_400_000_000).alias("ts"))
    return trends.as_of(load(spark, sf_dir, "events"), marks).select("event_id", "snap")


@query(
    with_(SUCC, "u AS (SELECT DISTINCT least(src, dst) AS a, greatest(src, dst) AS b FROM e), tri AS (SELECT x.a AS i, x.b AS j, y.b AS k FROM u x JOIN u y ON x.b = y.a JOIN u z ON z.a = x.a AND z.b = y.b)")
    + "SELECT a, b FROM u EXCEPT (SELECT i, j FROM tri UNION SELECT j, k FROM tri UNION SELECT i, k FROM tri)"
)
def weak_edges(spark, sf_dir):
    """Pairs of the last snapshot in no triangle."""
    g = buyers(spark, sf_dir).cohort()
    return trends.weak_edges(triangles.undirected(g).select("a", "b"), triangles.closed(g))


# Paths

_FIRST = "first AS (SELECT src AS s FROM e GROUP BY src ORDER BY md5('bfs|' || src), src LIMIT 1)"
_WEIGHTED = ", ".join(
    ["w AS MATERIALIZED (SELECT snap, src, dst, CAST((src * 7 + dst * 3) % 10 + 1 AS DOUBLE) AS w FROM se)", "r0 AS MATERIALIZED (SELECT sv.snap, sv.v, 0.0::DOUBLE AS dist FROM sv, first WHERE sv.v = first.s)"]
    + [f"r{k} AS MATERIALIZED (SELECT snap, v, min(dist) AS dist FROM (SELECT * FROM r{k - 1} UNION ALL SELECT r.snap, w.dst, r.dist + w.w FROM r{k - 1} r JOIN w ON w.snap = r.snap AND w.src = r.v) GROUP BY 1, 2)" for k in range(1, 26)]
)


@query(with_(SUCC, sql.timed(N), _FIRST, _WEIGHTED) + "SELECT snap, v, dist FROM r25")
def shortest_paths(spark, sf_dir):
    """Least path weights from one vertex, all lanes at once."""
    lineup = buyers(spark, sf_dir)
    weights = lineup.edges.select("src", "dst", ((F.col("src") * 7 + F.col("dst") * 3) % 10 + 1).cast("double").alias("w"))
    first = bfs.pick_sources(lineup, 1).first()["source"]
    return paths.sssp(lineup, first, weights)


def _betweenness_sql(levels: int) -> str:
    steps = ["l0 AS MATERIALIZED (SELECT sv.snap, source, v, 1.0::DOUBLE AS s FROM src JOIN sv ON sv.v = source)", "a0 AS MATERIALIZED (SELECT snap, source, v FROM l0)"]
    for k in range(1, levels + 1):
        steps.append(f"l{k} AS MATERIALIZED (SELECT l.snap, l.source, se.dst AS v, sum(l.s) AS s FROM l{k - 1} l JOIN se ON se.snap = l.snap AND se.src = l.v WHERE NOT EXISTS (SELECT 1 FROM a{k - 1} a WHERE a.snap = l.snap AND a.source = l.source AND a.v = se.dst) GROUP BY 1, 2, 3)")
        steps.append(f"a{k} AS MATERIALIZED (SELECT * FROM a{k - 1} UNION SELECT snap, source, v FROM l{k})")
    steps.append(f"d{levels} AS MATERIALIZED (SELECT snap, source, v, s, 0.0::DOUBLE AS d FROM l{levels})")
    for k in range(levels - 1, 0, -1):
        steps.append(f"d{k} AS MATERIALIZED (SELECT l.snap, l.source, l.v, l.s, coalesce(l.s * (SELECT sum((1 + n.d) / n.s) FROM se JOIN d{k + 1} n ON n.snap = se.snap AND n.v = se.dst WHERE se.snap = l.snap AND se.src = l.v AND n.source = l.source), 0) AS d FROM l{k} l)")
    every = " UNION ALL ".join(f"SELECT snap, v, d FROM d{k}" for k in range(1, levels + 1))
    return f"{', '.join(steps)}, every AS ({every})"


@query(with_(HAND, sql.timed(N), sql.sources(10), _betweenness_sql(6)) + "SELECT sv.snap, sv.v, round(coalesce(sum(d), 0), 8) AS betweenness FROM sv LEFT JOIN every ON every.snap = sv.snap AND every.v = sv.v GROUP BY 1, 2")
def betweenness_sampled(spark, sf_dir):
    """Shortest-path dependencies from ten sources."""
    lineup = handoffs(spark, sf_dir)
    found = paths.betweenness(lineup, bfs.pick_sources(lineup, 10))
    return found.select("snap", "v", F.round("betweenness", 8).alias("betweenness"))


@query(
    with_(SUCC, sql.timed(N), "src AS (SELECT src AS v FROM e GROUP BY src ORDER BY md5('bfs|' || src), src LIMIT 5)", sql.pagerank(0), "st AS (SELECT snap, count(*) AS k FROM src JOIN sv USING (v) GROUP BY 1)")
    + ", y0 AS (SELECT sv.snap, sv.v, d, CASE WHEN sv.v IN (SELECT v FROM src) THEN 1.0::DOUBLE / k ELSE 0 END AS b, CASE WHEN sv.v IN (SELECT v FROM src) THEN 1.0::DOUBLE / k ELSE 0 END AS rank FROM sv JOIN st USING (snap) LEFT JOIN deg USING (snap, v)), "
    + ", ".join(f"y{r} AS MATERIALIZED (SELECT y.snap, y.v, y.d, y.b, (1 - 0.8317::DOUBLE) * y.b + 0.8317::DOUBLE * coalesce(g.s, 0) AS rank FROM y{r - 1} y LEFT JOIN (SELECT se.snap, se.dst, sum(z.rank / z.d) AS s FROM se JOIN y{r - 1} z ON z.snap = se.snap AND z.v = se.src GROUP BY 1, 2) g ON g.snap = y.snap AND g.dst = y.v)" for r in range(1, 6))
    + " SELECT snap, v, round(rank, 8) AS rank FROM y5"
)
def pagerank_personalised(spark, sf_dir):
    """PageRank that returns to five chosen vertices; this damping leaves no exact halves to round."""
    lineup = buyers(spark, sf_dir)
    start = bfs.pick_sources(lineup, 5).select(F.col("source").alias("v"))
    return pagerank.run(lineup, 5, 0.8317, start=start).withColumn("rank", F.round("rank", 8))


# Relational operators


@query(
    "WITH s AS (SELECT o_custkey AS c, l_partkey AS p, o_orderdate AS lo, l_shipdate AS hi FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_shipdate > o_orderdate), w AS (SELECT CAST(range AS INTEGER) AS win, TIMESTAMP '1993-01-01' + INTERVAL (range * 100) DAY AS lo, TIMESTAMP '1993-01-31' + INTERVAL (range * 100) DAY AS hi FROM range(12)) SELECT win, c, p, count(*) AS spans FROM s JOIN w ON s.lo < w.hi AND w.lo < s.hi GROUP BY 1, 2, 3"
)
def spans_overlapping(spark, sf_dir):
    """Life spans of open orders that overlap twelve windows of 30 days."""
    rows = graphs._bought(spark, sf_dir, None).where("l_shipdate > o_orderdate")
    spans = rows.select(F.col("o_custkey").alias("c"), F.col("l_partkey").alias("p"), F.unix_micros(F.col("o_orderdate").cast("timestamp")).alias("lo"), F.unix_micros(F.col("l_shipdate").cast("timestamp")).alias("hi"))
    begin = F.lit(micros_of("1993-01-01")) + F.col("id") * 100 * relational.DAY
    windows = spark.range(12).select(F.col("id").cast("int").alias("win"), begin.alias("lo"), (begin + 30 * relational.DAY).alias("hi"))
    met = relational.overlap_join(spans, windows)
    return met.groupBy(F.col("r_win").alias("win"), "c", "p").agg(F.count(F.lit(1)).alias("spans"))


@query(with_(sql.open_at(OPEN_TIMES)) + "SELECT 'symmetric' AS how, src, dst FROM (SELECT src, dst FROM se WHERE snap = 0 EXCEPT SELECT src, dst FROM se WHERE snap = 1) UNION ALL SELECT 'symmetric', src, dst FROM (SELECT src, dst FROM se WHERE snap = 1 EXCEPT SELECT src, dst FROM se WHERE snap = 0) UNION ALL SELECT 'intersect', src, dst FROM (SELECT src, dst FROM se WHERE snap = 1 INTERSECT SELECT src, dst FROM se WHERE snap = 2)")
def snapshot_sets(spark, sf_dir):
    """Set operations between snapshots."""
    lineup = openings(spark, sf_dir)
    one = relational.set_operation(lineup, 0, 1, "symmetric").select(F.lit("symmetric").alias("how"), "src", "dst")
    return one.unionByName(relational.set_operation(lineup, 1, 2, "intersect").select(F.lit("intersect").alias("how"), "src", "dst"))


@query(_DEG + "SELECT snap, v, degree FROM d")
def pivot_round_trip(spark, sf_dir):
    """Degrees turned to a column per snapshot and back."""
    from snaplane.plans.results import to_wide

    return relational.unpivot_lanes(to_wide(_degree(spark, sf_dir), 8, "degree"), 8, "degree")


@query(with_(SUCC, sql.timed(N)) + "SELECT v FROM sv WHERE snap = 3 EXCEPT SELECT src FROM se WHERE snap = 3")
def dead_ends(spark, sf_dir):
    """Vertices of the last snapshot without out-edges."""
    return relational.without_out_edges(buyers(spark, sf_dir), N - 1)


@query(_DEG + f", {_DIMS} SELECT snap, r_name, n_name, CAST(sum(degree) AS BIGINT) AS total, CAST(grouping_id(snap, r_name, n_name) AS BIGINT) AS level FROM d JOIN dims USING (v) GROUP BY GROUPING SETS ((snap, r_name), (n_name), ())")
def grouping_series(spark, sf_dir):
    """Degrees by chosen sets of dimensions."""
    joined = _degree(spark, sf_dir).join(_geography(spark, sf_dir), "v").select("snap", "r_name", "n_name", "degree")
    return relational.grouping_sets(joined, "degree", ("snap", "r_name"), ("n_name",), ()).select("snap", "r_name", "n_name", "total", "level")


@query(with_(SUCC, "first AS (SELECT src AS s FROM e GROUP BY src ORDER BY md5('bfs|' || src), src LIMIT 1), r(v, hop) AS (SELECT s, 0 FROM first UNION SELECT e.dst, r.hop + 1 FROM r JOIN e ON e.src = r.v WHERE r.hop < 3)", recursive=True) + "SELECT v, min(hop) AS hop FROM r GROUP BY v")
def recursive_reach(spark, sf_dir):
    """Reach within three hops by a recursive query."""
    lineup = buyers(spark, sf_dir)
    return relational.recursive_reach(lineup.edges.select("src", "dst"), bfs.pick_sources(lineup, 1).first()["source"], 3)


@query(with_(SUCC) + "SELECT src, dst FROM e WHERE CAST(('0x' || substr(md5('sample|' || src || '|' || dst), 1, 8)) AS BIGINT) < CAST(0.25 * 4294967296 AS BIGINT)")
def hashed_sample(spark, sf_dir):
    """A quarter of the edges by hash."""
    return relational.hash_sample(graphs.succession(spark, sf_dir).edges.select("src", "dst"), 0.25, "src", "dst")


# Other graphs

_KNN = """near AS (SELECT a.vec_id AS src, b.vec_id AS dst, row_number() OVER (PARTITION BY a.vec_id ORDER BY round(list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 12) DESC, b.vec_id) AS r FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id)"""


@query(with_(_KNN) + "SELECT DISTINCT least(src, dst) AS src, greatest(src, dst) AS dst FROM near WHERE r <= 5")
def knn_graph(spark, sf_dir):
    """Links of vectors to their five nearest."""
    return graphs.knn(spark, sf_dir).edges.select("src", "dst")


_ID = "CAST(('0x' || substr(md5({0}), 1, 15)) AS BIGINT)"
_LINKS = f"raw AS (SELECT {_ID.format('url')} AS src, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS target FROM pages), e AS (SELECT DISTINCT src, {_ID.format('target')} AS dst FROM raw WHERE src <> {_ID.format('target')})"


@query(with_(_LINKS, sql.counted(N), sql.pagerank(10)) + f"SELECT snap, v, {RANK.format('rank')} FROM x10")
def page_link_pagerank(spark, sf_dir):
    """PageRank of pages whose links come in a hashed order."""
    return _ranks(pagerank.run(_line(graphs.page_links(spark, sf_dir), N), 10))


@query(
    with_(
        "ln AS (SELECT DISTINCT doc_id, line FROM (SELECT doc_id, trim(lower(unnest(string_split(text, chr(10)))), ' ') AS line FROM documents) WHERE length(line) >= 20)",
        "st AS (SELECT doc_id, min(doc_id) OVER (PARTITION BY line) AS m FROM ln), ed AS (SELECT DISTINCT doc_id AS a, m AS b FROM st WHERE doc_id <> m), sym AS (SELECT a, b FROM ed UNION SELECT b, a FROM ed)",
        "reach(a, b) AS (SELECT a, a FROM sym UNION SELECT r.a, s.b FROM reach r JOIN sym s ON s.a = r.b)",
        recursive=True,
    )
    + "SELECT a AS v, min(b) AS component FROM reach GROUP BY a"
)
def doc_line_components(spark, sf_dir):
    """Documents connected by shared lines."""
    return components.run(_line(graphs.doc_lines(spark, sf_dir), 1, 1.0, mode="count")).select("v", "component")


@query("SELECT src, dst, count(*) AS times, min(turn) AS first_turn FROM (SELECT role AS src, lead(role) OVER (PARTITION BY conv_id ORDER BY turn) AS dst, turn FROM conversations) WHERE dst IS NOT NULL GROUP BY 1, 2")
def role_turns(spark, sf_dir):
    """Transitions between roles of consecutive turns."""
    return graphs.turn_roles(spark, sf_dir).groupBy("src", "dst").agg(F.count(F.lit(1)).alias("times"), F.min("turn").alias("first_turn"))


@query(with_(SUCC, sql.timed(8)) + "SELECT snap, count(*) AS edges FROM se GROUP BY 1")
def sql_lane_functions(spark, sf_dir):
    """Lane functions called from SQL."""
    sqlfuncs.register(spark)
    buyers(spark, sf_dir, 8).edges.createOrReplaceTempView("lane_edges")
    return spark.sql("SELECT lane AS snap, count(*) AS edges FROM (SELECT explode(l) AS lane FROM (SELECT lane_list(lane_mask(born, 0, 8)) AS l FROM lane_edges)) GROUP BY lane")


# Streams


@query("SELECT CAST(ts AS DATE) AS day, event_type, count(*) AS events, count(DISTINCT event_id) AS distinct_events FROM events GROUP BY 1, 2")
def stream_snapshots(spark, sf_dir):
    """Daily snapshot counts of an event stream, replayed to its end."""
    from snaplane.streaming import replay

    return replay.daily_counts(spark, sf_dir)


@query(with_("ev AS (SELECT *, lead(user_id) OVER (PARTITION BY event_type ORDER BY ts, event_id) AS dst FROM events)") + "SELECT event_type, user_id AS src, dst, count(*) AS times FROM ev WHERE dst IS NOT NULL GROUP BY 1, 2, 3")
def stream_handoff(spark, sf_dir):
    """Consecutive users of an event type, by a stateful operator that keeps the last user."""
    from snaplane.streaming import replay

    return replay.handoff_counts(spark, sf_dir)


@query(
    "WITH x AS (SELECT user_id, ts, CASE WHEN ts >= lag(ts) OVER w + INTERVAL 6 HOUR OR lag(ts) OVER w IS NULL THEN 1 ELSE 0 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), y AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS s FROM x) SELECT user_id, min(ts) AS began, count(*) AS events FROM y GROUP BY user_id, s"
)
def stream_sessions(spark, sf_dir):
    """User sessions with gaps of six hours."""
    from snaplane.streaming import replay

    return replay.sessions(spark, sf_dir)


@query("WITH a AS (SELECT ts, event_id % 4 AS turn FROM events), m AS (SELECT t.turn, (SELECT max(ts) FROM a WHERE a.turn < t.turn) - INTERVAL 7 DAY AS mark FROM (SELECT DISTINCT turn FROM a) t) SELECT count(*) AS events, count(*) FILTER (WHERE ts < mark) AS late FROM a JOIN m USING (turn)")
def stream_late(spark, sf_dir):
    """Rows behind the watermark of a stream whose files come out of order, counted by the stream itself."""
    from snaplane.streaming import replay

    return replay.late_rows(spark, sf_dir)


@query(with_("days AS (SELECT user_id AS src, dst, epoch_us(t) // 86400000000 AS day FROM (SELECT user_id, lead(user_id) OVER w AS dst, lead(ts) OVER w AS t FROM events WINDOW w AS (PARTITION BY event_type, CAST(ts AS DATE) ORDER BY ts, event_id)) WHERE dst IS NOT NULL AND dst <> user_id)", "b AS (SELECT src, dst, min(day) AS day FROM days GROUP BY 1, 2)") + "SELECT CAST(day - (SELECT min(day) FROM b) AS INTEGER) AS snap, count(*) AS new_edges FROM b GROUP BY 1")
def stream_cohorts(spark, sf_dir):
    """Edges by first day, from cohorts run as the watermark closes days."""
    from snaplane.streaming import replay

    return replay.edges_by_day(spark, sf_dir)


def cohort_widths(spark: SparkSession, sf_dir: str, widths: tuple[int, ...] = (1, 3, 8)) -> list[DataFrame]:
    """The same search in cohorts of different widths, for tests."""
    lineup = buyers(spark, sf_dir, 8, 48)
    return [over_cohorts(lineup, lambda g: degrees.lanes(g), w) for w in widths]
