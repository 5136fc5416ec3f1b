"""Strategies against each other, laws of the results, boundary graphs, plans and measures."""

import datetime as dt

import pytest
from pyspark.sql import functions as F

from snaplane import queries as q
from snaplane.baselines import parallel, positional, scatter_gather, sequential
from snaplane.functions import lanes
from snaplane.ir import ast as A
from snaplane.ir import lower, programs, rules
from snaplane.measures import access, equivalence, similarity
from snaplane.operators import bfs, closeness, components, degrees, dfs, neighbor_sum, onehop, pagerank, scc, trends, triangles
from snaplane.plans.lanegraph import Lineup
from snaplane.plans.snapshots import choose_width, cohorts, kth_time, plan_snapshots
from snaplane.plans.temporal import snapshot_at, temporal_graph
from snaplane.sources import tables


def at(day):
    return dt.datetime(2024, 1, 1) + dt.timedelta(days=day)


def make(spark, rows, n, base=0.5, directed=True, **options):
    graph = temporal_graph(tables.edges_from_rows(spark, [(a, b, at(d)) for a, b, d in rows]), directed=directed)
    return Lineup(graph, plan_snapshots(graph, n, base, **options))


def rows(df, *names):
    return sorted(tuple(r[n] for n in names) for r in df.collect())


@pytest.fixture(scope="module")
def sparse(spark, small):
    return q.buyers(spark, small, 5, 45)


def test_masks_at_word_borders(spark):
    for width in (1, 63, 64):
        for born in (0, 1, 62, 63, 64, 65, 128, 255):
            got = spark.range(1).select(lanes.mask_from_born(F.lit(born), 0, width)).first()[0]
            want = sum(1 << i for i in range(width) if i >= born)
            assert got % (1 << 64) == want
    for lo, hi, first in ((0, 64, 0), (3, 5, 0), (60, 70, 64), (64, 128, 64), (10, 10, 0)):
        got = spark.range(1).select(lanes.mask_from_span(F.lit(lo), F.lit(hi), first, 64)).first()[0]
        assert got % (1 << 64) == sum(1 << i for i in range(64) if lo <= first + i < hi)
    row = spark.range(1).select(lanes.mask_from_list(F.array(F.lit(0), F.lit(63), F.lit(70))).alias("m")).select("m", lanes.members(F.col("m")).alias("l"), lanes.size(F.col("m")).alias("n")).first()
    assert row["l"] == [0, 63] and row["n"] == 2
    words = spark.range(1).select(lanes.words_from_born(F.lit(66), 0, 130).alias("w")).select(lanes.words_size("w").alias("n"), lanes.words_members(F.col("w"), 130).alias("l")).first()
    assert words["n"] == 64 and words["l"] == list(range(66, 130))


def test_cohorts_and_width():
    assert cohorts(130, 64) == [(0, 64), (64, 64), (128, 2)] and cohorts(0) == []
    assert choose_width(512) == 64 and choose_width(512, "range") == 256 and choose_width(2, "range") == 4
    assert choose_width(512, "memory", vertices=1000, memory=64_000, partitions=4) == 32


def test_order_statistic(spark):
    df = spark.createDataFrame([(x,) for x in (5, 5, 1, 10**15, 7, 7, 7)], "t_add long")
    assert [kth_time(df, k, 16) for k in range(1, 8)] == [1, 5, 5, 7, 7, 7, 10**15]


def test_ties_at_the_cut_join_the_first_snapshot(spark):
    lineup = make(spark, [(1, k, 0) for k in range(2, 12)] + [(2, 1, 9)], 3, 0.8)
    assert rows(lineup.edges.groupBy("born").count(), "born", "count") == [(0, 10), (2, 1)]


def test_count_plan_spreads_edges_evenly(spark):
    lineup = make(spark, [(1, k, 0) for k in range(2, 102)], 6, 0.5, mode="count")
    assert rows(lineup.edges.groupBy("born").count(), "born", "count") == [(0, 50), *[(i, 10) for i in range(1, 6)]]


def test_empty_and_lonely(spark):
    empty = make(spark, [], 3)
    ones = spark.createDataFrame([], "v long, p double")
    assert neighbor_sum.run(empty, ones).count() == 0 and degrees.run(empty).count() == 0
    lonely = make(spark, [(1, 2, 0), (5, 6, 9)], 3, 0.5)
    assert rows(components.run(lonely), "snap", "v", "component") == [(0, 1, 1), (0, 2, 1), (1, 1, 1), (1, 2, 1), (2, 1, 1), (2, 2, 1), (2, 5, 5), (2, 6, 5)]


def test_loops_and_parallel_edges(spark):
    graph = temporal_graph(tables.edges_from_rows(spark, [(1, 1, at(0)), (1, 2, at(5)), (1, 2, at(1)), (1, 2, at(3))]))
    assert [(r["src"], r["dst"], r["t_add"]) for r in graph.edges.collect()] == [(1, 2, int(at(1).replace(tzinfo=dt.timezone.utc).timestamp() * 1e6))]


def test_an_edge_that_comes_back(spark):
    made = tables.edges_from_rows(spark, [(1, 2, at(0), at(2)), (1, 2, at(4), at(6))])
    graph = temporal_graph(made, t_del="t_del")
    times = [int(at(d).replace(tzinfo=dt.timezone.utc).timestamp() * 1e6) for d in range(7)]
    lineup = Lineup(graph, plan_snapshots(graph, mode="at", times=times))
    assert rows(lineup.long_edges(), "snap") == [(0,), (1,), (4,), (5,)]
    assert [snapshot_at(graph, t)[1].count() for t in times] == [1, 1, 0, 0, 1, 1, 0]
    assert rows(similarity.deltas(lineup), "snap", "added", "removed") == [(1, 0, 0), (2, 0, 1), (3, 0, 0), (4, 1, 0), (5, 0, 0), (6, 0, 1)]


def test_rings_join(spark):
    lineup = make(spark, [(1, 2, 0), (2, 1, 0), (3, 4, 0), (4, 3, 0), (2, 3, 0), (4, 1, 9)], 2, 0.8)
    want = [(0, 1, 1), (0, 2, 1), (0, 3, 3), (0, 4, 3), (1, 1, 1), (1, 2, 1), (1, 3, 1), (1, 4, 1)]
    assert rows(scc.run(lineup, "tarjan"), "snap", "v", "component") == want
    assert rows(scc.run(lineup, "reach"), "snap", "v", "component") == want


def test_reach_agrees_with_kernel(spark, sparse):
    lineup = make(spark, [((i * 7) % 23, (i * 11 + i // 5) % 23, i % 6) for i in range(70)], 3)
    equivalence.assert_same(scc.run(lineup, "reach"), scc.run(lineup, "tarjan"))


def test_depth_limit_hides_what_is_met_deep_first(spark):
    lineup = make(spark, [(0, 1, 0), (1, 2, 0), (0, 2, 0), (2, 3, 0)], 1, 1.0)
    start = spark.createDataFrame([(0,)], "source long")
    assert rows(dfs.run(lineup, start, 2), "v", "ord", "depth") == [(0, 0, 0), (1, 1, 1), (2, 2, 2)]
    assert rows(bfs.run(lineup, start, 2, "push"), "v", "dist") == [(0, 0), (1, 1), (2, 1), (3, 2)]


def test_wide_cohorts_need_no_cut(spark, small):
    lineup = q.buyers(spark, small, 130, 45)
    ones = lineup.cohort().vertices.select("v", F.lit(1.0).alias("p"))
    wide = neighbor_sum.run(lineup, ones, width=130, layout="packed")
    equivalence.assert_same(wide, degrees.run(lineup).select("snap", "v", F.col("degree").cast("double").alias("value")))


def test_neighbor_sum_strategies(spark, sparse):
    prop = sparse.cohort().vertices.select("v", (F.col("v") % 97).cast("double").alias("p"))
    want = neighbor_sum.run(sparse, prop)
    for got in (
        neighbor_sum.run(sparse, prop, width=2), neighbor_sum.run(sparse, prop, layout="packed"), parallel.neighbor_sum(sparse, prop), positional.neighbor_sum(sparse, prop),
        sequential.run(sparse, lambda e: sequential.neighbor_sum(e, prop)),
    ):
        equivalence.assert_same(got, want)


def test_pagerank_strategies_and_mass(spark, sparse):
    want = pagerank.run(sparse, 6)
    equivalence.assert_same(pagerank.run(sparse, 6, width=2), want)
    equivalence.assert_same(parallel.pagerank(sparse, 6), want)
    equivalence.assert_same(scatter_gather.run(sparse, "pagerank", iters=6), want)
    for r in pagerank.run(sparse, 6, dangling="spread").groupBy("snap").agg(F.sum("rank").alias("s")).collect():
        assert r["s"] == pytest.approx(1.0)
    settled, rounds = pagerank.lanes(sparse.cohort(), 30, tol=0.02)
    assert max(rounds) < 30 and settled.count() == sparse.cohort().vertices.count()
    chosen = sparse.cohort(0, 1).vertices.select("v").orderBy("v").limit(1)
    personal = pagerank.run(sparse, 3, start=chosen)
    assert personal.where("rank > 0").count() < want.where("rank > 0").count()


def test_triangle_methods_and_growth(spark, small):
    lineup = q.buyers(spark, small, 5)
    want = triangles.count(lineup)
    for got in (triangles.count(lineup, method="born"), triangles.count(lineup, method="lists"), triangles.count(lineup, width=2), scatter_gather.run(lineup, "triangles"), sequential.run(lineup, sequential.triangles), parallel.triangles(lineup)):
        equivalence.assert_same(got, want)
    counts = [r["triangles"] for r in want.orderBy("snap").collect()]
    assert counts == sorted(counts)
    per = triangles.count(lineup, "vertex").groupBy("snap").agg((F.sum("triangles") / 3).cast("long").alias("triangles"))
    equivalence.assert_same(per, want)
    assert triangles.clustering(lineup).where("share < 0 or share > 1").count() == 0


def test_search_directions(spark, sparse):
    start = bfs.pick_sources(sparse, 6)
    want = bfs.run(sparse, start, 3, "push")
    for direction in ("pull", "cohort", "per_lane"):
        equivalence.assert_same(bfs.run(sparse, start, 3, direction), want)
    equivalence.assert_same(bfs.run_born(sparse, start, 3), want)
    equivalence.assert_same(sequential.run(sparse, lambda e: sequential.bfs(e, start, 3)), want)
    nearest = want.groupBy("source", "v").agg(F.max_by("dist", "snap").alias("last"), F.min_by("dist", "snap").alias("first"))
    assert nearest.where("last > first").count() == 0
    reads = access.frontier_reads(bfs.levels(sparse.cohort(), start, 3, "push"), sparse.cohort()).first()
    assert reads["independent"] >= reads["aligned"]


def test_direction_rule():
    assert bfs.decide(True, 1, 100, 1, 10) and not bfs.decide(True, 10, 100, 1, 10)
    assert bfs.decide(False, 0, 0, 1, 100) and not bfs.decide(False, 0, 0, 50, 100)


def test_closeness_blocks_and_modes(spark, small):
    lineup = q.handoffs(spark, small, 3, "purchase")
    want = closeness.run(lineup)
    equivalence.assert_same(closeness.run(lineup, blocks=3), want)
    equivalence.assert_same(scatter_gather.run(lineup, "closeness"), want)
    assert closeness.run(lineup, sample=2).select("v").distinct().count() == 2
    assert closeness.run(lineup, mode="harmonic").where("closeness < 0").count() == 0


def test_one_hop_example(spark):
    """v0 links to v1 and v3 in both snapshots and to v2 in the second: 7 visits alone, 4 shared."""
    lineup = make(spark, [(0, 1, 0), (0, 3, 0), (0, 2, 9)], 2, 0.6)
    masks = {r["v"]: r["mask"] for r in onehop.visit_lanes(lineup.cohort(), 0).collect()}
    assert masks == {0: 0b11, 1: 0b11, 2: 0b10, 3: 0b11}
    assert onehop.visit(lineup, 0).count() == 7
    assert access.counts(lineup).first().asDict() == {"independent": 5, "positional": 4, "aligned": 3}


def test_reads_are_ordered(spark, sparse):
    r = access.counts(sparse).first()
    assert r["independent"] >= r["positional"] >= r["aligned"]
    assert access.counts(sparse, "vertex").agg(F.sum("aligned")).first()[0] == r["aligned"]
    same = make(spark, [(0, 1, 0), (0, 2, 0)], 3, 1.0)
    assert access.counts(same).first().asDict() == {"independent": 6, "positional": 2, "aligned": 2}


def test_vertex_masks_hold_edge_masks(sparse):
    g = sparse.cohort()
    e, v = g.masked(g.edges), g.masked(g.vertices).withColumnRenamed("mask", "m")
    assert e.join(v, e["src"] == v["v"]).where(lanes.minus(F.col("mask"), F.col("m")) != F.lit(0)).count() == 0


def test_lowered_programs(spark, sparse):
    prop = sparse.cohort().vertices.select("v", (F.col("v") % 7).cast("double").alias("value"))
    got = lower.run(rules.rewrite(programs.neighbor_sum()), sparse, {"p": prop})["r"]
    equivalence.assert_same(got, neighbor_sum.run(sparse, prop.withColumnRenamed("value", "p")))
    got = lower.run(rules.rewrite(programs.degree_class(1)), sparse, {})["c"]
    equivalence.assert_same(got, degrees.run(sparse).select("snap", "v", (F.col("degree") > 1).cast("int").alias("value")))
    first = bfs.pick_sources(sparse, 1).first()["source"]
    got = lower.run(rules.rewrite(programs.reach(first, 2)), sparse, {})["d"].where("value < 1000")
    want = bfs.run(sparse, spark.createDataFrame([(first,)], "source long"), 2, "push")
    equivalence.assert_same(got.select("snap", "v", F.col("value").cast("int").alias("dist")), want.select("snap", "v", "dist"))


def test_what_cannot_be_lowered(sparse):
    for program in (programs.first_hub(2), programs.search(6)):
        with pytest.raises(lower.NotLowerable):
            lower.run(rules.rewrite(program), sparse, {})
    v, u = A.Var("v"), A.Var("u")
    bad = A.ForEach("l", "v", A.Vertices(), A.ForEach("m", "u", A.Neighbors(v), A.Assign(A.Prop("p", v), A.Op("+", (A.Prop("p", v), A.Prop("p", u))))))
    with pytest.raises(lower.NotLowerable, match="another turn"):
        lower.run(rules.rewrite((A.Func("main", (), A.Seq((bad, A.Return(A.Const(0))))),)), sparse, {})


def test_differences_are_found(spark):
    a = spark.createDataFrame([(1, 0.5)], "v long, x double")
    with pytest.raises(AssertionError):
        equivalence.assert_same(a, a.withColumn("x", F.lit(0.6)))


def test_plans(sparse, spark, small):
    from snaplane.sources.tables import load

    plan = sparse.cohort(0, 2).edges._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters" in plan and "born" in plan.split("PushedFilters")[1]
    state = pagerank.run(sparse, 1)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in state and "CartesianProduct" not in state
    scan = load(spark, small, "lineitem").where("l_quantity >= 48").select("l_partkey")._jdf.queryExecution().executedPlan().toString()
    assert "ReadSchema: struct<l_partkey:bigint,l_quantity:double>" in scan


def test_trends_on_a_small_series(spark):
    long = spark.createDataFrame([(s, v, float(v * s)) for s in range(4) for v in (1, 2, 3)], "snap int, v long, value double")
    assert rows(trends.risers(long, "value", 1, 0, 3), "v", "gain") == [(3, 9.0)]
    assert {r["v"]: r["slope"] for r in trends.trend_fit(long, "value").collect()} == {1: 1.0, 2: 2.0, 3: 3.0}
    assert rows(trends.smooth(long, "value", 2).where("v = 2"), "mean") == [(0.0,), (1.0,), (3.0,), (5.0,)]
    bent = long.withColumn("value", F.when(F.col("v") == 3, 4.0 - F.col("snap")).otherwise(F.col("value")))
    found = {r["v"]: r["cluster"] for r in trends.cluster_series(bent, "value", 4, 2).collect()}
    assert found[1] == found[2] != found[3]
