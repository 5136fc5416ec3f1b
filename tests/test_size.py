"""What large tables need: searches, components, triangles and counts that do not write one row per pair, wedge or lane."""

from __future__ import annotations

import os
import random
from itertools import combinations

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from snaplane.baselines import generic_sql, parallel, scatter_gather, sequential
from snaplane.kernels import forest, held_edges
from snaplane.measures import access, profile
from snaplane.operators import bfs, closeness, dfs, pagerank, scc, triangles
from snaplane.plans.lanegraph import Lineup
from snaplane.plans.snapshots import plan_snapshots
from snaplane.plans.temporal import TemporalGraph

N = 4


def _made(spark, vertices=90, edges=260, n=N, seed=3) -> tuple[Lineup, list[set]]:
    """A random growing graph, and each snapshot's edges."""
    rng = random.Random(seed)
    pairs = {}
    for _ in range(edges):
        a, b = rng.randrange(vertices), rng.randrange(vertices)
        if a != b:
            pairs.setdefault((a * 7, b * 7), rng.randrange(n))
    graph = TemporalGraph(spark.createDataFrame([(a, b, t, None) for (a, b), t in pairs.items()], "src long, dst long, t_add long, t_del long"))
    return Lineup(graph, plan_snapshots(graph, mode="at", times=list(range(n)))), [{e for e, t in pairs.items() if t <= s} for s in range(n)]


def _sums(edges: set) -> dict[int, tuple[int, int]]:
    out = {}
    for source in {v for e in edges for v in e}:
        dist, front = {source: 0}, [source]
        while front:
            front = sorted({b for a, b in edges if a in front and b not in dist})
            dist |= {b: max(dist.values()) + 1 for b in front}
        out[source] = (sum(dist.values()), len(dist) - 1)
    return out


def _never(*_, **__):
    raise AssertionError("one row per source and vertex")


def _closeness_is_right(rows, snapshots):
    expected = {(s, v): x for s, edges in enumerate(snapshots) for v, x in _sums(edges).items()}
    assert {(r["snap"], r["v"]): (r["sum_dist"], r["reached"]) for r in rows} == expected
    assert all(r["closeness"] == (r["sum_dist"] / r["reached"] if r["reached"] else None) for r in rows)


def test_closeness_searches_by_sets_of_sources(spark, monkeypatch):
    monkeypatch.setattr(closeness, "levels", _never)
    lineup, snapshots = _made(spark)
    _closeness_is_right(closeness.run(lineup).collect(), snapshots)
    _closeness_is_right(closeness.run(lineup, width=3).collect(), snapshots)


def test_closeness_side_by_side_searches_by_sets_of_sources(spark, monkeypatch):
    monkeypatch.setattr(parallel, "bfs", _never)
    lineup, snapshots = _made(spark)
    _closeness_is_right(parallel.closeness(lineup).collect(), snapshots)


def test_closeness_one_at_a_time_searches_by_sets_of_sources(spark, monkeypatch):
    monkeypatch.setattr(sequential, "bfs", _never)
    lineup, snapshots = _made(spark)
    _closeness_is_right(sequential.run(lineup, sequential.closeness).collect(), snapshots)


@pytest.mark.parametrize("words", [128, 4])
def test_scatter_gather_closeness_sends_sets_of_sources(spark, monkeypatch, words):
    monkeypatch.setattr(scatter_gather, "SET_WORDS", words, raising=False)
    lineup, snapshots = _made(spark, vertices=150, edges=400)
    written, send = [], scatter_gather.Messages.send

    def counted(box, *args):
        written.append((kept := send(box, *args)).count())
        return kept

    monkeypatch.setattr(scatter_gather.Messages, "send", counted)
    found, box = scatter_gather.closeness(lineup.cohort())
    _closeness_is_right(found.collect(), snapshots)
    edges = len(snapshots[-1])
    assert box.stats[0] == (0, edges, 32 * edges)
    assert words < 128 or max(written) <= edges < max(n for _, n, _ in box.stats)


def test_scatter_gather_closeness_writes_some_blocks_at_a_time(spark, monkeypatch):
    lineup, snapshots = _made(spark, vertices=70, edges=900)
    monkeypatch.setattr(scatter_gather, "SET_WORDS", 4)
    whole = scatter_gather.closeness(lineup.cohort())[1].table().collect()
    edges, written, send = len(snapshots[-1]), [], scatter_gather.Messages.send

    def counted(box, *args):
        written.append((kept := send(box, *args)).count())
        return kept

    monkeypatch.setattr(scatter_gather.Messages, "send", counted)
    monkeypatch.setattr(scatter_gather, "MESSAGE_BYTES", 8 * 4 * edges, raising=False)
    monkeypatch.setattr(scatter_gather, "KEPT_FRONTS", 2, raising=False)
    found, box = scatter_gather.closeness(lineup.cohort())
    _closeness_is_right(found.collect(), snapshots)
    assert box.table().collect() == whole and len(written) > len(whole)
    assert max(written) * 8 * 4 <= scatter_gather.MESSAGE_BYTES
    assert not [p for p in os.listdir(box.work.root.removeprefix("file:")) if p.startswith(("front", "state"))]


def test_distances_of_a_graph_search_by_sets_of_sources(spark, monkeypatch):
    monkeypatch.setattr(profile, "levels", _never)
    lineup, snapshots = _made(spark, n=1)
    row = profile.graph_profile(lineup.graph, "made", None).first()
    sums = _sums(snapshots[0]).values()
    assert row["mean_distance"] == pytest.approx(sum(s for s, _ in sums) / sum(n for _, n in sums))
    assert row["diameter"] == max(r["hop"] for r in bfs.levels(lineup.cohort(), lineup.cohort().vertices.selectExpr("v as source"), None).collect())


def test_components_of_graphs_beyond_a_task(spark, monkeypatch):
    """Cut into connected parts, and a part that is still too large by reach."""
    lineup, _ = _made(spark, vertices=120, edges=60, n=2)
    whole, steps = _labels(scc.run(lineup, "lockstep")), scc.steps(lineup).collect()
    monkeypatch.setattr(scc, "KERNEL_EDGES", 50)
    assert scc.steps(lineup).collect() == steps
    monkeypatch.setattr(scc, "KERNEL_EDGES", 10)
    assert _labels(scc.run(lineup, "tarjan")) == whole


def test_components_below_the_kernels_bound_are_cut_in_one_task(spark, monkeypatch):
    lineup, _ = _made(spark, vertices=120, edges=60, n=2)
    whole, steps = _labels(scc.run(lineup, "lockstep")), scc.steps(lineup).collect()
    monkeypatch.setattr(scc, "TASK_EDGES", 20, raising=False)
    monkeypatch.setattr(scc.components, "lanes", _never)
    parts = scc._parts(lineup.cohort())[0].select("part").distinct().count()
    assert parts > 1 and scc.steps(lineup).collect() == steps and _labels(scc.run(lineup, "lockstep")) == whole


@pytest.mark.parametrize("ends", [0, 1000])
def test_steps_of_a_connected_part_beyond_the_kernel(spark, monkeypatch, ends):
    """Whole, and cut into parts of which one is too large for the lockstep kernel."""
    lineup, _ = _made(spark, vertices=60, edges=150)
    whole = [scc.steps(lineup, single=s).collect() for s in (False, True)]
    monkeypatch.setattr(scc, "KERNEL_EDGES", 100)
    monkeypatch.setattr(scc, "WALK_ENDS", ends, raising=False)
    assert scc._parts(lineup.cohort())[1] is not None
    assert [scc.steps(lineup, single=s).collect() for s in (False, True)] == whole


@pytest.mark.parametrize("width", [1, 5, 64])
def test_walks_of_lanes_take_the_steps_of_the_lockstep(width):
    from snaplane.kernels import lane_walks, lockstep_scc

    for seed in range(8):
        rng = np.random.default_rng(seed)
        ends = np.unique(rng.integers(0, 40, (int(rng.integers(1, 200)), 2)), axis=0) * 7 - 90
        src, dst = ends.T.copy()
        mask = rng.integers(1, 1 << min(width, 62), len(src)) if seed % 2 else (-1 << rng.integers(0, width, len(src))) & (-1 if width == 64 else (1 << width) - 1)
        rows = [r["packed"] for b in held_edges.pack(pa.table({"src": src, "dst": dst, "mask": mask}).to_batches(max_chunksize=40)) for r in b.to_pylist()]
        walks, lockstep = lane_walks.LaneWalks(rows, width), lockstep_scc.Lockstep(src, dst, mask, width)
        label = lockstep.run()
        assert walks.run(keep=True) == lockstep.steps
        assert np.array_equal(np.stack(walks.labels, axis=1), label)


@pytest.mark.parametrize("step", [5, 1 << 20])
def test_pivots_settle_components_of_all_lanes(monkeypatch, step):
    from snaplane.kernels import peel, tarjan

    monkeypatch.setattr(peel, "STEP", step)
    rng = np.random.default_rng(4)
    src, dst, born = rng.integers(0, 50, 130) * 7 - 90, rng.integers(0, 50, 130) * 7 - 90, rng.integers(0, 64, 130)
    table = pa.table({"src": src, "dst": dst, "mask": np.array([-1 << int(b) for b in born])})
    rows = [r for b in peel.peel(held_edges.pack(table.to_batches(max_chunksize=40))) for r in b.to_pylist()]
    assert any(r["open"] for r in rows) and any(not r["open"] and r["src"] != r["dst"] for r in rows)
    for lane in range(64):
        here = [r for r in rows if r["mask"] >> lane & 1]
        found = [(r["src"], r["dst"]) for r in here if not r["open"]]
        left = np.array([(r["src"], r["dst"]) for r in here if r["open"]], np.int64).reshape(-1, 2).T
        found += zip(*(x.tolist() for x in tarjan.components(*left)), strict=True)
        assert sorted(found) == sorted(zip(*(x.tolist() for x in tarjan.components(src[born <= lane], dst[born <= lane])), strict=True))


def test_large_components_are_settled_in_one_task(spark, monkeypatch):
    """One connected graph: kernels for parts see only the edges that pivots leave open."""
    lineup, _ = _made(spark, vertices=70, edges=400, n=3)
    runs = [lambda m=m: scc.run(lineup, m) for m in ("lockstep", "tarjan")] + [lambda: sequential.run_lanes(lineup, lambda g: scc.lanes(g, "tarjan"))]
    whole, parts, asked = _labels(scc.run(lineup, "lockstep")), scc._parts, []
    monkeypatch.setattr(scc, "TASK_EDGES", 20)
    monkeypatch.setattr(scc, "_parts", lambda graph: asked.append(graph.edges.count()) or parts(graph))
    assert all(_labels(run()) == whole for run in runs)
    assert max(asked, default=0) < lineup.edges.count() / 2


def test_connected_parts_of_batches(monkeypatch):
    monkeypatch.setattr(forest, "HELD", 7)
    rng = np.random.default_rng(2)
    src, dst = rng.integers(0, 90, 60) * 5, rng.integers(0, 90, 60) * 5
    root = {v: v for v in (*src.tolist(), *dst.tolist())}
    for _ in root:
        for a, b in zip(src.tolist(), dst.tolist()):
            root[a] = root[b] = min(root[a], root[b])
    table = pa.table({"src": src, "dst": dst})
    found = [r for b in forest.contract(table.to_batches(max_chunksize=5)) for r in b.to_pylist()]
    assert {r["src"]: r["dst"] for r in found} == root and len(found) == len(root)
    assert list(forest.contract(iter([]))) == []


def test_steps_are_counted_by_the_kernel_for_lanes_left_alone(spark, monkeypatch):
    lineup, _ = _made(spark)
    rows = lineup.cohort().masked(lineup.cohort().edges).toPandas()
    work = scc.Lockstep(*(rows[c].to_numpy() for c in ("src", "dst", "mask")), N, False)
    work.run()
    table, asked, kernel = pa.Table.from_pandas(rows), [], scc.Lockstep
    monkeypatch.setattr(scc, "Lockstep", lambda *args: asked.append(args[-1]) or kernel(*args))
    got = scc._lockstep(0, N, False, True)(table).to_pylist()[0]
    assert asked == [True] and got["alone"] == 0
    assert all(got[k] == getattr(work.steps, k) for k in ("entered", "entered_lanes", "read", "read_lanes"))


def _labels(df):
    rows = [(r["snap"], r["v"], r["component"]) for r in df.collect()]
    assert len(rows) == len(set(rows))
    return set(rows)


@pytest.mark.parametrize("n", [4, 130])
def test_access_counts_make_one_row_an_edge(spark, monkeypatch, n):
    lineup, snapshots = _made(spark, n=n, vertices=20, edges=150)
    places = {(a, sorted(d for c, d in edges if c == a).index(b), b) for edges in snapshots for a, b in edges}
    monkeypatch.setattr(access, "neighbors", _never)
    assert access.counts(lineup).first()["positional"] == len(places)
    assert access.counts(lineup).first()["independent"] == sum(map(len, snapshots))
    assert {(r["v"], r["positional"]) for r in access.counts(lineup, "vertex").collect()} == {(v, sum(p[0] == v for p in places)) for v in {a for a, _ in snapshots[-1]}}


@pytest.mark.parametrize("bound", [10**6, 40])
def test_triangles_are_counted_inside_tasks(spark, monkeypatch, bound):
    monkeypatch.setattr(triangles, "TASK_EDGES", bound)
    lineup, snapshots = _made(spark, vertices=25, edges=250)
    want = []
    for edges in snapshots:
        near = {frozenset(e) for e in edges}
        want.append(sum({frozenset(p) for p in combinations(t, 2)} <= near for t in combinations(sorted({v for e in edges for v in e}), 3)))
    monkeypatch.setattr(triangles, "closed", _never)
    monkeypatch.setattr(triangles, "orient", _never)
    for found in (triangles.count(lineup, method="born"), triangles.count(lineup, method="lists"), parallel.triangles(lineup), sequential.run(lineup, sequential.triangles)):
        assert [r["triangles"] for r in sorted(found.collect(), key=lambda r: r["snap"])] == want


@pytest.mark.parametrize("options", [{}, {"dangling": "spread"}, {"tol": 0.01}])
def test_ranks_of_many_lanes_stay_in_tasks(spark, monkeypatch, options):
    """No vector is shuffled between rounds; where edges do not fit a task, joins give the same ranks."""
    lineup, _ = _made(spark, vertices=40, edges=150, n=20)
    vectors = pagerank.vectors
    monkeypatch.setattr(pagerank, "vectors", _never)
    got = {(r["snap"], r["v"]): r["rank"] for r in pagerank.run(lineup, 6, **options).collect()}
    monkeypatch.setattr(pagerank, "vectors", vectors)
    monkeypatch.setattr(pagerank, "HELD_EDGES", 10, raising=False)
    assert got == pytest.approx({(r["snap"], r["v"]): r["rank"] for r in pagerank.run(lineup, 6, **options).collect()}, abs=1e-12)


def test_triangle_tasks_read_edges_that_are_written_once(spark, monkeypatch):
    monkeypatch.setattr(triangles, "TASK_EDGES", 100)
    lineup, _ = _made(spark, vertices=25, edges=250, n=2)
    saved, save = {}, triangles.Scratch.save

    def noted(work, df, name, *folders):
        saved[name] = df.rdd.getNumPartitions()
        kept = save(work, df, name, *folders)
        if name == "cells":
            saved["edges"] = sum(len(triangles._unpack(bytes(r["packed"]))[0]) for r in kept.collect())
        return kept

    monkeypatch.setattr(triangles.Scratch, "save", noted)
    count = triangles.coloured_counts(triangles.undirected(lineup.cohort()).withColumn("snap", F.lit(0)))
    assert saved["edges"] == triangles.undirected(lineup.cohort()).count()
    assert saved["found-0"] > 10  # tasks side by side
    assert sum(r["n"] for r in count.collect()) == triangles.closed(lineup.cohort()).count()


@pytest.mark.parametrize("held", [1 << 21, 60])
def test_generic_sql_triangles_shuffle_no_wedges(spark, monkeypatch, held):
    """Plain SQL by three colours a job: no join has an exchange below it, and of counts alone none above."""
    monkeypatch.setattr(generic_sql, "HELD", held, raising=False)
    lineup, snapshots = _made(spark, vertices=25, edges=250, n=2)
    want = []
    for edges in snapshots:
        near = {frozenset(e) for e in edges}
        want.append(sum({frozenset(p) for p in combinations(t, 2)} <= near for t in combinations(sorted({v for e in edges for v in e}), 3)))
    plans, run = [], type(spark).sql

    def noted(session, text, *args, **options):
        out = run(session, text, *args, **options)
        plans.append(out._jdf.queryExecution().executedPlan().toString())
        return out

    monkeypatch.setattr(type(spark), "sql", noted)
    found = generic_sql.triangles(lineup).collect()
    assert [r["triangles"] for r in sorted(found, key=lambda r: r["snap"])] == want
    joined = [p for p in plans if "Join" in p]
    assert joined and not any("Exchange" in p for p in joined) and all("ShuffledHashJoin" in p for p in joined)


@pytest.mark.parametrize("stack", ["shared", "private"])
def test_depth_first_tasks_hold_packed_edges(spark, monkeypatch, stack):
    """No ball is looked for by joins; where edges do not fit a task, balls give the same rows."""
    lineup, _ = _made(spark)
    sources = spark.createDataFrame([(7 * v,) for v in range(12)] + [(1,)], "source long")
    order = ["snap", "source", "v", "ord", "depth", "parent"]
    monkeypatch.setattr(dfs, "HELD_EDGES", 10, raising=False)
    balls, paid = dfs.run(lineup, sources, 4, stack).select(order).collect(), dfs.cost(lineup.cohort(), sources, 4).collect()
    monkeypatch.setattr(dfs, "HELD_EDGES", 10**6, raising=False)
    monkeypatch.setattr(dfs, "levels", _never)
    monkeypatch.setattr(dfs, "TASKS", 3, raising=False)
    assert sorted(dfs.run(lineup, sources, 4, stack).select(order).collect(), key=str) == sorted(balls, key=str)
    assert {tuple(r) for r in dfs.cost(lineup.cohort(), sources, 4).collect()} == {tuple(r) for r in paid}


def test_held_edges_give_neighbours_in_order():
    edges = held_edges.HeldEdges(700)
    rng = np.random.default_rng(5)
    src, dst, mask = rng.integers(0, 9, 700), rng.integers(-5, 1 << 40, 700), np.concatenate([np.arange(350), -1 - np.arange(350)])
    for at in (slice(0, 100), slice(100, 100), slice(100, 700)):
        edges.add(src[at], dst[at], mask[at])
    near = held_edges.Neighbours(edges)
    for v in range(10):
        assert list(near.get(v)) == sorted((d, m & held_edges.FULL) for s, d, m in zip(src.tolist(), dst.tolist(), mask.tolist()) if s == v)
