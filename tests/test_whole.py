"""Depth-first queries against SQL, and kernels of all lanes against each lane by itself."""

import random

import duckdb
import numpy as np
import pytest

from snaplane import queries as q
from snaplane.kernels import dfs as dfs_kernel
from snaplane.kernels.lockstep_scc import Lockstep
from snaplane.kernels.tarjan import components
from snaplane.operators import pagerank, scc
from tests.test_oracles import TABLES, plain


@pytest.fixture(scope="module")
def db(small):
    con = duckdb.connect()
    for t in TABLES.split():
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{small}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", ["dfs10_shared", "dfs10_private", "dfs10_sequential"])
def test_depth_first_queries_equal_sql(spark, db, small, name):
    found = db.execute(q.DFS_SQL)
    names = [d[0] for d in found.description]
    cols = sorted(names)
    df = q.QUERIES[name](spark, small)
    got = sorted((tuple(plain(r[c]) for c in cols) for r in df.collect()), key=repr)
    assert got == sorted((tuple(plain(r[names.index(c)]) for c in cols) for r in found.fetchall()), key=repr)


def random_lanes(rng, n, m, width):
    pairs = sorted({(rng.randrange(n), rng.randrange(n)) for _ in range(m)})
    pairs = [p for p in pairs if p[0] != p[1]]
    masks = [rng.randrange(1, 1 << width) for _ in pairs]
    return np.array([p[0] for p in pairs]), np.array([p[1] for p in pairs]), np.array(masks, np.uint64).view(np.int64)


@pytest.mark.parametrize("single", [True, False])
@pytest.mark.parametrize("width", [1, 3, 64])
def test_lockstep_components_equal_each_lane_alone(width, single):
    rng = random.Random(width)
    for n, m in ((2, 2), (8, 12), (30, 60), (60, 70), (60, 240)):
        src, dst, mask = random_lanes(rng, n, m, width)
        work = Lockstep(src, dst, mask, width, single)
        label = work.run()
        for lane in range(width):
            mine = (mask.view(np.uint64) >> np.uint64(lane) & np.uint64(1)).astype(bool)
            ids, want = components(src[mine], dst[mine])
            alive = np.flatnonzero(label[:, lane] >= 0)
            assert work.ids[alive].tolist() == ids.tolist() and work.ids[label[alive, lane]].tolist() == want.tolist()
        lanes_of = [int(x).bit_count() for x in mask.view(np.uint64).tolist()]
        assert work.steps.read_lanes == sum(lanes_of) and work.steps.entered_lanes == int((label >= 0).sum())
        assert work.steps.entered + work.steps.read <= work.steps.entered_lanes + work.steps.read_lanes


def test_equal_lanes_share_every_step():
    src, dst = np.array([1, 2, 3, 3]), np.array([2, 3, 1, 4])
    work = Lockstep(src, dst, np.full(4, -1), 64)
    work.run()
    assert (work.steps.entered, work.steps.read, work.steps.mean_lanes()) == (4, 4, 64.0)
    apart = Lockstep(np.arange(5), np.arange(5) + 10, 1 << np.arange(5), 5)
    apart.run()
    assert apart.steps.alone == 5 and apart.steps.mean_lanes() == 1.0


def test_search_goes_on_alone(monkeypatch):
    """One lane has a long tail that the others lack; results are those of every lane by itself."""
    monkeypatch.setattr(dfs_kernel, "LOOK_EVERY", 1)
    rng, width = random.Random(7), 6
    for _ in range(30):
        src, dst, mask = random_lanes(rng, 25, 60, width)
        near = {}
        for a, b, x in zip(src.tolist(), dst.tolist(), mask.tolist(), strict=True):
            near.setdefault(a, []).append((b, x if a < 12 else x & 4))
        both = dfs_kernel.search(near, 0, (1 << width) - 1, width, 8, "shared", True)
        assert both.pop_lanes >= both.pops >= len(both.visits) / width
        for lane in range(width):
            alone = dfs_kernel.search(near, 0, 1 << lane, width, 8, "shared", True)
            assert sorted(v for v in both.visits if v[0] == lane) == sorted(alone.visits)
    tail = {i: [(i + 1, 4)] for i in range(1, 200)} | {0: [(1, 7)]}
    assert dfs_kernel.search(tail, 0, 7, 3, 150).alone > 100


def test_vectors_equal_columns(spark, small):
    lineup = q.buyers(spark, small, 20)
    for options in ({}, {"dangling": "spread"}, {"tol": 0.01}):
        one = {(r["snap"], r["v"]): r["rank"] for r in pagerank.run(lineup, 6, layout="columns", **options).collect()}
        two = {(r["snap"], r["v"]): r["rank"] for r in pagerank.run(lineup, 6, layout="vectors", width=64, **options).collect()}
        assert one.keys() == two.keys() and all(two[k] == pytest.approx(x, abs=1e-12) for k, x in one.items())


def test_components_by_all_methods(spark, small):
    lineup = q.buyers(spark, small)
    rows = [sorted(map(tuple, scc.run(lineup, m).select("snap", "v", "component").collect())) for m in ("lockstep", "tarjan", "reach")]
    assert rows[0] == rows[1] == rows[2]


def test_wide_pass_of_many_lanes(spark, small):
    """130 lanes of a growth-only graph in one pass of vectors."""
    lineup = q.buyers(spark, small, 130)
    wide = {(r["snap"], r["v"]): r["rank"] for r in pagerank.run(lineup, 3, width=130).where("snap in (0, 64, 129)").collect()}
    for snap in (0, 64, 129):
        one = pagerank.lanes(lineup.cohort(snap, 1), 3)[0]
        assert {r["v"]: r["x0"] for r in one.collect()} == pytest.approx({v: x for (s, v), x in wide.items() if s == snap}, abs=1e-12)
