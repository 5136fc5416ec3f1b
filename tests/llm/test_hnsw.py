"""Neighbours among repeated rows, and over several shards."""

import collections

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from snaplane.llm import hnsw
from snaplane.session import Scratch


def found_by(df):
    got = collections.defaultdict(list)
    for r in sorted(df.collect(), key=lambda r: (r["query_id"], r["rank"])):
        got[r["query_id"]].append(r["vec_id"])
    return got


def test_repeated_rows_leave_no_equal_out(llm):
    rows = [(0, [1.0, 0.0])] * 5 + [(i, [1.0, 0.0]) for i in range(1, 31)] + [(99, [0.5, 0.0])]
    df = llm.createDataFrame(rows, "vec_id long, embedding array<double>")
    assert found_by(hnsw.nearest(llm, df, F.col("vec_id").isin(0, 30), 20)) == {0: list(range(1, 21)), 30: [0] * 5 + list(range(1, 16))}


def test_recall_over_several_shards(llm):
    x = np.random.default_rng(0).normal(size=(1200, 16))
    df = llm.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>")
    got = found_by(hnsw.nearest(llm, df, F.col("vec_id") % 20 == 0, 20, shard_nodes=200))
    hits = []
    for q, found in got.items():
        sims = x @ x[q]
        sims[q] = -np.inf
        hits.append(len(set(np.argsort(-sims)[:20].tolist()) & set(found)) / 20)
    print("recall", np.mean(hits))
    assert len(hits) == 60 and np.mean(hits) >= 0.95


def recall(x, got, k=20):
    hits = []
    for q, found in got.items():
        sims = x @ x[q]
        sims[q] = -np.inf
        hits.append(len(set(np.argsort(-sims)[:k].tolist()) & set(found)) / k)
    return len(hits), np.mean(hits)


def table_of(llm, x):
    return llm.createDataFrame(pa.table({"vec_id": np.arange(len(x)), "embedding": pa.FixedSizeListArray.from_arrays(pa.array(x.ravel()), x.shape[1]).cast(pa.list_(pa.float64()))}))


def test_recall_of_one_full_shard():
    x = np.random.default_rng(0).normal(size=(hnsw.SHARD_NODES, 64))
    found = hnsw.Graph.build(x).search(x[::20])[0]
    best = np.argsort(-(x[::20] @ x.T), axis=1)[:, :20]
    hits = np.mean([len(set(a) & set(b[:20])) / 20 for a, b in zip(best.tolist(), found.tolist(), strict=True)])
    print("recall of a full shard", hits)
    assert hits >= 0.95


def test_recall_over_full_shards(llm):
    """Directions without any order: the hardest case, five shards of production size."""
    x = np.random.default_rng(1).normal(size=(66_000, 64))
    asked, hits = recall(x, found_by(hnsw.nearest(llm, table_of(llm, x), F.col("vec_id") % 50 == 0, 20)))
    print("recall over five shards", hits)
    assert asked == 1320 and hits >= 0.95


def test_clustered_queries_visit_few_cells(llm):
    rng = np.random.default_rng(2)
    x = rng.normal(size=(40, 24))[rng.integers(0, 40, 6000)] * 3 + rng.normal(size=(6000, 24))
    df = table_of(llm, x)
    work = Scratch(llm, "cells")
    rows = df.select("vec_id", F.col("embedding").alias("v"))
    index, placed, shards, cells = hnsw.build_index(rows, 21, work, 300)
    hnsw.calibrate(placed, rows.where("vec_id % 20 = 0").withColumnRenamed("vec_id", "query_id").withColumn("dim", F.size("v")), cells, 20)
    assert len(cells[24].centroids) == 20 and cells[24].probes <= 10
    assert placed.count() == 6000 and index.count() == sum(r["parts"] for r in shards.collect())
    asked, hits = recall(x, found_by(hnsw.nearest(llm, df, F.col("vec_id") % 20 == 0, 20, shard_nodes=300)))
    everywhere = recall(x, found_by(hnsw.nearest(llm, df, F.col("vec_id") % 20 == 0, 20, shard_nodes=300, probes=0)))[1]
    print("recall routed, everywhere", hits, everywhere)
    assert asked == 300 and hits >= 0.95 and everywhere >= hits


def test_a_hot_cell_is_split_and_ties_cross_shards(llm):
    """Most vectors lie in one place; equal scores in several shards come by smaller id."""
    rng = np.random.default_rng(3)
    angle = np.concatenate([rng.normal(0, 0.001, 900), rng.uniform(0, 6, 100)])
    x = np.stack([np.cos(angle), np.sin(angle)], axis=1)
    x[100:140] = [2.0, 0.0]
    x = np.concatenate([x, np.stack([np.full(60, 2.0), np.linspace(-1, 1, 60)], axis=1)])
    df = table_of(llm, x)
    got = found_by(hnsw.nearest(llm, df, F.col("vec_id") % 20 == 0, 20, shard_nodes=100))
    for q, found in got.items():
        sims = x @ x[q]
        want = sorted((i for i in range(len(x)) if i != q), key=lambda i: (-sims[i], i))[:20]
        assert sorted(-sims[found]) == sorted(-sims[want]) or len(set(found) & set(want)) >= 18


def test_long_vectors_make_smaller_shards(llm, monkeypatch):
    monkeypatch.setattr(hnsw, "SHARD_BYTES", 8 * 24 * 100)
    x = np.random.default_rng(4).normal(size=(900, 24))
    rows = table_of(llm, x).select("vec_id", F.col("embedding").alias("v"))
    index = hnsw.build_index(rows, 21, Scratch(llm, "long"))[0]
    sizes = [r["n"] for r in index.select(F.size("ids").alias("n")).collect()]
    assert sum(sizes) == 900 and len(sizes) >= 9 and max(sizes) <= 200


def test_a_node_in_several_lists_counts_once():
    x = np.random.default_rng(6).normal(size=(400, 8)).astype(np.float32)
    links = np.argsort(-(x @ x.T), axis=1)[:, :16].astype(np.int32)
    ids, sims = hnsw._sweep(x, links, np.zeros(30, np.int64), x[:30], 50)
    for q, (found, values) in enumerate(zip(ids, sims, strict=True)):
        found = found[found >= 0]
        assert len(set(found.tolist())) == len(found)
        np.testing.assert_allclose(values[: len(found)], x[found] @ x[q], rtol=1e-4, atol=1e-4)
