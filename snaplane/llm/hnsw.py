"""Hierarchical navigable small-world graphs, one per shard, and merged search.

Equal vectors become one node that keeps the k + 1 smallest ids of its rows, each as often as
rows have it (k + 1 times at most): no other of its rows can be among the nearest k. Vectors
are lifted by one coordinate to equal length, so that nearness in a graph and inner product
agree. Where nodes are too many for one shard, cells around centroids, fitted on a bounded
sample, take the nodes near them, and a cell of more nodes than a shard takes (SHARD_NODES, or fewer where
vectors are long) is dealt to several shards by hash. Every shard's graph is built in its own task and kept as flat arrays
in one row. Nodes are inserted in batches: a batch descends greedily level by level and keeps
a beam of candidates on the levels it joins, to which its own earlier members are added; a
node links to diverse near candidates, and they link back.

A query visits the cells nearest to it. How many is read off a sample of at most
CALIBRATION queries whose true neighbours among all nodes are found by exact products: so
many that ROUTED of these neighbours lie in them. With ``probes=0`` every shard is visited.
Scores are products of the original vectors in double precision.

Rules for special input: vectors that are null, empty, zero or hold null or non-finite
components take no part, neither as query nor as candidate; vectors of different lengths
never meet; rows with the query's id are its own; repeated rows each take a rank; fewer than
k candidates give fewer rows; an empty table gives an empty result; only the id and vector
columns are looked at.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from snaplane.session import Scratch

LINKS = 16
BASE_LINKS = 32
CANDIDATES = 160
BEAM = 448
#: A shard holds at most so many nodes, and so many bytes of vectors.
SHARD_NODES, SHARD_BYTES = 16384, 64 << 20
INSERT_BATCH = 256
#: Nodes of a beam whose links are followed in one turn.
EXPAND = 4
QUERIES_PER_TASK = 8192
SEARCH_BATCH = 512
#: Centroids: at most this many cells, fitted on about this many nodes each, for the vector lengths with most nodes.
MAX_CELLS, SAMPLE_PER_CELL, CELLED_LENGTHS = 1024, 32, 16
CALIBRATION, ROUTED = 256, 0.99


def _diverse(sims: np.ndarray, among: np.ndarray, most: int) -> np.ndarray:
    """Positions of candidates nearer to the node than to any candidate taken before; nearest first, then fillers."""
    order = np.argsort(-sims, kind="stable")
    closest = np.full(len(sims), -np.inf)
    taken: list[int] = []
    spare: list[int] = []
    for c in order.tolist():
        if closest[c] < sims[c]:
            taken.append(c)
            if len(taken) == most:
                break
            np.maximum(closest, among[c], out=closest)
        else:
            spare.append(c)
    return np.array(taken + spare[: most - len(taken)], np.int64)


def _shrink(x: np.ndarray, node: int, near: np.ndarray, most: int) -> np.ndarray:
    v = x[near]
    return near[_diverse(v @ x[node], v @ v.T, most)]


def _climb(x: np.ndarray, links: np.ndarray, at: np.ndarray, queries: np.ndarray) -> np.ndarray:
    """From rows ``at`` of a level to the rows where no neighbour is nearer; all queries move together."""
    at = at.copy()
    best = np.einsum("qd,qd->q", queries, x[at])
    moving = np.arange(len(at))
    while len(moving):
        near = links[at[moving]]
        sims = np.einsum("qd,qkd->qk", queries[moving], x[np.maximum(near, 0)])
        sims[near < 0] = -np.inf
        pick = sims.argmax(1)
        value = sims[np.arange(len(moving)), pick]
        better = value > best[moving]
        moving, pick, value, near = moving[better], pick[better], value[better], near[better]
        at[moving], best[moving] = near[np.arange(len(moving)), pick], value
    return at


def _sweep(x: np.ndarray, links: np.ndarray, start: np.ndarray, queries: np.ndarray, beam: int) -> tuple[np.ndarray, np.ndarray]:
    """Rows and products of a beam around every query on one level; -1 and -inf where there are fewer."""
    q, n = len(queries), len(x)
    ids = np.full((q, beam), -1, np.int64)
    sims = np.full((q, beam), -np.inf, np.float32)
    done = np.ones((q, beam), bool)
    # Which turn's place first reached a node, so that one node in several lists counts once.
    seen = np.zeros((q, n), np.int16)
    ids[:, 0], sims[:, 0], done[:, 0] = start, np.einsum("qd,qd->q", queries, x[start]), False
    seen[np.arange(q), start] = 1
    active, wide = np.arange(q), min(EXPAND, beam)
    while True:
        open_sims = np.where(done[active], -np.inf, sims[active])
        pick = np.argpartition(-open_sims, wide - 1, axis=1)[:, :wide]
        opened = np.take_along_axis(open_sims, pick, 1) > -np.inf
        live = opened.any(1)
        active, pick, opened = active[live], pick[live], opened[live]
        if not len(active):
            return ids, sims
        done[active[:, None], pick] = True
        near = np.where(opened[:, :, None], links[ids[active[:, None], pick]], -1).reshape(len(active), -1)
        row, col = np.nonzero((near >= 0) & (seen[active[:, None], np.maximum(near, 0)] == 0))
        seen[active[row], near[row, col]] = col + 1
        once = seen[active[row], near[row, col]] == col + 1
        row, col = row[once], col[once]
        found = np.full(near.shape, -np.inf, np.float32)
        found[row, col] = np.einsum("fd,fd->f", queries[active[row]], x[near[row, col]])
        fresh = found > -np.inf
        all_sims = np.concatenate([sims[active], found], axis=1)
        keep = np.argpartition(-all_sims, beam - 1, axis=1)[:, :beam]
        sims[active] = np.take_along_axis(all_sims, keep, 1)
        ids[active] = np.take_along_axis(np.concatenate([ids[active], np.where(fresh, near, -1)], axis=1), keep, 1)
        done[active] = np.take_along_axis(np.concatenate([done[active], ~fresh], axis=1), keep, 1)


class _Level:
    """One level while it grows: its nodes in order of insertion, their vectors, and links with some room."""

    def __init__(self, nodes: np.ndarray, vectors: np.ndarray, most: int):
        self.nodes, self.x, self.most = nodes.astype(np.int32), vectors, most
        self.links = np.full((len(nodes), most + most // 2), -1, np.int32)
        self.size = np.zeros(len(nodes), np.int32)

    def put(self, row: int, near: np.ndarray) -> None:
        self.links[row, : len(near)], self.links[row, len(near) :] = near, -1
        self.size[row] = len(near)

    def join(self, row: int, near: np.ndarray, sims: np.ndarray) -> None:
        """Link a row to diverse ones of its candidates, and these back."""
        best = np.argsort(-sims, kind="stable")[:CANDIDATES]
        near, sims = near[best], sims[best]
        v = self.x[near]
        mine = near[_diverse(sims, v @ v.T, min(LINKS, self.most))]
        self.put(row, mine)
        for j in mine.tolist():
            if self.size[j] == self.links.shape[1]:
                self.put(j, _shrink(self.x, j, self.links[j], self.most))
            self.links[j, self.size[j]] = row
            self.size[j] += 1

    def finish(self) -> tuple[np.ndarray, np.ndarray]:
        for j in np.flatnonzero(self.size > self.most).tolist():
            self.put(j, _shrink(self.x, j, self.links[j, : self.size[j]], self.most))
        return self.nodes, np.ascontiguousarray(self.links[:, : self.most])


class Graph:
    """Flat arrays of one shard: vectors, and per level its nodes and their links."""

    def __init__(self, vectors: np.ndarray, levels: list[tuple[np.ndarray, np.ndarray]]):
        self.vectors, self.levels = vectors, levels

    @staticmethod
    def build(vectors: np.ndarray, seed: int = 5) -> Graph:
        n = len(vectors)
        lifted = lift(vectors).astype(np.float32)
        height = np.floor(-np.log(np.maximum(np.random.default_rng(seed).random(n), 1e-12)) / math.log(LINKS)).astype(int)
        if n:
            height[0] = height.max()  # the entry, which all searches start from
        members = [np.flatnonzero(height >= level) for level in range(int(height.max()) + 1 if n else 0)]
        levels = [_Level(nodes, lifted[nodes], LINKS if level else BASE_LINKS) for level, nodes in enumerate(members)]
        stop = 1
        while stop < n:
            start, stop = stop, min(n, stop + min(stop, INSERT_BATCH))
            _insert(levels, lifted, height, start, stop)
        return Graph(vectors, [level.finish() for level in levels])

    def search(self, queries: np.ndarray, beam: int = BEAM) -> tuple[np.ndarray, np.ndarray]:
        """Node and double-precision score of the nearest nodes found, best first; -1 where none."""
        x, qs = self.vectors.astype(np.float32), queries.astype(np.float32)
        at = np.zeros(len(queries), np.int64)
        for nodes, links in self.levels[:0:-1]:
            at = nodes[_climb(x[nodes], links, np.searchsorted(nodes, at), qs)].astype(np.int64)
        ids, _ = _sweep(x, self.levels[0][1], at, qs, min(beam, len(x)))
        exact = np.einsum("qd,qkd->qk", queries.astype(np.float64), self.vectors[np.maximum(ids, 0)])
        exact[ids < 0] = -np.inf
        order = np.argsort(-exact, axis=1, kind="stable")
        return np.take_along_axis(ids, order, 1), np.take_along_axis(exact, order, 1)

    def to_bytes(self) -> tuple[bytes, bytes, list[int]]:
        parts = [a.astype(np.int32).ravel() for nodes, links in self.levels for a in (nodes, links)]
        return self.vectors.astype("<f8").tobytes(), np.concatenate(parts).astype("<i4").tobytes(), [len(nodes) for nodes, _ in self.levels]

    @staticmethod
    def from_bytes(vectors: bytes, flat: bytes, sizes: list[int], dim: int) -> Graph:
        numbers, at, levels = np.frombuffer(flat, "<i4"), 0, []
        for level, n in enumerate(sizes):
            width = LINKS if level else BASE_LINKS
            levels.append((numbers[at : at + n], numbers[at + n : at + n + n * width].reshape(n, width)))
            at += n + n * width
        return Graph(np.frombuffer(vectors, "<f8").reshape(-1, dim), levels)


def lift(vectors: np.ndarray, longest: float | None = None) -> np.ndarray:
    """Vectors over the greatest length, with one more coordinate that makes all of length one."""
    length = np.sqrt((vectors * vectors).sum(1))
    longest = longest or (length.max() if len(length) else 1.0)
    return np.concatenate([vectors, np.sqrt(np.maximum(longest**2 - length**2, 0))[:, None]], axis=1) / longest


def _insert(levels: list[_Level], lifted: np.ndarray, height: np.ndarray, start: int, stop: int) -> None:
    """Insert nodes start to stop: greedy descent above a node's height, a beam of candidates from there down."""
    new = np.arange(start, stop)
    qs = lifted[start:stop]
    at = np.zeros(len(new), np.int64)
    for depth in range(len(levels) - 1, -1, -1):
        level = levels[depth]
        held = int(np.searchsorted(level.nodes, start))  # rows inserted before this batch
        x, links = level.x[:held], level.links[:held]
        rows = np.searchsorted(level.nodes, at)
        joins = np.flatnonzero(height[new] >= depth)
        if depth:
            rows = _climb(x, links, rows, qs)
            at = level.nodes[rows].astype(np.int64)
        if not len(joins):
            continue
        ids, sims = _sweep(x, links, rows[joins], qs[joins], min(CANDIDATES, held))
        among = qs[joins] @ qs[joins].T
        for k in range(len(joins)):
            found = ids[k] >= 0
            level.join(held + k, np.concatenate([ids[k][found], held + np.arange(k)]), np.concatenate([sims[k][found], among[k, :k]]))


def usable(vector: Column) -> Column:
    bad = F.exists(vector, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    return vector.isNotNull() & (F.size(vector) > 0) & ~F.coalesce(bad, F.lit(True)) & F.coalesce(F.exists(vector, lambda x: x != 0), F.lit(False))


def _build(key: tuple, table: pa.Table) -> pa.Table:
    dim, cell, part = (k.as_py() for k in key)
    table = table.combine_chunks().sort_by([("h1", "ascending"), ("h2", "ascending")]).combine_chunks()
    vectors = _matrix(table.column("v"), dim)
    body, flat, sizes = Graph.build(vectors).to_bytes()
    ids = table.column("ids").to_pylist()
    return pa.Table.from_pydict(
        {"dim": [dim], "cell": [cell], "part": [part], "vectors": [body], "links": [flat], "sizes": [sizes], "ids": [[i for group in ids for i in group]], "id_counts": [list(map(len, ids))]},
        schema=pa.schema([("dim", pa.int32()), ("cell", pa.int32()), ("part", pa.int32()), ("vectors", pa.binary()), ("links", pa.binary()), ("sizes", pa.list_(pa.int32())), ("ids", pa.list_(pa.int64())), ("id_counts", pa.list_(pa.int32()))]),
    )


INDEX = "dim int, cell int, part int, vectors binary, links binary, sizes array<int>, ids array<long>, id_counts array<int>"


def _matrix(column: pa.Array | pa.ChunkedArray, dim: int) -> np.ndarray:
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    return column.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(-1, dim)


@dataclass
class Cells:
    """Centroids of one vector length, how far vectors reach, and how many cells a query visits."""

    longest: float
    centroids: np.ndarray
    probes: int = 0

    def of_nodes(self, vectors: np.ndarray) -> np.ndarray:
        return (lift(vectors, self.longest) @ self.centroids.T - (self.centroids**2).sum(1) / 2).argmax(1)

    def order_for(self, queries: np.ndarray) -> np.ndarray:
        """Cells from the nearest on."""
        return np.argsort(-(queries @ self.centroids[:, :-1].T), axis=1, kind="stable")


def fit_centroids(vectors: np.ndarray, longest: float, cells: int, turns: int = 12) -> np.ndarray:
    """Lloyd's rounds on lifted vectors; a cell left empty keeps its centroid."""
    x = lift(vectors, longest)
    centroids = x[np.linspace(0, len(x) - 1, cells).astype(int)].copy()
    for _ in range(turns):
        mine = (x @ centroids.T - (centroids**2).sum(1) / 2).argmax(1)
        size = np.bincount(mine, minlength=cells)
        sums = np.zeros_like(centroids)
        np.add.at(sums, mine, x)
        centroids[size > 0] = sums[size > 0] / size[size > 0, None]
    return centroids


def _room(shard_nodes: int) -> Column:
    """Nodes of a shard, by the length of its vectors."""
    return F.greatest(F.lit(1), F.least(F.lit(shard_nodes), F.floor(F.lit(SHARD_BYTES) / (8 * F.col("dim"))))).cast("int")


def fit_cells(nodes: DataFrame, shard_nodes: int) -> dict[int, Cells]:
    """Cells of the vector lengths that need more than one shard; at most CELLED_LENGTHS of them, others have one cell."""
    length = F.sqrt(F.aggregate("v", F.lit(0.0), lambda a, x: a + x * x))
    large = nodes.groupBy("dim").agg(F.count(F.lit(1)).alias("n"), F.max(length).alias("longest")).withColumn("room", _room(shard_nodes)).where("n > room")
    out = {}
    for r in large.orderBy(F.col("n").desc(), "dim").limit(CELLED_LENGTHS).collect():
        cells = min(MAX_CELLS, math.ceil(r["n"] / r["room"]))
        share = min(1.0, cells * SAMPLE_PER_CELL / r["n"])
        some = nodes.where((F.col("dim") == r["dim"]) & (F.pmod("h2", F.lit(1 << 30)) < int(share * (1 << 30)))).select("h2", "v")
        rows = some.limit(2 * cells * SAMPLE_PER_CELL).toArrow().sort_by("h2")
        if rows.num_rows >= cells:
            out[r["dim"]] = Cells(r["longest"], fit_centroids(_matrix(rows.column("v"), r["dim"]), r["longest"], cells))
    return out


def place_nodes(nodes: DataFrame, cells: dict[int, Cells]) -> DataFrame:
    """Nodes with the cell that takes each."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = np.zeros(batch.num_rows, np.int32)
            dims = batch.column("dim").to_numpy()
            for dim in set(np.unique(dims).tolist()) & cells.keys():
                mine = np.flatnonzero(dims == dim)
                found[mine] = cells[dim].of_nodes(_matrix(batch.column("v").take(pa.array(mine)), dim))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(found)], names=[*batch.schema.names, "cell"])

    return nodes.mapInArrow(run, "h1 long, h2 long, ids array<long>, v array<double>, dim int, cell int")


def route(queries: DataFrame, cells: dict[int, Cells]) -> DataFrame:
    """(query_id, dim, v, cells): the cells each query visits; cell 0 for lengths without centroids."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            visits: list = [[0]] * batch.num_rows
            dims = batch.column("dim").to_numpy()
            for dim in set(np.unique(dims).tolist()) & cells.keys():
                mine = np.flatnonzero(dims == dim)
                order = cells[dim].order_for(_matrix(batch.column("v").take(pa.array(mine)), dim))
                for row, best in zip(mine.tolist(), order[:, : cells[dim].probes or None].tolist(), strict=True):
                    visits[row] = best
            yield pa.RecordBatch.from_arrays([batch.column("query_id"), batch.column("dim"), batch.column("v"), pa.array(visits, pa.list_(pa.int32()))], names=["query_id", "dim", "v", "cells"])

    return queries.select("query_id", "dim", "v").mapInArrow(run, "query_id long, dim int, v array<double>, cells array<int>")


def calibrate(placed: DataFrame, queries: DataFrame, cells: dict[int, Cells], k: int) -> None:
    """Set each length's number of visited cells from the true neighbours of sampled queries."""
    for dim, these in cells.items():
        some = queries.where(F.col("dim") == dim).orderBy(F.xxhash64("query_id", F.lit(3)), "query_id").limit(CALIBRATION).toArrow()
        if not some.num_rows:
            continue
        asked = _matrix(some.column("v"), dim)
        best = Window.partitionBy("q").orderBy(F.col("score").desc(), "cell")
        exact = placed.where(F.col("dim") == dim).select("v", "cell").mapInArrow(_exact(asked, dim, k + 1), "q int, cell int, score double")
        exact = exact.withColumn("r", F.row_number().over(best)).where(F.col("r") <= k + 1).groupBy("q", "cell").agg(F.count(F.lit(1)).alias("n")).collect()
        rank = np.argsort(these.order_for(asked), axis=1)
        held = np.zeros(len(these.centroids))
        for r in exact:
            held[rank[r["q"], r["cell"]]] += r["n"]
        these.probes = min(len(held), int(np.searchsorted(np.cumsum(held), ROUTED * held.sum())) + 1)


def _exact(asked: np.ndarray, dim: int, k: int):
    """The k largest products of every asked vector with a task's rows, and the cells of these rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        score, cell = np.full((len(asked), 0), 0.0), np.zeros((len(asked), 0), np.int32)
        for batch in batches:
            if batch.num_rows:
                score = np.concatenate([score, asked @ _matrix(batch.column("v"), dim).T], axis=1)
                cell = np.concatenate([cell, np.broadcast_to(batch.column("cell").to_numpy(), (len(asked), batch.num_rows))], axis=1)
                if score.shape[1] > k:
                    keep = np.argpartition(-score, k - 1, axis=1)[:, :k]
                    score, cell = np.take_along_axis(score, keep, 1), np.take_along_axis(cell, keep, 1)
        yield pa.RecordBatch.from_arrays([pa.array(np.repeat(np.arange(len(asked), dtype=np.int32), score.shape[1])), pa.array(cell.ravel()), pa.array(score.ravel())], names=["q", "cell", "score"])

    return run


def build_index(rows: DataFrame, keep_ids: int, work: Scratch, shard_nodes: int = SHARD_NODES) -> tuple[DataFrame, DataFrame, DataFrame, dict[int, Cells]]:
    """Index rows of all shards from usable (vec_id, v) rows; placed nodes; shards (dim, cell, parts); centroids."""
    hashed = rows.withColumn("h1", F.xxhash64("v")).withColumn("h2", F.xxhash64(F.lit(41), F.col("v")))
    hashed = hashed.groupBy("h1", "h2", "vec_id").agg(F.min("v").alias("v"), F.least(F.count(F.lit(1)), F.lit(keep_ids)).cast("int").alias("times"))
    first = Window.partitionBy("h1", "h2").orderBy("vec_id")
    few = hashed.withColumn("nth", F.row_number().over(first)).where(F.col("nth") <= keep_ids)
    nodes = few.groupBy("h1", "h2").agg(F.sort_array(F.flatten(F.collect_list(F.array_repeat("vec_id", F.col("times"))))).alias("ids"), F.min_by("v", "vec_id").alias("v"))
    nodes = work.save(nodes.withColumn("dim", F.size("v")), "nodes")
    cells = fit_cells(nodes, shard_nodes)
    placed = work.save(place_nodes(nodes, cells), "placed")
    work.free("nodes")
    shards = work.save(placed.groupBy("dim", "cell").agg(F.ceil(F.count(F.lit(1)) / F.first(_room(shard_nodes))).cast("int").alias("parts")), "shards")
    dealt = placed.join(shards, ["dim", "cell"]).withColumn("part", F.pmod("h1", "parts").cast("int"))
    index = work.save(dealt.groupBy("dim", "cell", "part").applyInArrow(_build, INDEX), "index")
    return index, placed, shards, cells


def _search(k: int, beam: int):
    schema = pa.schema([("query_id", pa.int64()), ("vec_id", pa.int64()), ("score", pa.float64())])

    def run(key: tuple, queries: pa.Table, index: pa.Table) -> pa.Table:
        out: dict[str, list] = {"query_id": [], "vec_id": [], "score": []}
        if queries.num_rows and index.num_rows:
            dim = key[0].as_py()
            shard = index.slice(0, 1).to_pylist()[0]
            graph = Graph.from_bytes(shard["vectors"], shard["links"], shard["sizes"], dim)
            stop = np.cumsum(shard["id_counts"])
            ids = np.array(shard["ids"], np.int64)
            names, vectors = queries.column("query_id").to_numpy(), _matrix(queries.column("v"), dim)
            for at in range(0, len(names), SEARCH_BATCH):
                nodes, scores = graph.search(vectors[at : at + SEARCH_BATCH], max(beam, 2 * k))
                for name, row, value in zip(names[at : at + SEARCH_BATCH].tolist(), nodes, scores, strict=True):
                    best: list[tuple[float, int]] = []
                    for node, s in zip(row.tolist(), value.tolist(), strict=True):
                        if node < 0 or (len(best) >= k and s < best[-1][0]):
                            break
                        best += [(s, i) for i in ids[stop[node] - shard["id_counts"][node] : stop[node]].tolist() if i != name]
                    best = sorted(best, key=lambda b: (-b[0], b[1]))[:k]
                    out["query_id"] += [name] * len(best)
                    out["vec_id"] += [i for _, i in best]
                    out["score"] += [s for s, _ in best]
        return pa.Table.from_pydict(out, schema=schema)

    return run


def nearest(
    spark: SparkSession, vectors: DataFrame, is_query: Column, k: int = 20, beam: int = BEAM, id_col: str = "vec_id", vector_col: str = "embedding", shard_nodes: int = SHARD_NODES, probes: int | None = None
) -> DataFrame:
    """(query_id, rank, vec_id, score): the k nearest found of each row that ``is_query`` (a condition on vec_id) picks.

    ``probes``: cells each query visits; by default as many as calibration asks for, 0 for all.
    """
    work = Scratch(spark, "hnsw")
    rows = vectors.select(vectors[id_col].cast("long").alias("vec_id"), vectors[vector_col].cast("array<double>").alias("v"))
    rows = rows.where(F.col("vec_id").isNotNull() & usable(F.col("v")))
    index, placed, shards, cells = build_index(rows, k + 1, work, shard_nodes)
    queries = rows.where(is_query).groupBy(F.col("vec_id").alias("query_id")).agg(F.min("v").alias("v")).withColumn("dim", F.size("v"))
    queries = work.save(queries, "queries")
    if probes is None:
        calibrate(placed, queries, cells, k)
    else:
        for these in cells.values():
            these.probes = probes
    work.free("placed")
    visits = work.save(route(queries, cells).select("query_id", "dim", "v", F.explode("cells").alias("cell")), "visits")
    # A shard asked by very many queries serves them in several tasks.
    turns = visits.groupBy("dim", "cell").agg(F.ceil(F.count(F.lit(1)) / QUERIES_PER_TASK).cast("int").alias("turns"))
    plan = work.save(shards.join(turns, ["dim", "cell"]), "plan")
    asked = visits.join(plan, ["dim", "cell"]).select("dim", "cell", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"), F.pmod(F.xxhash64("query_id"), "turns").cast("int").alias("turn"), "query_id", "v")
    told = index.join(plan.select("dim", "cell", "turns"), ["dim", "cell"]).withColumn("turn", F.explode(F.sequence(F.lit(0), F.col("turns") - 1))).drop("turns")
    keys = ("dim", "cell", "part", "turn")
    found = asked.groupBy(*keys).cogroup(told.groupBy(*keys)).applyInArrow(_search(k, beam), "query_id long, vec_id long, score double")
    best = Window.partitionBy("query_id").orderBy(F.col("score").desc(), "vec_id")
    return found.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
