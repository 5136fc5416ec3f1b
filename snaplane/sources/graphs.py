"""Evolving graphs derived from the given tables."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from snaplane.plans.temporal import TemporalGraph, temporal_graph
from snaplane.sources.tables import load


def _bought(spark: SparkSession, sf_dir: str, quantity: float | None = None) -> DataFrame:
    lines = load(spark, sf_dir, "lineitem")
    if quantity is not None:
        lines = lines.where(F.col("l_quantity") >= quantity)
    return lines.join(load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate"), F.col("l_orderkey") == F.col("o_orderkey"))


def succession(spark: SparkSession, sf_dir: str, quantity: float | None = None) -> TemporalGraph:
    """From each buyer of a part to its next buyer, in order of shipping."""
    order = Window.partitionBy("l_partkey").orderBy("l_shipdate", "l_orderkey", "l_linenumber", "l_quantity", "l_extendedprice")
    rows = _bought(spark, sf_dir, quantity).select(F.col("o_custkey").alias("src"), F.lead("o_custkey").over(order).alias("dst"), F.lead("l_shipdate").over(order).alias("t_add"))
    return temporal_graph(rows)


def handoff(spark: SparkSession, sf_dir: str, event_type: str | None = None) -> TemporalGraph:
    """From each event's user to the next event's user of the same type and day."""
    events = load(spark, sf_dir, "events")
    if event_type:
        events = events.where(F.col("event_type") == event_type)
    order = Window.partitionBy("event_type", F.to_date("ts")).orderBy("ts", "event_id")
    return temporal_graph(events.select(F.col("user_id").alias("src"), F.lead("user_id").over(order).alias("dst"), F.lead("ts").over(order).alias("t_add")))


def trade(spark: SparkSession, sf_dir: str, kinds: tuple[str, ...] = ("cp", "cs", "ps")) -> TemporalGraph:
    """Customer, part and supplier of each order line, linked pairwise (ids 3k, 3k+1, 3k+2), at shipping time.

    Undirected; a pair is stored in the order customer, part, supplier.
    """
    ids = {"c": F.col("o_custkey") * 3, "p": F.col("l_partkey") * 3 + 1, "s": F.col("l_suppkey") * 3 + 2}
    pairs = F.array(*[F.struct(ids[a].alias("src"), ids[b].alias("dst")) for a, b in kinds])
    rows = _bought(spark, sf_dir).select(F.explode(pairs).alias("p"), F.col("l_shipdate").alias("t_add")).select("p.src", "p.dst", "t_add")
    graph = temporal_graph(rows)
    return TemporalGraph(graph.edges, directed=False)


def basket(spark: SparkSession, sf_dir: str) -> TemporalGraph:
    return trade(spark, sf_dir, ("cp",))


def open_orders(spark: SparkSession, sf_dir: str) -> TemporalGraph:
    """Customer and part while an ordered line is not shipped yet; edges come and go."""
    rows = _bought(spark, sf_dir).where("l_shipdate > o_orderdate")
    rows = rows.select((F.col("o_custkey") * 3).alias("src"), (F.col("l_partkey") * 3 + 1).alias("dst"), F.col("o_orderdate").alias("t_add"), F.col("l_shipdate").alias("t_del"))
    return temporal_graph(rows, t_del="t_del")


def text_id(text: Column) -> Column:
    """A 60-bit vertex id of a string."""
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 15), 16, 10).cast("long")


def page_links(spark: SparkSession, sf_dir: str) -> TemporalGraph:
    """From each page to the targets of its links."""
    rows = load(spark, sf_dir, "pages").select(text_id(F.col("url")).alias("src"), F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("target"))
    return temporal_graph(rows.select("src", text_id(F.col("target")).alias("dst")), t_add=None)


def doc_lines(spark: SparkSession, sf_dir: str, shortest: int = 20) -> TemporalGraph:
    """Documents that share a line: each with the smallest document that has it, which keeps components."""
    lines = load(spark, sf_dir, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("line"))
    lines = lines.select("doc_id", F.trim(F.lower("line")).alias("line")).where(F.length("line") >= shortest).distinct()
    least = lines.groupBy("line").agg(F.min("doc_id").alias("least"))
    rows = lines.join(least, "line").select(F.col("doc_id").alias("src"), F.col("least").alias("dst"))
    return temporal_graph(rows, t_add=None, directed=False)


def turn_roles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(src, dst, turn): role of a turn and of the next turn of the same conversation."""
    order = Window.partitionBy("conv_id").orderBy("turn")
    rows = load(spark, sf_dir, "conversations").select(F.col("role").alias("src"), F.lead("role").over(order).alias("dst"), "turn")
    return rows.where("dst is not null")


def _block_neighbours(k: int):
    def run(key: tuple, left: pa.Table, right: pa.Table) -> pa.Table:
        schema = pa.schema([("src", pa.int64()), ("dst", pa.int64()), ("score", pa.float64())])
        if not left.num_rows or not right.num_rows:
            return schema.empty_table()
        a, b = np.array(left.column("x").to_pylist(), float), np.array(right.column("y").to_pylist(), float)
        ia, ib = left.column("v").to_numpy(), right.column("u").to_numpy()
        sims = (a @ b.T) / np.sqrt((a * a).sum(1))[:, None] / np.sqrt((b * b).sum(1))[None, :]
        sims[ia[:, None] == ib[None, :]] = -np.inf
        order = np.lexsort((np.broadcast_to(ib, sims.shape), -np.round(sims, 12)), axis=1)[:, :k]
        score = np.take_along_axis(sims, order, 1)
        keep = np.isfinite(score)
        return pa.Table.from_arrays([pa.array(np.repeat(ia, order.shape[1])[keep.ravel()]), pa.array(ib[order][keep]), pa.array(score[keep])], schema=schema)

    return run


def knn(spark: SparkSession, sf_dir: str, k: int = 5, block_rows: int = 4096) -> TemporalGraph:
    """Undirected links of each vector to its k nearest by cosine; blocks of rows meet pairwise, tasks stay bounded."""
    rows = load(spark, sf_dir, "embeddings").select(F.col("vec_id").cast("long").alias("v"), F.col("embedding").cast("array<double>").alias("x"))
    rows = rows.where(F.col("x").isNotNull() & F.exists("x", lambda e: e != 0))
    blocks = max(1, -(-rows.count() // block_rows))
    mine = rows.withColumn("p", F.pmod(F.xxhash64("v"), F.lit(blocks)).cast("int"))
    each = F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))
    left = mine.withColumn("q", each)
    right = mine.select(F.col("v").alias("u"), F.col("x").alias("y"), F.col("p").alias("s"), each.alias("r"))
    found = left.groupBy("p", "q").cogroup(right.groupBy("r", "s")).applyInArrow(_block_neighbours(k), "src long, dst long, score double")
    order = Window.partitionBy("src").orderBy(F.round("score", 12).desc(), "dst")
    best = found.withColumn("nth", F.row_number().over(order)).where(F.col("nth") <= k)
    return temporal_graph(best, t_add=None, directed=False)
