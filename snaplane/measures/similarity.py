"""How alike the snapshots are."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from snaplane.plans.lanegraph import Lineup


def sizes(lineup: Lineup) -> DataFrame:
    """(snap, edges)."""
    return lineup.long_edges().groupBy("snap").agg(F.count(F.lit(1)).alias("edges"))


def pairs(lineup: Lineup, lag: int = 1) -> DataFrame:
    """(snap, similarity): Jaccard of the edge sets of a snapshot and of the one ``lag`` before."""
    long = lineup.long_edges()
    shared = long.join(long.select((F.col("snap") + lag).alias("snap"), "src", "dst"), ["snap", "src", "dst"]).groupBy("snap").agg(F.count(F.lit(1)).alias("both"))
    now = sizes(lineup)
    before = now.select((F.col("snap") + lag).alias("snap"), F.col("edges").alias("old"))
    joined = now.join(before, "snap").join(shared, "snap", "left")
    both = F.coalesce("both", F.lit(0))
    return joined.select("snap", (both / (F.col("edges") + F.col("old") - both)).alias("similarity"))


def change_rate(lineup: Lineup) -> DataFrame:
    """Share of the last snapshot's edges that the first does not have (growth-only graphs)."""
    return lineup.edges.agg((1 - F.count_if(F.col("born") == 0) / F.count(F.lit(1))).alias("change_rate"))


def deltas(lineup: Lineup) -> DataFrame:
    """(snap, added, removed) against the snapshot before."""
    long = lineup.long_edges()
    order = Window.partitionBy("src", "dst").orderBy("snap")
    marked = long.withColumn("before", F.lag("snap").over(order)).withColumn("after", F.lead("snap").over(order))
    added = marked.where("snap > 0 and (before is null or before < snap - 1)").groupBy("snap").agg(F.count(F.lit(1)).alias("added"))
    gone = marked.where(f"snap < {lineup.plan.n - 1} and (after is null or after > snap + 1)").groupBy((F.col("snap") + 1).alias("snap")).agg(F.count(F.lit(1)).alias("removed"))
    every = lineup.edges.sparkSession.range(1, lineup.plan.n).select(F.col("id").cast("int").alias("snap"))
    return every.join(added, "snap", "left").join(gone, "snap", "left").fillna(0)


def edge_difference(lineup: Lineup, a: int, b: int) -> tuple[DataFrame, DataFrame]:
    """Edges of snapshot b that a lacks, and of a that b lacks."""
    return lineup.single(b).subtract(lineup.single(a)), lineup.single(a).subtract(lineup.single(b))
