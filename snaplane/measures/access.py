"""How many neighbour reads each way of running needs, and how full the lanes are."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from snaplane.baselines.positional import neighbors
from snaplane.functions import lanes
from snaplane.plans.lanegraph import LaneGraph, Lineup


def counts(lineup: Lineup, per: str = "graph") -> DataFrame:
    """(independent, positional, aligned) reads of one neighbour iteration; ``per='vertex'`` adds v."""
    keys = ["v"] if per == "vertex" else []
    n = lineup.plan.n
    if lineup.encoding == "born":
        return _grown(lineup, n).groupBy(*keys).agg(*[F.sum(c).cast("long").alias(c) for c in ("independent", "positional", "aligned")])
    edges = lineup.edges.withColumn("v", F.col("src"))
    one = edges.groupBy(*keys).agg(F.sum(F.col("hi") - F.col("lo")).cast("long").alias("independent"), F.countDistinct("src", "dst").alias("aligned"))
    two = neighbors(lineup).groupBy(*keys).agg(F.count(F.lit(1)).alias("positional"))
    if keys:
        return one.join(two, "v").select("v", "independent", "positional", "aligned")
    return one.join(two, F.lit(True)).select("independent", "positional", "aligned")


def _grown(lineup: Lineup, n: int) -> DataFrame:
    """(v, independent, positional, aligned) per edge of a graph without deletes, one row an edge.

    An edge moves to a later position in each snapshot that adds neighbours before it, so its positions are
    one more than the snapshots after its own in which edges of smaller targets are born.
    """
    before = Window.partitionBy("src").orderBy("dst").rowsBetween(Window.unboundedPreceding, -1)
    words = range(0, n, 64)
    held = [F.bit_or(F.when((F.col("born") >= at) & (F.col("born") < at + 64), F.call_function("shiftleft", F.lit(1).cast("long"), (F.col("born") - at).cast("int")))).over(before).alias(f"w{at}") for at in words]
    rows = lineup.edges.select("src", "born", *held)
    later = [F.bit_count(lanes.and_(F.coalesce(f"w{at}", F.lit(0).cast("long")), lanes.mask_from_born(F.col("born") + 1, at, 64))) for at in words]
    return rows.select(F.col("src").alias("v"), (n - F.col("born")).alias("independent"), (F.lit(1) + sum(later)).alias("positional"), F.lit(1).alias("aligned"))


def per_snapshot(lineup: Lineup) -> DataFrame:
    """(snap, independent): edges read by each lane."""
    return lineup.long_edges().groupBy("snap").agg(F.count(F.lit(1)).alias("independent"))


def occupancy(graph: LaneGraph) -> DataFrame:
    """Mean share of the cohort's lanes that own an edge."""
    return graph.masked(graph.edges).agg((F.avg(lanes.size(F.col("mask"))) / graph.width).alias("occupancy"))


def frontier_reads(levels: DataFrame, graph: LaneGraph) -> DataFrame:
    """Reads of a search: shared ones and those of separate runs."""
    rows = levels.withColumnRenamed("v", "src").withColumnRenamed("mask", "front").join(graph.masked(graph.edges), "src")
    both = rows.select(F.col("front").bitwiseAND(F.col("mask")).alias("m")).where("m <> 0")
    return both.agg(F.count(F.lit(1)).alias("aligned"), F.sum(lanes.size(F.col("m"))).cast("long").alias("independent"))


def state_bytes(vertices: int, width: int, properties: int = 1, value_bytes: int = 8) -> int:
    """Bytes of lane vectors: linear in the number of lanes."""
    return vertices * width * properties * value_bytes
