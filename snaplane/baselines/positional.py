"""Lockstep without alignment: lane i reads its own j-th neighbour at step j."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from snaplane.plans.lanegraph import Lineup


def neighbors(lineup: Lineup) -> DataFrame:
    """(v, pos, n, lanes): lanes that read neighbour n at step pos share the access."""
    order = Window.partitionBy("snap", "src").orderBy("dst")
    placed = lineup.long_edges().withColumn("pos", F.row_number().over(order) - 1)
    return placed.groupBy(F.col("src").alias("v"), "pos", F.col("dst").alias("n")).agg(F.count(F.lit(1)).alias("lanes"), F.sort_array(F.collect_list("snap")).alias("snaps"))


def neighbor_sum(lineup: Lineup, prop: DataFrame) -> DataFrame:
    """(snap, v, value) over positional accesses: each distinct (v, pos, n) reads the property once."""
    read = neighbors(lineup).join(prop.withColumnRenamed("v", "n"), "n")
    sums = read.select("v", F.explode("snaps").alias("snap"), "p").groupBy("snap", "v").agg(F.sum("p").alias("value"))
    alive = lineup.long_edges().select("snap", F.explode(F.array("src", "dst")).alias("v")).distinct()
    return alive.join(sums, ["snap", "v"], "left").fillna(0.0, ["value"])
