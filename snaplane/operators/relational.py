"""Relational operators around the methods: interval joins, set operations on snapshots, reshaping, sampling."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from snaplane.plans.lanegraph import Lineup
from snaplane.plans.snapshots import hash_order

DAY = 86_400_000_000


def overlap_join(left: DataFrame, right: DataFrame, band: int = 90 * DAY) -> DataFrame:
    """Pairs of rows whose spans [lo, hi) overlap, each once.

    Both sides have lo and hi in microseconds. Spans are filed under every time band they
    touch, bands meet by equality, and a pair counts in the band where its overlap begins.
    """
    a = left.withColumn("__band", F.explode(F.sequence(F.expr(f"lo div {band}L"), F.expr(f"(hi - 1) div {band}L"))))
    b = right.select([F.col(c).alias(f"r_{c}") for c in right.columns]).withColumn("__band", F.explode(F.sequence(F.expr(f"r_lo div {band}L"), F.expr(f"(r_hi - 1) div {band}L"))))
    met = a.join(b, "__band").where("lo < r_hi and r_lo < hi")
    return met.where(F.col("__band") == F.expr(f"greatest(lo, r_lo) div {band}L")).drop("__band")


def alive_between(lineup: Lineup, first: int, last: int, every: bool = True) -> DataFrame:
    """Edges in all snapshots of a range (or in any of them), by counting."""
    inside = lineup.long_edges().where(F.col("snap").between(first, last))
    counts = inside.groupBy("src", "dst").agg(F.count_distinct("snap").alias("n"))
    return (counts.where(F.col("n") == last - first + 1) if every else counts).select("src", "dst")


def set_operation(lineup: Lineup, a: int, b: int, how: str) -> DataFrame:
    """Edge sets of two snapshots: union, intersect, minus, symmetric."""
    x, y = lineup.single(a), lineup.single(b)
    if how == "union":
        return x.union(y).distinct()
    if how == "intersect":
        return x.intersect(y)
    if how == "minus":
        return x.subtract(y)
    if how == "symmetric":
        return x.subtract(y).unionByName(y.subtract(x))
    raise ValueError(how)


def unpivot_lanes(wide: DataFrame, n: int, value: str, key: str = "v") -> DataFrame:
    """Snapshot columns "0".."n-1" back to rows; nulls are left out."""
    rows = wide.unpivot(key, [str(i) for i in range(n)], "snap", value).where(F.col(value).isNotNull())
    return rows.select(F.col("snap").cast("int").alias("snap"), key, value)


def without_out_edges(lineup: Lineup, snap: int) -> DataFrame:
    """Alive vertices of a snapshot that no edge leaves."""
    edges = lineup.single(snap)
    ends = edges.select(F.explode(F.array("src", "dst")).alias("v")).distinct()
    return ends.join(edges.select(F.col("src").alias("v")), "v", "left_anti")


def hash_sample(df: DataFrame, share: float, *keys: str, seed: str = "sample") -> DataFrame:
    """A deterministic sample: rows whose hashed key falls in the first ``share`` of the range."""
    head = F.conv(F.substring(hash_order(seed, *keys), 1, 8), 16, 10).cast("long")
    return df.where(head < F.lit(int(share * (1 << 32))))


def recursive_reach(edges: DataFrame, start: int, hops: int) -> DataFrame:
    """Vertices reached within a few hops, by a recursive query; for small graphs only (rows repeat per path length)."""
    spark = edges.sparkSession
    edges.createOrReplaceTempView("recursive_edges")
    return spark.sql(
        f"""WITH RECURSIVE r(v, hop) AS (SELECT CAST({start} AS BIGINT), 0 UNION ALL SELECT e.dst, r.hop + 1 FROM r JOIN recursive_edges e ON e.src = r.v WHERE r.hop < {hops})
        SELECT v, min(hop) AS hop FROM r GROUP BY v"""
    )


def grouping_sets(df: DataFrame, value: str, *sets: tuple[str, ...]) -> DataFrame:
    """Sums by each of several sets of columns."""
    names = list(dict.fromkeys(c for s in sets for c in s))
    return df.groupingSets([[F.col(c) for c in s] for s in sets], *names).agg(F.sum(value).alias("total"), F.grouping_id().alias("level"))


def top_per_group(df: DataFrame, group: str, order: Column, k: int) -> DataFrame:
    """The first k rows of every group; the limit is applied before the shuffle as well."""
    from pyspark.sql.window import Window

    return df.withColumn("place", F.row_number().over(Window.partitionBy(group).orderBy(order))).where(F.col("place") <= k)
