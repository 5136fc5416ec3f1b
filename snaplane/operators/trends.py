"""Series of per-snapshot values: ranks, changes, fits, outliers, clusters, roll-ups."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def rank_series(long: DataFrame, value: str) -> DataFrame:
    """(snap, v, value, place): place 1 is the largest; ties by id."""
    return long.withColumn("place", F.row_number().over(Window.partitionBy("snap").orderBy(F.col(value).desc(), "v")))


def top_k(long: DataFrame, value: str, k: int) -> DataFrame:
    return rank_series(long, value).where(F.col("place") <= k)


def delta_series(long: DataFrame, value: str) -> DataFrame:
    """Change against the previous and the first snapshot of the same vertex."""
    order = Window.partitionBy("v").orderBy("snap")
    return long.withColumn("delta", F.col(value) - F.lag(value).over(order)).withColumn("since_first", F.col(value) - F.first(value).over(order))


def risers(long: DataFrame, value: str, k: int, first: int, last: int) -> DataFrame:
    """The k vertices that gained most from one snapshot to another."""
    ends = long.where(F.col("snap").isin(first, last)).groupBy("v").agg(F.min_by(value, "snap").alias("old"), F.max_by(value, "snap").alias("new"), F.count(F.lit(1)).alias("seen"))
    return ends.where("seen = 2").select("v", "old", "new", (F.col("new") - F.col("old")).alias("gain")).orderBy(F.col("gain").desc(), "v").limit(k)


def always_top(long: DataFrame, value: str, k: int, share: float = 1.0) -> DataFrame:
    """Vertices among the k largest in at least a share of all snapshots."""
    snaps = long.select("snap").distinct().agg(F.count(F.lit(1)).alias("snaps"))
    times = top_k(long, value, k).groupBy("v").agg(F.count(F.lit(1)).alias("times"))
    return times.join(snaps, F.lit(True)).where(F.col("times") >= share * F.col("snaps")).select("v", "times")


def trend_fit(long: DataFrame, value: str) -> DataFrame:
    """(v, slope, r): least-squares slope per snapshot and correlation."""
    return long.groupBy("v").agg(F.regr_slope(value, "snap").alias("slope"), F.corr(value, "snap").alias("r"))


def smooth(long: DataFrame, value: str, width: int) -> DataFrame:
    """Moving mean and standard deviation over the last ``width`` snapshots of a vertex."""
    frame = Window.partitionBy("v").orderBy("snap").rowsBetween(-width + 1, 0)
    return long.withColumn("mean", F.avg(value).over(frame)).withColumn("spread", F.stddev_pop(value).over(frame))


def outliers(long: DataFrame, value: str, z: float) -> DataFrame:
    """Values at least z standard deviations from their snapshot's mean."""
    stats = long.groupBy("snap").agg(F.avg(value).alias("mean"), F.stddev_pop(value).alias("spread"))
    scored = long.join(F.broadcast(stats), "snap").withColumn("z", (F.col(value) - F.col("mean")) / F.col("spread"))
    return scored.where(F.abs("z") >= z).select("snap", "v", value, "z")


def cluster_series(long: DataFrame, value: str, n: int, k: int, seed: int = 1) -> DataFrame:
    """(v, cluster): k-means on the vertex's values over all snapshots, each centred and scaled."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    packed = long.groupBy("v").agg(F.map_from_entries(F.collect_list(F.struct("snap", value))).alias("m"))
    series = packed.select("v", F.transform(F.sequence(F.lit(0), F.lit(n - 1)), lambda i: F.coalesce(F.try_element_at("m", i.cast("int")), F.lit(0.0)).cast("double")).alias("s"))
    total = F.aggregate("s", F.lit(0.0), lambda a, x: a + x)
    shaped = series.select("v", array_to_vector(F.transform("s", lambda x: F.when(total > 0, x / total).otherwise(0.0))).alias("features"))
    return KMeans(k=k, seed=seed).fit(shaped).transform(shaped).select("v", F.col("prediction").alias("cluster"))


def rollup_series(long: DataFrame, dims: DataFrame, value: str, *levels: str) -> DataFrame:
    """Sums by the levels of ``dims`` (v, level...), by their prefixes, and in total, per snapshot."""
    return long.join(dims, "v").rollup("snap", *levels).agg(F.sum(value).alias("total"), F.count(F.lit(1)).alias("vertices")).where("snap is not null")


def cube_series(long: DataFrame, dims: DataFrame, value: str, *levels: str) -> DataFrame:
    """Sums by every subset of the levels, per snapshot."""
    return long.join(dims, "v").cube("snap", *levels).agg(F.sum(value).alias("total"), F.count(F.lit(1)).alias("vertices"), F.grouping_id().alias("level")).where("snap is not null")


def as_of(events: DataFrame, snapshots: DataFrame, time: str = "ts") -> DataFrame:
    """Each event with the latest snapshot at or before it; null before the first."""
    marks = snapshots.select(F.col("ts").cast("timestamp").alias("__t"), F.col("snap").alias("__s"))
    both = events.withColumn("__t", F.col(time).cast("timestamp")).withColumn("__s", F.lit(None).cast("int")).unionByName(marks, allowMissingColumns=True)
    day = F.to_date("__t")
    # Within a day by a window; across days the last mark of earlier days, from a table of one row per day.
    inside = Window.partitionBy("__d").orderBy("__t", F.col("__s").isNull()).rowsBetween(Window.unboundedPreceding, 0)
    marked = both.withColumn("__d", day).withColumn("__own", F.last("__s", ignorenulls=True).over(inside))
    days = marked.groupBy("__d").agg(F.max("__s").alias("__m"))
    carried = days.withColumn("__carry", F.last("__m", ignorenulls=True).over(Window.orderBy("__d").rowsBetween(Window.unboundedPreceding, -1))).drop("__m")
    kept = marked.join(F.broadcast(carried), "__d", "left").withColumn("snap", F.coalesce("__own", "__carry"))
    return kept.where(F.col("__s").isNull()).select(*events.columns, "snap")


def weak_edges(edges: DataFrame, triangles: DataFrame) -> DataFrame:
    """Undirected pairs (a, b) in no triangle (x, y, z)."""
    sides = triangles.select(F.explode(F.array(F.struct("x", "y"), F.struct(F.col("x"), F.col("z").alias("y")), F.struct(F.col("y").alias("x"), F.col("z").alias("y")))).alias("s"))
    used = sides.select(F.least("s.x", "s.y").alias("a"), F.greatest("s.x", "s.y").alias("b"))
    return edges.join(used, ["a", "b"], "left_anti")
