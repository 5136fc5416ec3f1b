"""Snapshot plans: which points of an evolving graph are looked at, and cohorts of lanes."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from snaplane.plans.temporal import TemporalGraph
from snaplane.session import Scratch

WIDE = 64
PAPER_RANGE = (4, 256)


@dataclass(frozen=True)
class SnapshotPlan:
    """``times[i]`` is the point of snapshot i (None for plans that count edges)."""

    n: int
    mode: str
    base: float
    times: tuple[int, ...] | None = None
    first: int | None = None
    last: int | None = None
    edges: int = 0
    seed: str = ""
    ranks: DataFrame | None = field(default=None, compare=False)

    def table(self, spark: SparkSession) -> DataFrame:
        times = self.times or (None,) * self.n
        rows = [(i, t, i == 0) for i, t in enumerate(times)]
        return spark.createDataFrame(rows, "snap int, us long, base boolean").select("snap", F.timestamp_micros("us").alias("ts"), "base")


def kth_time(edges: DataFrame, k: int, buckets: int = 4096) -> int:
    """The k-th smallest t_add, exactly: counts in ever finer equal buckets, one scan each, no sort."""
    low, high = edges.agg(F.min("t_add"), F.max("t_add")).first()
    before = 0
    while low < high:
        width = -(-(high - low + 1) // buckets)
        inside = edges.where(F.col("t_add").between(low, high)).groupBy(F.expr(f"(t_add - {low}L) div {width}L").alias("b")).count()
        for b, n in sorted((r["b"], r["count"]) for r in inside.collect()):  # at most `buckets` rows
            if before + n >= k:
                low, high = low + b * width, min(high, low + (b + 1) * width - 1)
                break
            before += n
    return low


def plan_snapshots(
    graph: TemporalGraph, n: int = 512, base: float = 0.8, mode: str | None = None, seed: str = "order", times: list[int] | None = None, step: int | None = None, order: str = "exact"
) -> SnapshotPlan:
    """Choose n snapshots.

    time: the first holds the first ``base`` share of edges in time, the rest follow at equal
    times. count: edges in a hashed order, equal numbers per step. at: given times. every: one
    per ``step`` microseconds from the first edge on. ``order='hash'`` places edges of a count
    plan by hash value instead of exact rank, without a sort.
    """
    mode = mode or ("time" if graph.timed else "count")
    if mode == "at":
        ordered = tuple(sorted(times or ()))
        return SnapshotPlan(len(ordered), mode, base, ordered)
    if mode == "every":
        low, high = graph.edges.agg(F.min("t_add"), F.max(F.greatest("t_add", F.coalesce("t_del", "t_add")))).first()
        found = tuple(range(low, high + step, step)) if low is not None else (0,)
        return SnapshotPlan(len(found), mode, base, found)
    if mode == "time":
        first, last, m = graph.edges.agg(F.min("t_add"), F.max("t_add"), F.count(F.lit(1))).first()
        if not m:
            return SnapshotPlan(n, mode, base, (0,) * n, 0, 0, 0)
        k = _ceil(base * m)
        start = kth_time(graph.edges, k) if k else first - 1
        gap = last - start
        return SnapshotPlan(n, mode, base, tuple(start + (i * gap) // max(1, n - 1) for i in range(n)), start, last, m)
    if mode == "count":
        m = graph.edges.count()
        ranks = ranked_edges(graph.edges, seed) if order == "exact" else None
        return SnapshotPlan(n, mode, base, None, None, None, m, seed, ranks)
    raise ValueError(f"unknown mode {mode}")


def _ceil(x: float) -> int:
    return int(-(-round(x * 10**9) // 10**9))


def hash_order(seed: str, *columns: Column | str) -> Column:
    """A deterministic random order that SQL engines share."""
    return F.md5(F.concat_ws("|", F.lit(seed), *[F.col(c).cast("string") if isinstance(c, str) else c.cast("string") for c in columns]).cast("binary"))


def ranked_edges(edges: DataFrame, seed: str) -> DataFrame:
    """(src, dst, r): rank from 1 in hashed order, by range partitions and their counts; no task sees all rows."""
    work = Scratch(edges.sparkSession, "ranks")
    keyed = edges.select("src", "dst").distinct().withColumn("k", hash_order(seed, "src", "dst"))
    parts = max(1, int(edges.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    spread = work.save(keyed.repartitionByRange(parts, "k", "src", "dst").withColumn("p", F.spark_partition_id()), "spread")
    counts = spread.groupBy("p").count()  # one row per partition
    before = F.coalesce(F.sum("count").over(Window.orderBy("p").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    offsets = F.broadcast(counts.select(F.col("p"), before.alias("before")))
    inside = F.row_number().over(Window.partitionBy("p").orderBy("k", "src", "dst"))
    return spread.withColumn("i", inside).join(offsets, "p").select("src", "dst", (F.col("i") + F.col("before")).cast("long").alias("r"))


def with_born(graph: TemporalGraph, plan: SnapshotPlan) -> DataFrame:
    """(src, dst, born): ordinal of the first snapshot that holds the edge; later ones have it too.

    For graphs without deletes. Edges after the last snapshot are left out.
    """
    edges, n = graph.edges, plan.n
    if plan.mode == "time":
        start, gap = plan.first, (plan.last or 0) - (plan.first or 0)
        after = F.expr(f"((t_add - {start}L) * {n - 1}L + {gap}L - 1L) div {gap}L") if gap > 0 and n > 1 else F.lit(0)
        born = F.when(F.col("t_add") <= start, F.lit(0)).otherwise(after)
        rows = edges.select("src", "dst", born.cast("int").alias("born"))
        return rows.where("born = 0") if n == 1 else rows
    if plan.mode == "count":
        base, m = _ceil(plan.base * plan.edges), plan.edges
        if plan.ranks is None:  # by hash value: shares hold on average
            share = F.pmod(F.xxhash64(F.lit(plan.seed), "src", "dst"), F.lit(1 << 40)) / float(1 << 40)
            late = F.floor((share - plan.base) / max(1e-12, 1 - plan.base) * (n - 1)) + 1
            return edges.select("src", "dst", F.when(share < plan.base, F.lit(0)).otherwise(F.least(late, F.lit(max(0, n - 1)))).cast("int").alias("born"))
        late = F.expr(f"1 + ((r - {base}L - 1L) * {n - 1}L) div {max(1, m - base)}L")
        rows = plan.ranks.select("src", "dst", F.when(F.col("r") <= base, F.lit(0)).otherwise(late).cast("int").alias("born"))
        return rows.where("born = 0") if n == 1 else rows
    times = F.array(*[F.lit(t) for t in plan.times])
    born = F.size(F.filter(times, lambda t: t < F.col("t_add")))
    return edges.select("src", "dst", born.cast("int").alias("born")).where(F.col("born") < n)


def with_spans(graph: TemporalGraph, plan: SnapshotPlan) -> DataFrame:
    """(src, dst, lo, hi): snapshots lo to hi-1 hold this span of the edge. Empty spans are left out."""
    times = F.array(*[F.lit(t).cast("long") for t in plan.times])
    lo = F.size(F.filter(times, lambda t: t < F.col("t_add")))
    hi = F.when(F.col("t_del").isNull(), F.lit(plan.n)).otherwise(F.size(F.filter(times, lambda t: t < F.col("t_del"))))
    return graph.edges.select("src", "dst", lo.alias("lo"), hi.alias("hi")).where("lo < hi")


def cohorts(n: int, width: int = WIDE) -> list[tuple[int, int]]:
    """(first lane, width) of each pass."""
    return [(a, min(width, n - a)) for a in range(0, n, width)]


def choose_width(n: int, policy: str = "fixed", vertices: int = 0, properties: int = 1, memory: int = 0, partitions: int = 1) -> int:
    """Degree of concurrency: 64; as near n as 4 to 256 allows; or what a task's memory holds of V*w*8 bytes per property."""
    if policy == "fixed":
        return min(WIDE, n)
    if policy == "range":
        return max(PAPER_RANGE[0], min(PAPER_RANGE[1], n))
    if policy == "memory":
        fit = memory * partitions // max(1, vertices * properties * 8)
        width = 1
        while width * 2 <= min(fit, n, PAPER_RANGE[1]):
            width *= 2
        return width
    raise ValueError(f"unknown policy {policy}")
