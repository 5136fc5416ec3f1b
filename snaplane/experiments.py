"""The experiment workloads: sweeps over concurrency, number of snapshots and similarity, and the comparisons.

``python -m snaplane.experiments --sf DIR [--snapshots N] [name ...]`` prints one table per workload.
Every function returns rows (workload, strategy, n, width, base, seconds, ...) as a DataFrame.
"""

from __future__ import annotations

import argparse
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from snaplane import queries as q
from snaplane.baselines import generic_sql, parallel, scatter_gather, sequential
from snaplane.measures import access, profile
from snaplane.measures.timing import scaling_fit, speedup, timed
from snaplane.operators import bfs, closeness, dfs, pagerank, scc, triangles
from snaplane.plans.lanegraph import Lineup
from snaplane.plans.results import over_cohorts
from snaplane.sources import graphs

RUN = "workload string, strategy string, n int, width int, base double, seconds double"


def _table(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame(rows, RUN)


def _six(lineup: Lineup, deep: Lineup, small: Lineup) -> dict[str, tuple[Lineup, Callable, Callable]]:
    """Per algorithm: its graph, the aligned form by width, and the ordinary form of one snapshot."""
    start, heads = bfs.pick_sources(deep, 40), bfs.pick_sources(deep, 40, "dfs")
    sample = small.cohort().vertices.select(F.col("v").alias("source")).orderBy(F.xxhash64("source")).limit(100)
    return {
        "pagerank": (lineup, lambda w: pagerank.run(lineup, 5, width=w), lambda e: sequential.pagerank(e, 5)),
        "triangles": (lineup, lambda w: triangles.count(lineup, width=w), sequential.triangles),
        "bfs4": (deep, lambda w: bfs.run(deep, start, 4, width=w), lambda e: sequential.bfs(e, start, 4)),
        "closeness": (small, lambda w: closeness.run(small, sample, width=w), lambda e: sequential.closeness(e, sample)),
        "dfs10": (deep, lambda w: dfs.run(deep, heads, 10, width=w), None),
        "scc": (deep, lambda w: scc.run(deep, "lockstep", w), None),
    }


def _graphs(spark: SparkSession, sf: str, n: int, base: float = 0.8) -> tuple[Lineup, Lineup, Lineup]:
    return q.buyers(spark, sf, n, None, base), q.buyers(spark, sf, n, 48, base), q.handoffs(spark, sf, n, "purchase")


def width_sweep(spark: SparkSession, sf: str, n: int = 16, widths: tuple[int, ...] = (1, 4, 16)) -> DataFrame:
    """Speedup as a function of how many snapshots run together (width 1 is one at a time)."""
    rows = [(name, "aligned", n, w, 0.8, timed(lambda w=w, fn=fn: fn(w))) for name, (_, fn, _) in _six(*_graphs(spark, sf, n)).items() for w in widths]
    runs = _table(spark, rows)
    alone = runs.where("width = 1").select("workload", F.col("seconds").alias("alone"))
    return runs.join(alone, "workload").withColumn("speedup", F.round(F.col("alone") / F.col("seconds"), 2)).drop("alone").orderBy("workload", "width")


def snapshot_sweep(spark: SparkSession, sf: str, counts: tuple[int, ...] = (4, 16), single: bool = True) -> DataFrame:
    """One at a time, scatter/gather and aligned as the number of snapshots grows."""
    rows = []
    for n in counts:
        big, _, small = _graphs(spark, sf, n)
        rows.append(("pagerank", "aligned", n, min(64, n), 0.8, timed(lambda: pagerank.run(big, 5))))
        rows.append(("pagerank", "scatter_gather", n, min(64, n), 0.8, timed(lambda: scatter_gather.run(big, "pagerank", iters=5))))
        rows.append(("pagerank", "parallel", n, 1, 0.8, timed(lambda: parallel.pagerank(big, 5))))
        rows.append(("triangles", "aligned", n, min(64, n), 0.8, timed(lambda: triangles.count(big, method="born"))))
        rows.append(("triangles", "scatter_gather", n, min(64, n), 0.8, timed(lambda: scatter_gather.run(big, "triangles"))))
        rows.append(("closeness", "aligned", n, min(64, n), 0.8, timed(lambda: closeness.run(small))))
        rows.append(("closeness", "scatter_gather", n, min(64, n), 0.8, timed(lambda: scatter_gather.run(small, "closeness"))))
        if single:
            rows.append(("pagerank", "sequential", n, 1, 0.8, timed(lambda: sequential.run(big, lambda e: sequential.pagerank(e, 5)))))
            rows.append(("triangles", "sequential", n, 1, 0.8, timed(lambda: sequential.run(big, sequential.triangles))))
            rows.append(("closeness", "sequential", n, 1, 0.8, timed(lambda: sequential.run(small, sequential.closeness))))
    return _table(spark, rows).orderBy("workload", "n", "strategy")


def scaling(runs: DataFrame) -> DataFrame:
    """Seconds per further snapshot of every strategy of a snapshot sweep."""
    return scaling_fit(runs.withColumn("strategy", F.concat_ws(" ", "workload", "strategy")))


def similarity_sweep(spark: SparkSession, sf: str, n: int = 16, bases: tuple[float, ...] = (0.0, 0.5, 0.8, 0.95)) -> DataFrame:
    """Aligned against one at a time as the first snapshot holds more of the graph, with shared reads."""
    rows = []
    for base in bases:
        big = q.buyers(spark, sf, n, None, base)
        reads = access.counts(big).first()
        shared = reads["independent"] / max(1, reads["aligned"])
        for name, fn, one in (("pagerank", lambda: pagerank.run(big, 5), lambda e: sequential.pagerank(e, 5)), ("triangles", lambda: triangles.count(big, method="born"), sequential.triangles)):
            together = timed(fn)
            alone = timed(lambda one=one: sequential.run(big, one))
            rows.append((name, n, base, together, alone, alone / together, shared))
    return spark.createDataFrame(rows, "workload string, n int, base double, aligned double, sequential double, speedup double, shared_reads double")


def dataset_table(spark: SparkSession, sf: str, distances: int | None = 20) -> DataFrame:
    """Size, degree and distances of every derived graph."""
    made = {
        "succession": graphs.succession(spark, sf), "succession_q45": graphs.succession(spark, sf, 45), "succession_q48": graphs.succession(spark, sf, 48), "handoff": graphs.handoff(spark, sf),
        "handoff_purchase": graphs.handoff(spark, sf, "purchase"), "trade": graphs.trade(spark, sf), "basket": graphs.basket(spark, sf), "open_orders": graphs.open_orders(spark, sf),
        "knn": graphs.knn(spark, sf), "page_links": graphs.page_links(spark, sf),
    }
    out = None
    for name, graph in made.items():
        part = profile.graph_profile(graph, name, distances)
        out = part if out is None else out.unionByName(part)
    return out


def generic_system(spark: SparkSession, sf: str, n: int = 8) -> DataFrame:
    """Plain SQL per snapshot against one aligned pass."""
    big = q.buyers(spark, sf, n)
    rows = [
        ("pagerank", "generic_sql", n, 1, 0.8, timed(lambda: generic_sql.pagerank(big, 5))), ("pagerank", "aligned", n, n, 0.8, timed(lambda: pagerank.run(big, 5))),
        ("triangles", "generic_sql", n, 1, 0.8, timed(lambda: generic_sql.triangles(big))), ("triangles", "aligned", n, n, 0.8, timed(lambda: triangles.count(big, method="born"))),
    ]
    runs = _table(spark, rows)
    return runs.join(speedup(runs, "generic_sql"), ["workload", "strategy"])


def message_memory(spark: SparkSession, sf: str, n: int = 8) -> DataFrame:
    """Messages and bytes of the scatter/gather triangle count, next to the edges it starts from."""
    big = q.buyers(spark, sf, n)
    return scatter_gather.message_stats(big, "triangles").withColumn("edges", F.lit(big.edges.count()))


def stack_sharing(spark: SparkSession, sf: str, n: int = 16) -> DataFrame:
    """Bytes and steps of shared and private stacks; with one lane the plain search takes over."""
    deep = q.buyers(spark, sf, n, 48)
    return dfs.cost(deep.cohort(), bfs.pick_sources(deep, 40, "dfs")).groupBy("stack").agg(F.sum("bytes").alias("bytes"), F.sum("pops").alias("pops"), F.sum("reads").alias("reads"))


def direction_tuning(spark: SparkSession, sf: str, n: int = 16) -> DataFrame:
    """One decision per cohort against one per lane."""
    big = q.buyers(spark, sf, n, 45)
    start = bfs.pick_sources(big, 40)
    return _table(spark, [("bfs4", d, n, n, 0.8, timed(lambda d=d: bfs.run(big, start, 4, d))) for d in ("push", "cohort", "per_lane")])


def scc_sharing(spark: SparkSession, sf: str, widths: tuple[int, ...] = (1, 4, 16)) -> DataFrame:
    """Strongly connected components gain little from running together."""
    deep = q.buyers(spark, sf, 16, 48)
    return _table(spark, [("scc", "lockstep", 16, w, 0.8, timed(lambda w=w: over_cohorts(deep, lambda g: scc.lanes(g, "lockstep"), w))) for w in widths])


WORKLOADS = {
    "width": width_sweep, "snapshots": snapshot_sweep, "similarity": similarity_sweep, "datasets": dataset_table, "generic": generic_system,
    "messages": message_memory, "stacks": stack_sharing, "directions": direction_tuning, "scc": scc_sharing,
}


def main() -> None:
    parser = argparse.ArgumentParser()
    parser.add_argument("--sf", default="/root/testdata/sf0.01")
    parser.add_argument("--master", default="local[8]")
    parser.add_argument("names", nargs="*", default=list(WORKLOADS))
    args = parser.parse_args()
    spark = (
        SparkSession.builder.master(args.master).config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", "8g").config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from snaplane.session import ship_package

    ship_package(spark)
    for name in args.names or list(WORKLOADS):
        print(f"## {name}")
        WORKLOADS[name](spark, args.sf).show(200, truncate=False)


if __name__ == "__main__":
    main()
