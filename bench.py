"""Headline workloads; prints one JSON line.

Aligned runs take all snapshots; the one-at-a-time baseline runs a few snapshots, whose mean
time counts for each (it is linear in their number).
"""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
N = int(os.environ.get("BENCH_SNAPSHOTS", "64"))


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "8g"))
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from snaplane import queries as q
    from snaplane.baselines import parallel, sequential
    from snaplane.measures.timing import timed
    from snaplane.operators import bfs, closeness, dfs, neighbor_sum, pagerank, scc, triangles
    from snaplane.session import ship_package

    ship_package(spark)
    seconds: dict[str, float] = {}

    def run(name, fn):
        seconds[name] = round(timed(fn), 3)
        return seconds[name]

    began = time.perf_counter()
    buyers, traders, purchases, deep = q.buyers(spark, SF_DIR, N), q.traders(spark, SF_DIR, N), q.handoffs(spark, SF_DIR, 16, "purchase"), q.buyers(spark, SF_DIR, N, 48)
    seconds["load_and_plan"] = round(time.perf_counter() - began, 3)
    prop = q.balances(spark, SF_DIR)
    sparse = q.buyers(spark, SF_DIR, N, 45)
    start, heads = bfs.pick_sources(sparse, 40), bfs.pick_sources(deep, 40, "dfs")

    def few(lineup, algorithm):
        """Mean seconds of one snapshot, from the first and the last."""
        picks = [0, lineup.plan.n - 1]
        return sum(timed(lambda s=s: algorithm(lineup.single(s))) for s in picks) / len(picks)

    drained = timed(lambda: neighbor_sum.run(buyers, prop, width=16))  # warm-up
    del drained
    run("neighbor_sum_64", lambda: neighbor_sum.run(buyers, prop, width=16))
    run("pagerank_16", lambda: pagerank.run(q.buyers(spark, SF_DIR, 16), 20))
    run("pagerank5_64", lambda: pagerank.run(buyers, 5))
    run("pagerank5_16_parallel", lambda: parallel.pagerank(q.buyers(spark, SF_DIR, 16), 5))
    run("triangles_64_masks", lambda: triangles.count(traders))
    run("triangles_64_born", lambda: triangles.count(traders, method="born"))
    run("bfs4_64", lambda: bfs.run(sparse, start, 4))
    start16 = purchases.cohort().vertices.select(F.col("v").alias("source"))
    sample = start16.orderBy(F.xxhash64("source")).limit(200)
    run("closeness200_16", lambda: closeness.run(purchases, sample))
    run("dfs10_64", lambda: dfs.run(deep, heads, 10))
    run("scc_64", lambda: scc.run(deep, "tarjan"))
    run("scc_64_lockstep", lambda: scc.run(deep, "lockstep"))
    single = {
        "pagerank5": few(buyers, lambda e: sequential.pagerank(e, 5)),
        "triangles": few(traders, sequential.triangles),
        "bfs4": few(sparse, lambda e: sequential.bfs(e, start, 4)),
        "closeness200": few(purchases, lambda e: sequential.closeness(e, sample)),
    }
    speedup = {
        "pagerank5": single["pagerank5"] * N / seconds["pagerank5_64"], "triangles": single["triangles"] * N / seconds["triangles_64_born"],
        "bfs4": single["bfs4"] * N / seconds["bfs4_64"], "closeness200": single["closeness200"] * 16 / seconds["closeness200_16"],
    }
    print(
        json.dumps(
            {
                "metric": "headline_total", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": SF_DIR.rsplit("sf", 1)[-1],
                "single_snapshot_sec": {k: round(v, 3) for k, v in single.items()}, "speedup_over_one_at_a_time": {k: round(v, 1) for k, v in speedup.items()}, "snapshots": N,
            }
        ),
        flush=True,
    )
    spark.stop()


if __name__ == "__main__":
    main()
