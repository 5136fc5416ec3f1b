"""Run times, speedups, and how time grows with the number of snapshots."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from snaplane.sources.tables import drain


def timed(fn: Callable[[], DataFrame], repeat: int = 1) -> float:
    """Least wall seconds of running a plan without keeping its rows."""
    best = float("inf")
    for _ in range(repeat):
        began = time.perf_counter()
        drain(fn())
        best = min(best, time.perf_counter() - began)
    return best


def speedup(runs: DataFrame, base: str = "sequential") -> DataFrame:
    """(workload, strategy, seconds) to (workload, strategy, speedup) over the base strategy."""
    ref = runs.where(F.col("strategy") == base).select("workload", F.col("seconds").alias("__ref"))
    return runs.join(ref, "workload").select("workload", "strategy", (F.col("__ref") / F.col("seconds")).alias("speedup"))


def scaling_fit(runs: DataFrame) -> DataFrame:
    """(strategy, n, seconds) to the seconds per further snapshot and how straight the line is."""
    return runs.groupBy("strategy").agg(F.regr_slope("seconds", "n").alias("per_snapshot"), F.regr_intercept("seconds", "n").alias("fixed"), F.regr_r2("seconds", "n").alias("r2"))
