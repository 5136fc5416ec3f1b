"""Stand-in for a general-purpose graph system: plain SQL per snapshot, nothing kept between runs.

Triangles: vertices have colours, pairs are written once by the colours of their ends, and the same joins run for every
three colours inside one task, so that wedges are neither shuffled nor sorted.
"""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor
from functools import reduce
from itertools import product
from math import ceil, sqrt

from pyspark.sql import DataFrame

from snaplane.plans.lanegraph import Lineup
from snaplane.session import Scratch

#: Pairs of one hash table on average (beyond twice as many, joins sort), and jobs of one task each at a time at most.
HELD, JOBS = 1 << 21, 64


def _each(lineup: Lineup, text: str, view: str) -> DataFrame:
    spark = lineup.edges.sparkSession
    parts = []
    for snap in range(lineup.plan.n):
        lineup.single(snap).createOrReplaceTempView(view)
        parts.append(spark.sql(text.format(e=view, snap=snap)))
    return reduce(DataFrame.unionByName, parts)


def triangles(lineup: Lineup) -> DataFrame:
    spark = lineup.edges.sparkSession
    work = Scratch(spark, "generic-triangles")
    size = "SELECT count(*) AS n, min(least(src, dst)) AS low, max(greatest(src, dst)) AS high FROM {e}"
    pairs = """SELECT DISTINCT i, j, s, a, b FROM (
        SELECT /*+ REPARTITION(i, j, s) */ CAST(pmod(xxhash64(a), {r}) AS INT) i, CAST(pmod(xxhash64(b), {r}) AS INT) j, pmod(hash(a), 4) s, CAST(a AS {kind}) a, CAST(b AS {kind}) b
        FROM (SELECT least(src, dst) a, greatest(src, dst) b FROM {e})) SORT BY i, j, a, b"""
    cell = "(SELECT /*+ COALESCE(1) */ a, b FROM {{p}} WHERE i = {} AND j = {})"
    # Each part keeps to one partition, also where Spark would not see that a join of two single partitions is one.
    text = f"""SELECT count(*) AS triangles FROM (SELECT /*+ COALESCE(1), {{join}}(z) */ w.a
        FROM (SELECT /*+ COALESCE(1), {{join}}(y) */ x.a, y.b FROM {cell.format("{i}", "{j}")} x JOIN {cell.format("{j}", "{k}")} y ON x.b = y.a) w
        JOIN {cell.format("{i}", "{k}")} z ON z.a = w.a AND z.b = w.b)"""
    found = []
    with ThreadPoolExecutor(min(JOBS, spark.sparkContext.defaultParallelism + 2)) as pool:
        for snap in range(lineup.plan.n):
            work.drop_shuffles()
            lineup.single(snap).createOrReplaceTempView("generic_edges")
            n, low, high = spark.sql(size.format(e="generic_edges")).first()
            colours = max(1, ceil(sqrt(n / HELD)))
            kind = "INT" if n and -(1 << 31) <= low and high < 1 << 31 else "BIGINT"
            work.save(spark.sql(pairs.format(e="generic_edges", r=colours, kind=kind)).drop("s"), "pairs", "i", "j").createOrReplaceTempView("generic_pairs")
            most = spark.sql("SELECT coalesce(max(n), 0) FROM (SELECT count(*) AS n FROM generic_pairs GROUP BY i, j)").first()[0]
            join = "SHUFFLE_HASH" if most <= 2 * HELD else "MERGE"
            every = [text.format(p="generic_pairs", join=join, i=i, j=j, k=k) for i, j, k in product(range(colours), repeat=3)]
            found.append((snap, sum(pool.map(lambda t: spark.sql(t).collect()[0][0], every))))
            work.free("pairs")
    return spark.createDataFrame(found, "snap int, triangles long")


def pagerank(lineup: Lineup, iters: int = 20, damping: float = 0.85) -> DataFrame:
    steps = ["x0 AS (SELECT v.v, d.d, n.n, 1.0D / n.n AS rank FROM v LEFT JOIN d ON v.v = d.v CROSS JOIN n)"]
    for r in range(1, iters + 1):
        pulled = f"SELECT e.dst, sum(x.rank / x.d) AS m FROM {{e}} e JOIN x{r - 1} x ON e.src = x.v GROUP BY e.dst"
        steps.append(f"x{r} AS (SELECT x.v, x.d, x.n, (1D - {damping}D) / x.n + {damping}D * coalesce(m.m, 0D) AS rank FROM x{r - 1} x LEFT JOIN ({pulled}) m ON x.v = m.dst)")
    text = (
        "WITH v AS (SELECT src AS v FROM {e} UNION SELECT dst FROM {e}), d AS (SELECT src AS v, count(*) AS d FROM {e} GROUP BY src), n AS (SELECT count(*) AS n FROM v), "
        + ", ".join(steps)
        + f" SELECT {{snap}} AS snap, v, rank FROM x{iters}"
    )
    return _each(lineup, text, "generic_edges")
