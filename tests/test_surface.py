"""Sources, sinks, SQL functions, streams, relational operators, measures of time."""

import datetime as dt

import pytest
from pyspark.sql import functions as F

from snaplane import queries as q
from snaplane.functions import sqlfuncs
from snaplane.measures import timing
from snaplane.operators import relational
from snaplane.plans.temporal import temporal_graph
from snaplane.schema import require_columns
from snaplane.sources import tables
from snaplane.streaming import replay


def test_edge_lists_from_files(spark, tmp_path):
    rows = [(1, 2, dt.datetime(2024, 1, 1), None), (2, 3, dt.datetime(2024, 1, 2), dt.datetime(2024, 1, 3))]
    made = tables.edges_from_rows(spark, rows)
    made.write.option("header", True).csv(str(tmp_path / "c"))
    made.write.json(str(tmp_path / "j"))
    assert tables.edges_from_csv(spark, str(tmp_path / "c")).exceptAll(made).count() == 0
    assert tables.edges_from_json(spark, str(tmp_path / "j")).exceptAll(made).count() == 0


def test_bucketed_edges_join_without_an_exchange_of_edges(spark, small):
    lineup = q.buyers(spark, small, 3)
    tables.write_edges(lineup.edges, "bucketed_edges", "src", 4)
    edges = spark.table("bucketed_edges").hint("merge")
    joined = edges.join(edges.select(F.col("src"), F.col("dst").alias("other")), "src")
    assert "Exchange" not in joined._jdf.queryExecution().executedPlan().toString()
    spark.sql("DROP TABLE bucketed_edges")


def test_partitioned_sinks(spark, small, tmp_path):
    lineup = q.buyers(spark, small, 3)
    tables.write_lane_edges(lineup.edges, str(tmp_path / "lanes"), 2)
    back = spark.read.parquet(str(tmp_path / "lanes"))
    assert back.count() == lineup.edges.count() and {r[0] for r in back.select("band").distinct().collect()} == {0, 1}
    tables.write_by_snapshot(lineup.long_edges(), str(tmp_path / "snaps"))
    assert spark.read.parquet(str(tmp_path / "snaps")).where("snap = 1").count() == lineup.single(1).count()


def test_missing_columns_are_named(spark):
    with pytest.raises(ValueError, match="dst"):
        require_columns(spark.range(1).toDF("src"), "src", "dst")


def test_sql_surface(spark):
    sqlfuncs.register(spark)
    row = spark.sql("SELECT lane_mask(2, 0, 5), lane_mask(70, 64, 64), lane_mask(64, 0, 64), lane_and(6, 3), lane_or(6, 3), lane_minus(6, 3), lane_count(6), lane_list(6)").first()
    assert list(row) == [0b11100, -64, 0, 2, 7, 4, 2, [1, 2]]
    assert [r[0] for r in spark.sql("SELECT lane FROM lanes(6)").collect()] == [1, 2]
    assert [tuple(r) for r in spark.sql("SELECT * FROM snapshots(0, 90, 4)").collect()] == [(0, 0), (1, 30), (2, 60), (3, 90)]


def test_overlaps_are_found_once(spark):
    a = spark.createDataFrame([(i, i * 10, i * 10 + 25) for i in range(20)], "a int, lo long, hi long")
    b = spark.createDataFrame([(i, i * 17, i * 17 + 3) for i in range(12)], "b int, lo long, hi long")
    got = sorted((r["a"], r["r_b"]) for r in relational.overlap_join(a, b, 8).collect())
    assert got == sorted((i, j) for i in range(20) for j in range(12) if i * 10 < j * 17 + 3 and j * 17 < i * 10 + 25)


def test_ranges_of_snapshots(spark, small):
    lineup = q.openings(spark, small)
    every = relational.alive_between(lineup, 0, 1)
    assert every.exceptAll(relational.set_operation(lineup, 0, 1, "intersect")).count() == 0
    assert relational.alive_between(lineup, 0, 1, every=False).count() == relational.set_operation(lineup, 0, 1, "union").count()
    assert relational.set_operation(lineup, 0, 1, "minus").count() == lineup.single(0).count() - every.count()


def events(spark, rows, path, name="events.parquet"):
    df = spark.createDataFrame([(i, dt.datetime(2024, 1, d, h), u, "view", 0.0, None) for i, d, h, u in rows], "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string")
    df.coalesce(1).write.mode("overwrite").parquet(str(path / name))


def test_stream_sliding_and_pairs(spark, tmp_path):
    events(spark, [(1, 1, 1, 7), (2, 1, 2, 7), (3, 1, 9, 8)], tmp_path)
    stream = replay.edge_stream(spark, str(tmp_path / "events.parquet"), unique=False)
    slid = replay._replay(replay.sliding(stream, "2 hours", "1 hour").select(F.col("window.start").alias("w"), "user_id", "events"), "complete")
    assert slid.agg(F.sum("events")).first()[0] == 6
    pairs = replay._replay(replay.followed(stream, replay.edge_stream(spark, str(tmp_path / "events.parquet"), unique=False)), "append")
    assert sorted((r["e1"], r["e2"]) for r in pairs.collect()) == [(1, 1), (1, 2), (2, 2), (3, 3)]
    known = spark.createDataFrame([(7, "x")], "user_id long, name string")
    rich = replay._replay(replay.enrich(stream, known).select("event_id", "name"), "append")
    assert {r["event_id"]: r["name"] for r in rich.collect()} == {1: "x", 2: "x", 3: None}


def test_stream_counts_each_event_once(spark, tmp_path):
    events(spark, [(1, 1, 1, 7), (1, 1, 1, 7), (2, 2, 1, 8)], tmp_path)
    assert sorted(r["events"] for r in replay.daily_counts(spark, str(tmp_path)).collect()) == [1, 1]


def test_speedup_and_scaling(spark):
    runs = spark.createDataFrame([("w", "sequential", 4, 8.0), ("w", "aligned", 4, 2.0), ("w", "sequential", 8, 16.0), ("w", "aligned", 8, 3.0)], "workload string, strategy string, n int, seconds double")
    got = {r["strategy"]: r["speedup"] for r in timing.speedup(runs.where("n = 4")).collect()}
    assert got == {"sequential": 1.0, "aligned": 4.0}
    fit = {r["strategy"]: (r["per_snapshot"], r["r2"]) for r in timing.scaling_fit(runs).collect()}
    assert fit["sequential"] == (2.0, 1.0) and fit["aligned"] == (0.25, 1.0)
    assert timing.timed(lambda: spark.range(10)) > 0


def test_spans_without_length_are_no_edges(spark):
    same = dt.datetime(2024, 1, 1)
    assert temporal_graph(tables.edges_from_rows(spark, [(1, 2, same, same)]), t_del="t_del").edges.count() == 0
