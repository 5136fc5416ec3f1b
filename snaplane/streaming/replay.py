"""Streams over event files: snapshots at period ends, hand-offs, sessions, late rows, cohorts.

The operators take and return streaming DataFrames; the replay functions run a stream over
all files to its end and return its table, which equals the batch result.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from snaplane.schema import EVENTS
from snaplane.session import Scratch

DAY = 86_400_000_000


def _files(sf_dir: str) -> str:
    """A pattern, since a stream's path must be a folder or a pattern."""
    return f"{sf_dir}/event[s].parquet"


def edge_stream(spark: SparkSession, path: str, watermark: str = "1 day", unique: bool = True) -> DataFrame:
    """Events as an append-only stream with zoned time, a watermark, and each event once."""
    events = spark.readStream.schema(EVENTS).parquet(path).withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", watermark)
    return events.dropDuplicatesWithinWatermark(["event_id"]) if unique else events


def snapshot_windows(stream: DataFrame, every: str = "1 day") -> DataFrame:
    """Counts per tumbling period and event type: snapshots at equal times."""
    return stream.groupBy(F.window("ts", every), "event_type").agg(F.count(F.lit(1)).alias("events"), F.approx_count_distinct("event_id").alias("distinct_events"))


def sliding(stream: DataFrame, length: str, step: str) -> DataFrame:
    """Events of the last ``length`` at every ``step``: a graph whose edges also go."""
    return stream.groupBy(F.window("ts", length, step), "user_id").agg(F.count(F.lit(1)).alias("events"))


def sessions(spark: SparkSession, sf_dir: str, gap: str = "6 hours") -> DataFrame:
    stream = edge_stream(spark, _files(sf_dir), "1 day", unique=False)
    found = stream.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("events"))
    return _replay(found.select("user_id", F.col("w.start").alias("began"), "events"), "complete").select("user_id", F.col("began").cast("timestamp_ntz").alias("began"), "events")


def _last_user(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    last = state.get[0] if state.exists else None
    rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
    users = rows["user_id"].tolist()
    pairs = list(zip(([last] if last is not None else []) + users[:-1], users if last is not None else users[1:], strict=True))
    if users:
        state.update((users[-1],))
    yield pd.DataFrame({"event_type": [key[0]] * len(pairs), "src": [a for a, _ in pairs], "dst": [b for _, b in pairs]})


def handoffs(stream: DataFrame) -> DataFrame:
    """(event_type, src, dst) in order of arrival; the state is the last user of each type."""
    return stream.groupBy("event_type").applyInPandasWithState(_last_user, "event_type string, src long, dst long", "last long", "append", GroupStateTimeout.NoTimeout)


def enrich(stream: DataFrame, properties: DataFrame, key: str = "user_id") -> DataFrame:
    """Stream rows with static vertex properties."""
    return stream.join(properties, key, "left")


def followed(first: DataFrame, second: DataFrame, within: str = "1 hour") -> DataFrame:
    """Stream-stream join: an event of ``second`` by the same user within a time after one of ``first``."""
    a = first.select(F.col("user_id").alias("u1"), F.col("ts").alias("t1"), F.col("event_id").alias("e1"))
    b = second.select(F.col("user_id").alias("u2"), F.col("ts").alias("t2"), F.col("event_id").alias("e2"))
    return a.join(b, (F.col("u1") == F.col("u2")) & (F.col("t2") >= F.col("t1")) & (F.col("t2") <= F.col("t1") + F.expr(f"INTERVAL {within}")))


def run_cohorts(stream: DataFrame, algorithm: Callable[[DataFrame, int], None], checkpoint: str):
    """Hand every micro-batch to the batch engine."""
    return stream.writeStream.foreachBatch(algorithm).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def _replay(stream: DataFrame, mode: str) -> DataFrame:
    """Run to the end of the files, each micro-batch written to the shared folder."""
    spark = stream.sparkSession
    work = Scratch(spark, "stream")
    last: dict[str, int] = {}

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{work.root}/out/batch={number}")
        last["n"] = number

    query = stream.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", f"{work.root}/checkpoint-{uuid.uuid4().hex}").trigger(availableNow=True).start()
    query.awaitTermination()
    if not last:
        return spark.createDataFrame([], stream.schema)
    if mode == "complete":
        return spark.read.schema(stream.schema).parquet(f"{work.root}/out/batch={last['n']}")
    return spark.read.parquet(f"{work.root}/out").drop("batch")


def daily_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    stream = edge_stream(spark, _files(sf_dir), "1 day", unique=True)
    counts = stream.groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("events"))
    rows = _replay(counts.select(F.to_date("w.start").alias("day"), "event_type", "events"), "update")
    return rows.groupBy("day", "event_type").agg(F.max("events").alias("events")).withColumn("distinct_events", F.col("events"))


def handoff_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    stream = edge_stream(spark, _files(sf_dir), unique=False)
    return _replay(handoffs(stream), "append").groupBy("event_type", "src", "dst").agg(F.count(F.lit(1)).alias("times"))


def _arrivals(spark: SparkSession, sf_dir: str, work: Scratch, turn: Column, turns: int) -> DataFrame:
    """The events as a stream that arrives in ``turns`` files, one a micro-batch: those of turn 0 first."""
    events = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("turn", turn)
    for n in range(turns):  # a few files, whose times of writing are the order of arrival
        events.where(F.col("turn") == n).drop("turn").coalesce(1).write.parquet(f"{work.root}/arrivals/turn={n}")
    stream = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", 1).parquet(f"{work.root}/arrivals/turn=*")
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


class Marks:
    """What each micro-batch saw, one row a batch in the shared folder: a restarted stream goes on from it."""

    def __init__(self, work: Scratch):
        self.work, self.path = work, f"{work.root}/marks"

    def before(self, number: int) -> tuple[int | None, int | None]:
        """Greatest time, and first day not closed, before a batch."""
        if not number:
            return None, None
        return tuple(self.table().where(F.col("batch") < number).agg(F.max("top"), F.max("closed")).first())

    def put(self, number: int, **values: int | None) -> None:
        row = {"events": None, "late": None, "top": None, "closed": None, **values}
        self.work.spark.createDataFrame([tuple(row.values())], "events long, late long, top long, closed long").write.mode("overwrite").parquet(f"{self.path}/batch={number}")

    def table(self) -> DataFrame:
        return self.work.spark.read.schema("events long, late long, top long, closed long, batch long").parquet(self.path)


def late_rows(spark: SparkSession, sf_dir: str, delay: int = 7 * DAY, turns: int = 4) -> DataFrame:
    """(events, late): rows of a stream whose files come out of order, and those more than ``delay`` behind what came before."""
    work = Scratch(spark, "stream")
    marks = Marks(work)

    def count(batch: DataFrame, number: int) -> None:
        top = marks.before(number)[0]
        mark = F.lit(None).cast("long") if top is None else F.lit(top - delay)
        n, late, newest = batch.agg(F.count(F.lit(1)), F.count_if(F.unix_micros("ts") < mark), F.max(F.unix_micros("ts"))).first()
        marks.put(number, events=n, late=late, top=newest)

    run_cohorts(_arrivals(spark, sf_dir, work, F.pmod("event_id", F.lit(turns)), turns), count, f"{work.root}/checkpoint").awaitTermination()
    return marks.table().agg(F.coalesce(F.sum("events"), F.lit(0)).alias("events"), F.coalesce(F.sum("late"), F.lit(0)).alias("late"))


def edges_by_day(spark: SparkSession, sf_dir: str, turns: int = 4, delay: int = DAY) -> DataFrame:
    """(snap, new_edges): hand-off edges by the first day that has them.

    Events arrive in order of time. When the watermark, ``delay`` behind the newest event, has
    passed a day's end, that day is closed and its cohort runs: the batch engine makes the
    edges of the days that closed with this micro-batch and keeps those no earlier day had.
    """
    from snaplane.sources.graphs import handoff

    work = Scratch(spark, "stream")
    marks = Marks(work)
    rows_path, edges_path = f"{work.root}/rows", f"{work.root}/edges"
    low, high = spark.read.parquet(f"{sf_dir}/events.parquet").agg(*[f(F.unix_micros(F.col("ts").cast("timestamp"))) for f in (F.min, F.max)]).first()
    if low is None:
        return spark.createDataFrame([], "snap int, new_edges long")

    def close(number: int, start: int, stop: int) -> None:
        """Run the cohort of days start to stop - 1."""
        micros = F.unix_micros(F.col("ts").cast("timestamp"))
        days = spark.read.schema(EVENTS).parquet(f"{rows_path}/*").where((micros >= start * DAY) & (micros < stop * DAY))
        days.write.mode("overwrite").parquet(f"{work.root}/closed-{number}/events.parquet")
        edges = handoff(spark, f"{work.root}/closed-{number}").edges.select("src", "dst", F.expr(f"t_add div {DAY}L").alias("day"))
        if number:
            known = spark.read.schema(edges.schema).parquet(*[f"{edges_path}/batch={k}" for k in range(number)])
            edges = edges.join(known.select("src", "dst"), ["src", "dst"], "left_anti")
        edges.write.mode("overwrite").parquet(f"{edges_path}/batch={number}")

    def keep(batch: DataFrame, number: int) -> None:
        batch.withColumn("ts", F.col("ts").cast("timestamp_ntz")).write.mode("overwrite").parquet(f"{rows_path}/batch={number}")
        top, closed = marks.before(number)
        newest = batch.agg(F.max(F.unix_micros("ts"))).first()[0]
        top = max(x for x in (top, newest, low) if x is not None)
        start = low // DAY if closed is None else closed
        stop = max(start, (top - delay) // DAY)
        close(number, start, stop)
        marks.put(number, top=top, closed=stop)

    span = (high - low) // turns + 1
    turn = ((F.unix_micros(F.col("ts").cast("timestamp")) - low) / span).cast("int")
    run_cohorts(_arrivals(spark, sf_dir, work, turn, turns), keep, f"{work.root}/checkpoint").awaitTermination()
    last, closed = marks.table().agg(F.max("batch"), F.max("closed")).first()
    close(last + 1, closed, high // DAY + 1)
    edges = spark.read.parquet(edges_path).select("src", "dst", "day")
    first = edges.agg(F.min("day").alias("first"))
    return edges.join(F.broadcast(first), F.lit(True)).groupBy((F.col("day") - F.col("first")).cast("int").alias("snap")).agg(F.count(F.lit(1)).alias("new_edges"))
