"""Readers and sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from snaplane.schema import EDGES, EVENTS


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def edges_from_csv(spark: SparkSession, path: str, header: bool = True) -> DataFrame:
    """Edge list with columns src, dst, t_add, t_del; no schema is inferred."""
    return spark.read.schema(EDGES).option("header", header).csv(path)


def edges_from_json(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(EDGES).json(path)


def edges_from_rows(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    """In-memory edges: tuples of (src, dst, t_add[, t_del])."""
    return spark.createDataFrame([(*r, None) if len(r) == 3 else r for r in rows], EDGES)


def event_stream(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """Streaming reader of event files."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def write_edges(df: DataFrame, table: str, key: str = "src", buckets: int = 64) -> None:
    """Bucketed and sorted edge table: later joins on ``key`` need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(table)


def write_by_snapshot(df: DataFrame, path: str) -> None:
    df.write.mode("overwrite").partitionBy("snap").parquet(path)


def write_lane_edges(df: DataFrame, path: str, band: int = 64) -> None:
    """Lane edges partitioned by cohort band of ``born``, so that early cohorts read few files."""
    from pyspark.sql import functions as F

    df.withColumn("band", (F.col("born") / band).cast("int")).repartition("band").sortWithinPartitions("src").write.mode("overwrite").partitionBy("band").parquet(path)


def drain(df: DataFrame) -> None:
    """Run a plan without keeping its rows."""
    df.write.format("noop").mode("overwrite").save()
