"""Lane functions and snapshot tables for SQL."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

#: SQL bodies; plain expressions, so they inline into the plan.
SQL_FUNCTIONS = {
    "lane_mask": "(born INT, first INT, width INT) RETURNS BIGINT RETURN CASE WHEN greatest(born - first, 0) >= width THEN 0L WHEN width >= 64 THEN shiftleft(-1L, greatest(born - first, 0)) ELSE shiftleft(-1L, greatest(born - first, 0)) & (shiftleft(1L, width) - 1L) END",
    "lane_and": "(a BIGINT, b BIGINT) RETURNS BIGINT RETURN a & b",
    "lane_or": "(a BIGINT, b BIGINT) RETURNS BIGINT RETURN a | b",
    "lane_minus": "(a BIGINT, b BIGINT) RETURNS BIGINT RETURN a & ~b",
    "lane_count": "(a BIGINT) RETURNS INT RETURN bit_count(a)",
    "lane_list": "(a BIGINT) RETURNS ARRAY<INT> RETURN filter(sequence(0, 63), i -> getbit(a, i) = 1)",
}


@udtf(returnType="snap int, us bigint")
class Snapshots:
    """n equally spaced points from t0 to t1, in microseconds."""

    def eval(self, t0: int, t1: int, n: int):
        for i in range(n):
            yield i, t0 + i * (t1 - t0) // max(1, n - 1)


@udtf(returnType="lane int")
class Lanes:
    """The lanes of a mask."""

    def eval(self, mask: int):
        for lane in range(64):
            if mask >> lane & 1:
                yield (lane,)


def register(spark: SparkSession) -> None:
    """Make the functions callable from SQL in this session."""
    for name, body in SQL_FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}{body}")
    spark.udtf.register("snapshots", Snapshots)
    spark.udtf.register("lanes", Lanes)
