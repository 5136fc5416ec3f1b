"""Whether two long results are the same."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def differences(a: DataFrame, b: DataFrame, digits: int = 10) -> DataFrame:
    """Rows of either result that the other lacks; doubles are rounded."""

    def rounded(df: DataFrame) -> DataFrame:
        return df.select(*[F.round(c, digits).alias(c) if t in ("double", "float") else F.col(c) for c, t in sorted(df.dtypes)])

    x, y = rounded(a), rounded(b)
    return x.exceptAll(y).withColumn("side", F.lit("left")).unionByName(y.exceptAll(x).withColumn("side", F.lit("right")))


def assert_same(a: DataFrame, b: DataFrame, digits: int = 10) -> None:
    rows = differences(a, b, digits).take(5)
    if rows:
        raise AssertionError(f"results differ: {rows}")
