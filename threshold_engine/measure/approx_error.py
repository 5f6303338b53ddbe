"""Errors of approximate counts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def threshold_errors(accepted: DataFrame, exact: DataFrame, keys: list[str]) -> DataFrame:
    """One row: keys accepted by both, accepted wrongly, rejected wrongly."""
    both = accepted.select(*keys).withColumn("a", F.lit(1)).join(exact.select(*keys).withColumn("e", F.lit(1)), keys, "full")
    count = lambda cond: F.count(F.when(cond, 1))
    return both.agg(count(F.col("a").isNotNull() & F.col("e").isNotNull()).alias("right"), count(F.col("e").isNull()).alias("false_accepts"), count(F.col("a").isNull()).alias("false_rejects"))


def relative_error(approx: DataFrame, exact: DataFrame) -> DataFrame:
    return approx.select(F.col("answers").alias("approx")).crossJoin(exact.select(F.col("answers").alias("exact"))).withColumn("relative_error", F.abs(F.col("approx") - F.col("exact")) / F.col("exact"))
