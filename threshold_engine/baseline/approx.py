"""Approximate group counts against a threshold: fast, and sometimes wrong."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def approx_threshold(df: DataFrame, x: list[str], y: list[str], lo: int, method: str = "hll", rsd: float = 0.05) -> DataFrame:
    """Keys whose estimated number of distinct y is lo or more. method: hll (registers) or theta (a sketch)."""
    member = F.struct(*y) if len(y) > 1 else F.col(y[0])
    if method == "theta":
        n = F.theta_sketch_estimate(F.theta_sketch_agg(F.xxhash64(*y)))
    else:
        n = F.approx_count_distinct(member, rsd)
    return df.groupBy(*x).agg(n.alias("_n")).where(F.col("_n") >= lo).select(*x)
