"""How many times faster than the baseline."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def table(times: DataFrame, by: list[str], baseline: str = "early") -> DataFrame:
    """times (by.., method, ms) -> (by.., method, ms, base_ms, speedup); null where a side timed out."""
    base = times.where(F.col("method") == baseline).select(*by, F.col("ms").alias("base_ms"))
    return times.where(F.col("method") != baseline).join(base, by, "left").withColumn("speedup", F.round(F.col("base_ms") / F.col("ms"), 2))
