"""Is the result of a limit query valid?"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def limit_ok(got: DataFrame, full: DataFrame, n: int) -> DataFrame:
    """One row: rows, how many are answers, how many are different, and ok: min(n, all) different answers."""
    cols = got.columns
    marked = got.join(full.select(*cols).distinct().withColumn("_in", F.lit(1)), cols, "left")
    row = marked.agg(F.count("*").alias("n_rows"), F.count("_in").alias("n_valid"), F.count_distinct(*cols).alias("n_distinct"))
    total = full.select(*cols).distinct().limit(n).agg(F.count("*").alias("n_wanted"))
    same = (F.col("n_rows") == F.col("n_wanted")) & (F.col("n_valid") == F.col("n_rows")) & (F.col("n_distinct") == F.col("n_rows"))
    return row.crossJoin(total).withColumn("ok", same)
