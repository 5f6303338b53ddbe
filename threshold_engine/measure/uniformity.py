"""Are samples uniform?"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def chi_square(sample: DataFrame, answers: DataFrame) -> DataFrame:
    """One row: draws, answers, chi2 against equal shares, and its normal score (Wilson-Hilferty); |score| under 3.3 is no surprise at 0.001."""
    cols = answers.columns
    counted = answers.distinct().join(sample.groupBy(*cols).agg(F.count("*").alias("_times")), cols, "left").fillna(0, ["_times"])
    n = counted.agg(F.sum("_times").alias("draws"), F.count("*").alias("answers"), F.sum(F.col("_times") * F.col("_times")).alias("squares"))
    chi2 = F.col("squares") * F.col("answers") / F.col("draws") - F.col("draws")
    df = F.col("answers") - 1
    score = (F.pow(F.col("chi2") / df, F.lit(1 / 3)) - (1 - 2 / (9 * df))) / F.sqrt(2 / (9 * df))
    return n.withColumn("chi2", chi2).withColumn("score", score).drop("squares")


def expected_distinct(draws: int, answers: int) -> float:
    return answers * (1 - math.exp(draws * math.log1p(-1 / answers))) if answers > 1 else 1.0
