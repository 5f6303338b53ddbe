"""Do two frames give the same answers?"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..exec.bounded_count import bounded_count


def symmetric_difference(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows of one frame only, with multiplicity."""
    cols = sorted(a.columns)
    a, b = a.select(*cols), b.select(*cols)
    return a.exceptAll(b).withColumn("side", F.lit("left")).unionByName(b.exceptAll(a).withColumn("side", F.lit("right")))


def same_answers(a: DataFrame, b: DataFrame) -> bool:
    return symmetric_difference(a, b).isEmpty()


def equivalent_counts(a: DataFrame, b: DataFrame, keys: list[str], lo: int, hi: int | None = None) -> bool:
    """Same keys with lo to hi members."""
    return same_answers(bounded_count(a, keys, lo, hi), bounded_count(b, keys, lo, hi))


def prune_congruent(a: DataFrame, b: DataFrame, keys: list[str], t: int) -> bool:
    """Every key has the same min(t, size) in both: then they agree for all bounds that need t witnesses."""
    cap = lambda d: d.distinct().groupBy(*keys).agg(F.least(F.count("*"), F.lit(t)).alias("_n"))
    return same_answers(cap(a), cap(b))
