"""Keys whose number of (distinct) members lies within bounds."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .prune import check_keys


def within(count, lo: int, hi: int | None):
    """The threshold predicate on a count column."""
    c = F.col(count) if isinstance(count, str) else count
    return c >= lo if hi is None else (c >= lo) & (c <= hi)


def bounded_count(df: DataFrame, keys: list[str], lo: int, hi: int | None = None, counted: list[str] | None = None, distinct: bool = True) -> DataFrame:
    """Keys with lo <= number of members <= hi (None: no upper bound).

    counted: the columns that make a member, all but keys if None; members with a null are not counted. Without keys
    the result is one row (column holds) or none. lo = 0 needs a domain of keys, which one relation doesn't give.
    """
    if lo < 0 or (hi is not None and hi < 0):
        raise ValueError("bounds can't be negative")
    keys = list(keys)
    check_keys(df, keys)
    if hi is not None and lo > hi:
        return df.select(*keys).limit(0) if keys else df.select(F.lit(True).alias("holds")).limit(0)
    if lo == 0 and keys:
        raise ValueError("lo = 0 also asks for keys that are not in the relation: give threshold_query a domain")
    counted = [c for c in df.columns if c not in keys] if counted is None else list(counted)
    rows = df.select(*keys, *counted).dropna(subset=counted) if counted else df.select(*keys)
    if distinct:
        rows = rows.distinct()
    n = rows.groupBy(*keys).agg(F.count("*").alias("_n")).where(within("_n", lo, hi))
    return n.select(*keys) if keys else n.select(F.lit(True).alias("holds"))


def capped_count(df: DataFrame, keys: list[str], t: int, counted: list[str]) -> DataFrame:
    """keys with witness_count = min(t, distinct members) and saturated, whether the cap was reached."""
    from .prune import prune

    kept = prune(df.dropna(subset=counted), keys, t, counted)
    return kept.groupBy(*keys).agg(F.count("*").alias("witness_count")).withColumn("saturated", F.col("witness_count") >= t)


def multi_threshold(df: DataFrame, keys: list[str], bounds: dict[str, tuple[int, int | None]], counted: list[str]) -> DataFrame:
    """A flag for each named [lo, hi] from one capped count."""
    from ..plan.threshold import witness_bound

    t = max(witness_bound(lo, hi) for lo, hi in bounds.values())
    c = capped_count(df, keys, t, counted)
    return c.select(*keys, *[within("witness_count", lo, hi).alias(name) for name, (lo, hi) in bounds.items()])
