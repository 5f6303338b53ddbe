"""The pruning operator: of each group of rows with equal keys, at most t different witnesses stay."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

HOWS = ("canonical", "arbitrary", "hashed", "rank_fused", "array", "udtf")


def check_keys(df: DataFrame, columns: list[str]) -> None:
    bad = [f.name for f in df.schema.fields if f.name in columns and isinstance(f.dataType, (T.MapType, T.VariantType))]
    if bad:
        raise ValueError(f"maps and variants can't be grouped or ordered: {bad}")


def prune(df: DataFrame, keys: list[str], t: int, witness: list[str] | None = None, how: str = "canonical", is_set: bool = False) -> DataFrame:
    """A subset of the distinct (keys, witness) tuples with min(t, size) of each group.

    canonical and rank_fused keep the t smallest witnesses, so results do not depend on partitioning and pruning is
    idempotent, associative and distributive over unions. canonical removes duplicates in the tasks that made them,
    then over (keys, witness), which spreads hub keys, and then sends t rows a key and task at most; is_set says that
    there are no duplicates, which leaves the last of these steps. rank_fused ranks before it removes duplicates, in one
    shuffle, to which a hub key sends the duplicates of its t smallest witnesses too. arbitrary keeps any t, hashed the t
    smallest by hash; array gives (keys, witnesses) with one struct array a key; udtf stops reading a group in Python
    after t witnesses. t is at most the session's spark.sql.optimizer.windowGroupLimitThreshold for the cap to reach
    below the shuffle.
    """
    if how not in HOWS:
        raise ValueError(f"how must be one of {HOWS}")
    if t < 0:
        raise ValueError("t can't be negative")
    keys = list(keys)
    witness = [c for c in df.columns if c not in keys] if witness is None else list(witness)
    check_keys(df, [*keys, *witness])
    rows = df.select(*keys, *witness)
    if how == "array":
        kept = prune(df, keys, t, witness, "canonical", is_set)
        return kept.groupBy(*keys).agg(F.array_sort(F.collect_list(F.struct(*witness))).alias("witnesses"))
    if t == 0:
        return rows.limit(0)
    single = rows if is_set else rows.distinct()
    if not witness:
        return single
    if not keys:
        flat = single
        return flat.limit(t) if how == "arbitrary" else flat.orderBy(*([F.xxhash64(*witness)] if how == "hashed" else []), *witness).limit(t)
    if t == 1 and how in ("canonical", "rank_fused"):
        return rows.groupBy(*keys).agg(F.min(F.struct(*witness)).alias("_w")).select(*keys, *[F.col("_w")[c].alias(c) for c in witness])
    if how == "udtf":
        from ..udf.prune_table import prune_with_udtf

        return prune_with_udtf(single, keys, witness, t)
    by = Window.partitionBy(*keys)
    if how == "rank_fused":
        ranked = rows.withColumn("_rank", F.dense_rank().over(by.orderBy(*witness)))
        return ranked.where(F.col("_rank") <= t).drop("_rank").distinct()
    order = {"canonical": witness, "hashed": [F.xxhash64(*witness), *witness], "arbitrary": [F.lit(0)]}[how]
    ranked = single.withColumn("_rank", F.row_number().over(by.orderBy(*order)))
    return ranked.where(F.col("_rank") <= t).drop("_rank")


def prune_union(parts: list[DataFrame], keys: list[str], t: int, witness: list[str] | None = None) -> DataFrame:
    """prune of the union: each part is pruned first, which changes nothing and shrinks what is shuffled."""
    kept = [prune(p, keys, t, witness) for p in parts]
    out = kept[0]
    for p in kept[1:]:
        out = out.unionByName(p)
    return prune(out, keys, t, witness)


def prune_salted(df: DataFrame, keys: list[str], t: int, witness: list[str], salts: int = 32) -> DataFrame:
    """prune in two levels: hot keys are first pruned in `salts` parts by witness, then as a whole."""
    salted = df.withColumn("_salt", F.pmod(F.xxhash64(*witness), F.lit(salts)))
    return prune(prune(salted, [*keys, "_salt"], t, witness).drop("_salt"), keys, t, witness)


def pruned(keys: list[str], t: int, witness: list[str] | None = None, how: str = "canonical"):
    """For DataFrame.transform."""
    return lambda df: prune(df, keys, t, witness, how)
