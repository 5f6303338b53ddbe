"""Answers by rank, and uniform samples of answers."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..io.ship import ship_package
from ..model.query import ConjunctiveQuery
from ..plan.compile import natural_join, to_df
from ..plan.planner import plan_full
from .count import projection_free, weighted_tree


def prefix_sums(df: DataFrame, by: list[str], order: list[str], weight: str = "_w") -> DataFrame:
    """df with _lo, _hi: the running sums of weight before and with each row, for each `by`.

    Without `by` the sums are global, in two levels: inside key ranges, then over the ranges' totals, which are as
    many as there are shuffle partitions.
    """
    if by:
        run = F.sum(weight).over(Window.partitionBy(*by).orderBy(*order).rowsBetween(Window.unboundedPreceding, 0))
        return df.withColumn("_hi", run).withColumn("_lo", F.col("_hi") - F.col(weight))
    ranged = df.repartitionByRange(*order).withColumn("_part", F.spark_partition_id())
    inside = ranged.withColumn("_in", F.sum(weight).over(Window.partitionBy("_part").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)))
    totals = ranged.groupBy("_part").agg(F.sum(weight).alias("_t"))
    offsets = totals.withColumn("_off", F.coalesce(F.sum("_t").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).drop("_t")
    return inside.join(F.broadcast(offsets), "_part").withColumn("_hi", F.col("_in") + F.col("_off")).withColumn("_lo", F.col("_hi") - F.col(weight)).drop("_part", "_in", "_off")


def range_lookup(ranks: DataFrame, rows: DataFrame, on: list[str], rank: str = "_r", step: int | None = None) -> DataFrame:
    """ranks joined to the row whose [_lo, _hi) holds the rank, per `on`. With a step, both sides are cut into cells of it."""
    hit = (F.col(rank) >= F.col("_lo")) & (F.col(rank) < F.col("_hi"))
    if step is None:
        return ranks.join(rows, on).where(hit) if on else ranks.join(F.broadcast(rows), hit)
    cell = F.explode(F.sequence(F.floor(F.col("_lo") / step), F.floor((F.col("_hi") - 1) / step)))
    return ranks.withColumn("_cell", F.floor(F.col(rank) / step)).join(rows.withColumn("_cell", cell), [*on, "_cell"]).where(hit).drop("_cell")


class RankedAnswers:
    """Weights and prefix sums over a join tree; then each rank in [0, total) names one answer."""

    def __init__(self, q: ConjunctiveQuery):
        frames = projection_free(q)
        got = weighted_tree(frames)
        if got is None:
            frames = [to_df(plan_full(q, q.out, (), "early"))]
            got = weighted_tree(frames)
        self.q, (self.tree, weighted) = q, got
        self.columns = [f.columns for f in frames]
        self.parent = dict(self.tree)
        self.rows = {}
        for i, p in self.tree:
            on = [] if p is None else [c for c in frames[i].columns if c in frames[p].columns]
            self.rows[i] = (on, prefix_sums(weighted[i], on, sorted(frames[i].columns)))
        self.root = self.tree[-1][0]

    def total(self) -> DataFrame:
        return self.rows[self.root][1].agg(F.coalesce(F.sum("_w"), F.lit(0)).cast("long").alias("total"))

    def at(self, ranks: DataFrame) -> DataFrame:
        """ranks (column rank) with the answer of each; ranks outside [0, total) have none."""
        rows = self.rows[self.root][1]
        size = rows.agg(F.max("_hi").alias("m"), F.count("*").alias("n")).first()
        step = max(1, (size["m"] or 1) // max(1, size["n"]))
        out = range_lookup(ranks.withColumn("_r", F.col("rank")), rows, [], step=step).withColumn("_r", F.col("_r") - F.col("_lo")).drop("_lo", "_hi", "_w")
        for i, p in reversed(self.tree[:-1]):
            on, rows = self.rows[i]
            span = rows.groupBy(*on).agg(F.sum("_w").alias("_span"))
            out = (out.join(span, on) if on else out.crossJoin(span)).withColumn("_own", F.col("_r") % F.col("_span")).withColumn("_rest", F.expr("_r div _span"))
            hit = (F.col("_own") >= F.col("_lo")) & (F.col("_own") < F.col("_hi"))
            found = (out.join(rows, on) if on else out.crossJoin(rows)).where(hit)
            # what is left inside this tuple counts through its own children, the rest through the others'
            out = found.withColumn("_r", F.col("_own") - F.col("_lo") + F.col("_w") * F.col("_rest")).drop("_own", "_rest", "_span", "_lo", "_hi", "_w")
        return out.select("rank", *self.q.out)


def answer_at(q: ConjunctiveQuery, ranks: DataFrame) -> DataFrame:
    return RankedAnswers(q).at(ranks)


def sample_answers(q: ConjunctiveQuery, n: int, seed: int = 0) -> DataFrame:
    """n independent uniform draws of answers: uniform ranks, looked up together."""
    ranked = RankedAnswers(q)
    total = ranked.total().first()["total"]
    if not total:
        return ranked.at(q.atoms[0].df.sparkSession.range(0).withColumnRenamed("id", "rank"))
    spark = q.atoms[0].df.sparkSession
    draws = spark.range(n).select(F.col("id").alias("draw"), F.pmod(F.xxhash64("id", F.lit(seed)), F.lit(total)).alias("rank"))
    return draws.join(ranked.at(draws.select("rank").distinct()), "rank").drop("rank")


def sample_join(left: DataFrame, right: DataFrame, n: int, seed: int = 0) -> DataFrame:
    """n uniform draws of the natural join of two frames: a left tuple by its number of partners, then a partner."""
    from ..model.query import atom, cq

    a, b = (atom(d, {c: c for c in d.columns}) for d in (left, right))
    return sample_answers(cq(a, b, out=list(dict.fromkeys([*left.columns, *right.columns]))), n, seed)


def alias_arrays(weights: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For constant-time weighted draws: take i with probability prob[i], else alias[i], i uniform."""
    n = len(weights)
    p = np.asarray(weights, float) * n / np.sum(weights)
    alias, small, large = np.arange(n), [i for i in range(n) if p[i] < 1], [i for i in range(n) if p[i] >= 1]
    while small and large:
        s, l = small.pop(), large[-1]
        alias[s] = l
        p[l] -= 1 - p[s]
        if p[l] < 1:
            small.append(large.pop())
    for i in [*small, *large]:
        p[i] = 1.0
    return p, alias


def alias_table(df: DataFrame, item: str, weight: str, bucket: str, kind: str = "long") -> DataFrame:
    """(bucket, slot, item, prob, other): one alias table in each bucket, whose size the caller bounds."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(item, kind="stable")
        p, a = alias_arrays(pdf[weight].to_numpy())
        own = pdf[item].to_numpy()
        return pd.DataFrame({"bucket": pdf[bucket].to_numpy(), "slot": np.arange(len(pdf)), "item": own, "prob": p, "other": own[a]})

    ship_package(df.sparkSession)
    return df.select(bucket, item, weight).groupBy(bucket).applyInPandas(run, f"bucket long, slot long, item {kind}, prob double, other {kind}")


def sample_by_alias(left: DataFrame, right: DataFrame, n: int, seed: int = 0, bucket_size: int = 65_536) -> DataFrame:
    """n uniform draws of the natural join of two frames, each in constant time after linear preparation.

    Left tuples are dealt into buckets of about bucket_size, each with an alias table over the tuples' numbers of
    partners; a draw takes a bucket by its total (their prefix sums are one row a bucket), a slot of its table, and a
    place among the partners, which are numbered once.
    """
    on = [c for c in left.columns if c in right.columns]
    spark = left.sparkSession
    partners = right.dropna(subset=on).distinct().withColumn("_place", F.row_number().over(Window.partitionBy(*on).orderBy(*right.columns)) - 1)
    weights = partners.groupBy(*on).agg(F.count("*").alias("_w"))
    tuples = left.dropna(subset=on).distinct().join(weights, on)
    rows = tuples.count()
    if not rows:
        return left.join(right, on).limit(0)
    buckets = max(1, rows // bucket_size)
    names = sorted(left.columns)
    keyed = tuples.withColumn("_b", F.pmod(F.xxhash64(*names), F.lit(buckets)))
    numbered = keyed.withColumn("_item", (F.row_number().over(Window.partitionBy("_b").orderBy(*names)) - 1).cast("long"))
    table = alias_table(numbered, "_item", "_w", "_b").withColumnsRenamed({"bucket": "_b"})
    totals = prefix_sums(numbered.groupBy("_b").agg(F.sum("_w").alias("_w"), F.count("*").alias("_slots")), [], ["_b"])
    total = totals.agg(F.sum("_w")).first()[0]
    chance = lambda salt, most: F.pmod(F.xxhash64("draw", F.lit(seed), F.lit(salt)), most)
    draws = range_lookup(spark.range(n).select(F.col("id").alias("draw")).withColumn("_r", chance(1, F.lit(total))), totals.select("_b", "_slots", "_lo", "_hi"), [])
    slots = draws.withColumn("slot", chance(2, F.col("_slots"))).join(table, ["_b", "slot"])
    coin = chance(3, F.lit(1 << 30)) / float(1 << 30)
    taken = slots.select("draw", "_b", F.when(coin < F.col("prob"), F.col("item")).otherwise(F.col("other")).alias("_item"))
    lefts = taken.join(numbered, ["_b", "_item"]).withColumn("_place", chance(4, F.col("_w")).cast("int"))
    out = list(dict.fromkeys([*left.columns, *right.columns]))
    return lefts.join(partners, [*on, "_place"]).select("draw", *out)


def approx_sample(q: ConjunctiveQuery, n: int, seed: int = 0) -> DataFrame:
    """n different answers in hash order: almost uniform, without weights; a comparator."""
    return to_df(plan_full(q, q.out, (), "early")).orderBy(F.xxhash64(F.lit(seed), *q.out), *q.out).limit(n)


def semijoin_reduced(q: ConjunctiveQuery) -> list[DataFrame]:
    """The frames of q after both semi-join passes: each tuple left takes part in an answer."""
    from ..exec.semijoin import full_reduce
    from ..plan.hypergraph import join_tree

    frames = projection_free(q)
    tree = join_tree([f.columns for f in frames])
    if tree is None:
        return [to_df(plan_full(q, q.out, (), "early"))]
    parent: list[int | None] = [None] * len(frames)
    for i, p in tree:
        parent[i] = p
    return full_reduce(frames, parent, [i for i, _ in tree])


def join_reduced(q: ConjunctiveQuery) -> DataFrame:
    out = None
    for f in semijoin_reduced(q)[::-1]:
        out = f if out is None else natural_join(out, f)
    return out.select(*q.out).distinct()
