"""Graphs derived from the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .sinks import cut_in_parts, discard, part_of, parts_for, settle
from .sources import edge_set, table

HOT_QUANTITY = 48


#: Bytes of lineitem of which settled_follow makes the pairs at once.
LINES_AT_ONCE = 256 << 20


def follow_pairs(lineitem: DataFrame, min_qty: float | None = None) -> DataFrame:
    """(l_partkey, dst): as follow_graph, with repeated and open ends.

    Without min_qty the last columns of the order are left out: they part only lines of one part, whose pairs are the same in any order.
    """
    by = ["l_linenumber", "l_partkey", *(["l_suppkey", "l_quantity", "l_extendedprice"] if min_qty is not None else [])]
    pairs = lineitem.select("l_orderkey", *by).withColumn("dst", F.lead("l_partkey").over(Window.partitionBy("l_orderkey").orderBy(*by)))
    if min_qty is not None:
        pairs = pairs.where(F.col("l_quantity") >= min_qty)
    return pairs


def follow_graph(lineitem: DataFrame, min_qty: float | None = None) -> DataFrame:
    """Each part points to the next part of the same order; with min_qty only from rows of that quantity on."""
    return edge_set(follow_pairs(lineitem, min_qty), "l_partkey", "dst")


def follow(spark: SparkSession, sf_dir: str) -> DataFrame:
    return follow_graph(table(spark, sf_dir, "lineitem"))


def settled_follow(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The follow graph, settled by its targets. Orders come in parts, so that only the lines of one part are in a shuffle at once."""
    lines = table(spark, sf_dir, "lineitem")
    n = parts_for(lines, LINES_AT_ONCE)
    pairs = cut_in_parts(follow_pairs(lines.where(part_of("l_orderkey", i, n))).select(F.col("l_partkey").alias("src"), "dst").where("src is not null and dst is not null") for i in range(n))
    out = settle(pairs, "dst", distinct=True)
    discard(pairs)
    return out


def follow_hot(spark: SparkSession, sf_dir: str) -> DataFrame:
    return follow_graph(table(spark, sf_dir, "lineitem"), HOT_QUANTITY)


def numbered(rows: DataFrame, key: str) -> DataFrame:
    """(key, i): the keys that are there, numbered from 0 in their order."""
    from ..modes.sample import prefix_sums

    kept = rows.select(key).where(F.col(key).isNotNull()).withColumn("_w", F.lit(1).cast("long"))
    return prefix_sums(kept, [], [key]).select(key, F.col("_lo").cast("long").alias("i"))


def typed_edges(spark: SparkSession, sf_dir: str, distinct: bool = True) -> DataFrame:
    """(src, label, dst) over customers, orders, parts, suppliers, nations and regions; ids carry their type's letter. distinct: each edge once."""
    t = lambda name: table(spark, sf_dir, name)
    node = lambda letter, key: F.concat(F.lit(letter), F.col(key).cast("string"))
    kinds = [("orders", "placed", "C", "o_custkey", "O", "o_orderkey"), ("lineitem", "contains", "O", "l_orderkey", "P", "l_partkey"), ("lineitem", "supplied_by", "P", "l_partkey", "S", "l_suppkey"),
             ("supplier", "in_nation", "S", "s_suppkey", "N", "s_nationkey"), ("customer", "in_nation", "C", "c_custkey", "N", "c_nationkey"), ("nation", "in_region", "N", "n_nationkey", "R", "n_regionkey")]
    out = None
    for name, label, a, x, b, y in kinds:
        part = t(name).select(node(a, x).alias("src"), F.lit(label).alias("label"), node(b, y).alias("dst"))
        out = part if out is None else out.unionByName(part)
    out = out.where("src is not null and dst is not null")
    return out.distinct() if distinct else out
