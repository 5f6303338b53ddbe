"""Generated graphs. All give (src, dst) bigint, the same for any number of partitions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Steps that every slot takes at once.
FIRST_STEPS = 6


def preferential_attachment(spark: SparkSession, n: int, m0: int, seed: int = 0, max_steps: int = 64, nodes: DataFrame | None = None) -> DataFrame:
    """n nodes (or those of a frame, by their column i from 0) after m0 first ones; each new node points to m0 slots, of earlier nodes with chance by their degree.

    Slot i belongs to node m0 + i // m0. A hash sends it to an earlier half-edge: an even one names the slot's own
    node, an odd one is that slot's target and is followed on. So each target is found from hashes alone, without a
    sequential pass, and popular nodes become more popular. Repeated targets of a node fall together.
    """
    if nodes is None:
        edges = spark.range(n * m0).select((F.lit(m0) + F.floor(F.col("id") / m0)).cast("long").alias("src"), F.col("id").alias("slot"))
    else:
        edges = nodes.repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), "i").select((F.lit(m0) + F.col("i")).cast("long").alias("src"), F.explode(F.sequence(F.col("i") * m0, F.col("i") * m0 + (m0 - 1))).alias("slot"))
    draw = lambda slot: F.pmod(F.xxhash64(slot, F.lit(seed)), F.greatest(2 * (slot - slot % m0), F.lit(1)))
    start = F.struct(F.col("slot").alias("at"), F.lit(-1).cast("long").alias("node"))

    def follow(acc, _):
        at = acc["at"]
        own = at - at % m0
        half = draw(at)
        first = F.pmod(F.xxhash64(at, F.lit(seed + 1)), F.lit(m0))  # the first new node points to the m0 first ones
        node = F.when(own == 0, first).when(half % 2 == 0, m0 + F.floor(half / 2 / m0)).otherwise(F.lit(-1)).cast("long")
        nxt = F.when(own == 0, at).otherwise(F.floor(half / 2)).cast("long")
        return F.when(acc["node"] >= 0, acc).otherwise(F.struct(nxt.alias("at"), node.alias("node")))

    early = min(FIRST_STEPS, max_steps)
    edges = edges.select("src", F.aggregate(F.sequence(F.lit(1), F.lit(early)), start, follow).alias("got"))
    if early < max_steps:
        rest = F.aggregate(F.sequence(F.lit(early + 1), F.lit(max_steps)), F.col("got"), follow)
        edges = edges.select("src", F.when(F.col("got.node") >= 0, F.col("got")).otherwise(rest).alias("got"))
    return edges.select("src", F.col("got.node").alias("dst")).where("dst >= 0 and src <> dst").distinct()


def hub_fan(spark: SparkSession, m: int) -> DataFrame:
    """(m - 1) // 2 spokes into node 0, a loop there, and as many edges out."""
    p = (m - 1) // 2
    ids = spark.range(1, p + 1)
    zero = F.lit(0).cast("long")
    loop = spark.range(1).select(zero.alias("src"), zero.alias("dst"))
    return ids.select(F.col("id").alias("src"), zero.alias("dst")).unionByName(loop).unionByName(ids.select(zero.alias("src"), (F.col("id") + p).alias("dst")))


def chain(spark: SparkSession, n: int) -> DataFrame:
    return spark.range(n - 1).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst"))


def star(spark: SparkSession, n: int) -> DataFrame:
    return spark.range(1, n).select(F.lit(0).cast("long").alias("src"), F.col("id").alias("dst"))


def cycle(spark: SparkSession, n: int) -> DataFrame:
    return spark.range(n).select(F.col("id").alias("src"), ((F.col("id") + 1) % n).alias("dst"))


def clique(spark: SparkSession, n: int) -> DataFrame:
    return spark.range(n * n).select(F.floor(F.col("id") / n).cast("long").alias("src"), (F.col("id") % n).alias("dst")).where("src <> dst")


def layered(spark: SparkSession, w: int, k: int) -> DataFrame:
    """k + 1 layers of w nodes, all edges from each layer to the next."""
    return spark.range(k * w * w).select(F.floor(F.col("id") / w).cast("long").alias("src"), ((F.floor(F.col("id") / (w * w)) + 1) * w + F.col("id") % w).cast("long").alias("dst"))


def random_graph(spark: SparkSession, n: int, m: int, seed: int = 0) -> DataFrame:
    """m draws of (src, dst), repeats removed."""
    pick = lambda salt: F.pmod(F.xxhash64("id", F.lit(seed), F.lit(salt)), F.lit(n))
    return spark.range(m).select(pick(1).alias("src"), pick(2).alias("dst")).distinct()
