"""Plumbing that the operators share: durable intermediates, exact ids, skew-safe lookups, connected components."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StringType, StructField, StructType

from ..io.ship import ship_package
from ..io.sinks import work_folder


def map_rows(df: DataFrame, run, shape: str, id_col: str = "doc_id") -> DataFrame:
    """mapInPandas, with id_col as strings on the Python side: beside a null, pandas would make doubles of the ids."""
    ship_package(df.sparkSession)
    kind = dict(df.dtypes)[id_col]
    inner = StructType([StructField(f.name, StringType()) if f.name == id_col else f for f in StructType.fromDDL(shape)])
    got = df.withColumn(id_col, F.col(id_col).cast("string")).mapInPandas(run, inner)
    return got.withColumn(id_col, F.col(id_col).cast(kind))


def free_name(df: DataFrame, name: str) -> str:
    """A column name that df does not have."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


class Scratch:
    """Intermediate results as Parquet in the shared folder: they cut lineage and outlive lost executors."""

    def __init__(self, spark: SparkSession):
        ship_package(spark)
        self.spark = spark
        self.root = f"{work_folder(spark)}/scratch-{uuid.uuid4().hex}"
        self._paths: dict[int, tuple[str, DataFrame]] = {}
        self._n = 0
        _roots.append(self.root)

    def keep(self, df: DataFrame) -> DataFrame:
        self._n += 1
        path = f"{self.root}/{self._n}"
        df.write.parquet(path)
        out = self.spark.read.schema(df.schema).parquet(path)
        self._paths[id(out)] = path, out
        return out

    def drop(self, *frames: DataFrame) -> None:
        """Delete kept results that no later plan reads."""
        for df in frames:
            if found := self._paths.pop(id(df), None):
                _delete(self.spark, found[0])

    def drop_others(self, *needed: DataFrame) -> None:
        """Delete every kept result but these."""
        ids = {id(x) for x in needed}
        self.drop(*[df for k, (_, df) in list(self._paths.items()) if k not in ids])


_roots: list[str] = []


def _delete(spark: SparkSession, path: str) -> None:
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def clear_scratch(spark: SparkSession) -> int:
    """Delete what this process has kept, once no result reads it any more; gives the number of folders."""
    n = len(_roots)
    while _roots:
        _delete(spark, _roots.pop())
    return n


#: A key is hot from this many rows on, or from 1/HOT_SHARE of all rows on if that is more: so HOT_SHARE keys at most are listed and
#: broadcast. A hot key is dealt over SALTS partitions, or so many that each gets HOT_FLOOR rows; never over more than MOST_SALTS.
HOT_FLOOR, HOT_SHARE, SALTS, MOST_SALTS = 5000, 50_000, 64, 4096


def skew_lookup(rows: DataFrame, groups: DataFrame, keys: list[str], n_col: str, salt_by: list[str], hot_floor: int = HOT_FLOOR, hot_share: int = HOT_SHARE) -> DataFrame:
    """Inner join of many rows to one row per key, with hot keys dealt out over several partitions.

    groups has been kept (it is read twice); n_col is the number of rows of its key. Only hot keys are
    replicated, and only their list, of at most hot_share keys, is broadcast.
    """
    total = groups.agg(F.coalesce(F.sum(n_col), F.lit(0)).alias("n"), F.coalesce(F.max(n_col), F.lit(0)).alias("m")).first()
    cut = max(hot_floor, total["n"] // hot_share + 1)
    if total["m"] < cut:
        return rows.join(groups, keys)
    salts = F.least(F.greatest(F.lit(SALTS), F.ceil(F.col(n_col) / hot_floor)), F.lit(MOST_SALTS)).cast("int")
    hot = groups.where(F.col(n_col) >= cut).select(*keys, salts.alias("_salts"))
    dealt = rows.join(F.broadcast(hot), keys, "left").withColumn("_salt", F.when(F.col("_salts").isNotNull(), F.pmod(F.xxhash64(*salt_by), F.col("_salts").cast("long"))).otherwise(F.lit(0)).cast("int")).drop("_salts")
    copies = F.when(F.col(n_col) >= cut, F.sequence(F.lit(0), salts - 1)).otherwise(F.array(F.lit(0)))
    return dealt.join(groups.withColumn("_salt", F.explode(copies)), [*keys, "_salt"]).drop("_salt")


def skew_pairs(few: DataFrame, there: DataFrame, buckets: DataFrame, keys: list[str], n_col: str, salt_by: list[str], hot_floor: int = HOT_FLOOR, hot_share: int = HOT_SHARE) -> DataFrame:
    """Join of few and there on the key of their bucket; the members of hot buckets in `there` are dealt out, those in `few` are copied.

    buckets has been kept; n_col is the number of rows that `there` has in a bucket.
    """
    total = buckets.agg(F.coalesce(F.sum(n_col), F.lit(0)).alias("n"), F.coalesce(F.max(n_col), F.lit(0)).alias("m")).first()
    cut = max(hot_floor, total["n"] // hot_share + 1)
    if total["m"] < cut:
        return few.join(there, keys)
    salts = F.least(F.greatest(F.lit(SALTS), F.ceil(F.col(n_col) / hot_floor)), F.lit(MOST_SALTS)).cast("int")
    hot = F.broadcast(buckets.where(F.col(n_col) >= cut).select(*keys, salts.alias("_salts")))
    dealt = there.join(hot, keys, "left").withColumn("_salt", F.coalesce(F.pmod(F.xxhash64(*salt_by), F.col("_salts").cast("long")), F.lit(0)).cast("int")).drop("_salts")
    copies = few.join(hot, keys, "left").withColumn("_salt", F.explode(F.sequence(F.lit(0), F.coalesce("_salts", F.lit(1)) - 1))).drop("_salts")
    return copies.join(dealt, [*keys, "_salt"]).drop("_salt")


def _state(edges: DataFrame) -> tuple:
    r = edges.agg(F.count("*").alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("h")).first()
    return r["n"], r["h"]


def _least_neighbour(scratch: Scratch, pairs: DataFrame, few: bool) -> DataFrame:
    """pairs (u, v) with (u's least v or u itself) as m. few: there are too few pairs for a hot u."""
    least = pairs.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("_n")).withColumn("m", F.least("u", "m"))
    joined = pairs.join(least, "u") if few else skew_lookup(pairs, scratch.keep(least), ["u"], "_n", ["v"])
    return joined.select("u", "v", "m")


def components(scratch: Scratch, edges: DataFrame) -> DataFrame:
    """(node, label): label is the least node reachable by the edges (u, v); nodes without an edge are left out.

    Alternating star contractions: every round hangs neighbours on the least node seen, so the number of rounds
    grows with the logarithm of the longest path. Rounds are kept in the shared folder.
    """
    now = scratch.keep(edges.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct())
    state = _state(now)
    while state[0]:
        few = 2 * state[0] < HOT_FLOOR
        # few edges go to few files, of some hundred rows each
        keep = (lambda df: scratch.keep(df.coalesce(1 + state[0] // 500))) if few else scratch.keep  # noqa: B023
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        large = keep(_least_neighbour(scratch, both, few).where("v > u and v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct())
        small = _least_neighbour(scratch, large, few)
        nxt = keep(small.where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(small.select("u", F.col("m").alias("v"))).where("u <> v").distinct())
        after = _state(nxt)
        scratch.drop(now, large)
        now = nxt
        if after == state:
            break
        state = after
    return now.groupBy(F.col("u").alias("node")).agg(F.min("v").alias("label")).unionByName(now.select(F.col("v").alias("node"), F.col("v").alias("label")).distinct())
