"""Where relations come from."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def edge_set(df: DataFrame, src: str = "src", dst: str = "dst") -> DataFrame:
    """A graph is a set of (src, dst) without null endpoints."""
    return df.select(F.col(src).alias("src"), F.col(dst).alias("dst")).where("src is not null and dst is not null").distinct()


def edges(spark: SparkSession, path: str, fmt: str, src: str = "src", dst: str = "dst", kind: str = "bigint", sep: str = "\t") -> DataFrame:
    """An edge list in csv, json, orc, parquet or text (two fields a line, split at sep; other lines are left out)."""
    if fmt == "text":
        parts = F.split(F.col("value"), sep)
        return edge_set(spark.read.text(path).select(F.get(parts, 0).try_cast(kind).alias(src), F.get(parts, 1).try_cast(kind).alias(dst)), src, dst)
    read = spark.read.format(fmt)
    if fmt in ("csv", "json"):
        read = read.schema(f"{src} {kind}, {dst} {kind}").option("header", True)
    return edge_set(read.load(path), src, dst)


def values(spark: SparkSession, rows: list, schema: str) -> DataFrame:
    """Inline seeds of a query; query-sized, so broadcast."""
    return F.broadcast(spark.createDataFrame(rows, schema))


def stream(spark: SparkSession, folder: str, schema: str, files_per_batch: int | None = None) -> DataFrame:
    read = spark.readStream.schema(schema)
    return (read.option("maxFilesPerTrigger", files_per_batch) if files_per_batch else read).parquet(folder)


def jdbc(spark: SparkSession, url: str, name: str, key: str, low: int, high: int, parts: int, **options) -> DataFrame:
    """A table of a database, read in `parts` ranges of key."""
    read = spark.read.format("jdbc").options(url=url, dbtable=name, partitionColumn=key, lowerBound=low, upperBound=high, numPartitions=parts)
    return read.options(**options).load()
