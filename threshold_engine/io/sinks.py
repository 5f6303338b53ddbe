"""Where results go, and how long plans are cut."""

from __future__ import annotations

import contextlib
import os
import tempfile
import uuid
from collections.abc import Iterable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def write(df: DataFrame, path: str | None = None, table: str | None = None, bucket_by: list[str] | None = None, buckets: int = 16, partition_by: list[str] | None = None) -> None:
    """Parquet; bucketed output needs a table name, and later joins on bucket_by then need no shuffle."""
    out = df.write.mode("overwrite")
    if partition_by:
        out = out.partitionBy(*partition_by)
    if bucket_by:
        out.bucketBy(buckets, *bucket_by).sortBy(*bucket_by).saveAsTable(table)
    elif table:
        out.saveAsTable(table)
    else:
        out.parquet(path)


def work_folder(spark) -> str:
    """The shared folder in spark.checkpoint.dir; unset: a temporary folder in local mode, else the warehouse if it is in a shared store."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if folder:
        return folder.rstrip("/")
    if spark.sparkContext.master == "local" or spark.sparkContext.master.startswith("local["):
        return "file://" + os.path.join(tempfile.gettempdir(), "threshold-engine-work")
    warehouse = spark.conf.get("spark.sql.warehouse.dir")
    if "://" not in warehouse or warehouse.startswith("file:"):
        raise ValueError("on a cluster, spark.checkpoint.dir has to name a folder that the driver and all executors share")
    return warehouse.rstrip("/") + "/_work"


#: Keys without order take 8 bytes each in Spark's default, and less than half of that so.
PACKED = "zstd"
_written: list[str] = []
_parts: list[tuple[DataFrame, list[str]]] = []


_CLEAN = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


@contextlib.contextmanager
def _cleaned(spark):
    """What is run inside takes its shuffle files with it when it ends."""
    before = spark.conf.get(_CLEAN, None)
    spark.conf.set(_CLEAN, "true")
    try:
        yield
    finally:
        spark.conf.unset(_CLEAN) if before is None else spark.conf.set(_CLEAN, before)


def cut_lineage(df: DataFrame, alone: bool = False) -> DataFrame:
    """df as a Parquet table in the shared folder: later plans start there, and lost executors don't matter.

    alone: the shuffles that made it go as soon as it is written, not when the driver happens to collect its garbage.
    """
    spark = df.sparkSession
    path = f"{work_folder(spark)}/hop-{uuid.uuid4().hex}"
    _written.append(path)
    with _cleaned(spark) if alone else contextlib.nullcontext():
        df.write.option("compression", PACKED).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def cut_in_parts(parts: Iterable[DataFrame]) -> DataFrame:
    """One table of several frames, which are written one after the other: the shuffles of each go before the next one's come."""
    paths = []
    for df in parts:
        paths.append(f"{work_folder(df.sparkSession)}/hop-{uuid.uuid4().hex}")
        _written.append(paths[-1])
        with _cleaned(df.sparkSession):
            df.write.option("compression", PACKED).parquet(paths[-1])
    out = df.sparkSession.read.schema(df.schema).parquet(*paths)
    _parts.append((out, paths))
    return out


def discard(df: DataFrame) -> None:
    """Delete a table of cut_in_parts that nothing reads any more."""
    for kept, paths in _parts:
        if kept is df:
            for path in paths:
                _written.remove(path)
                _delete(df.sparkSession, path)
            paths.clear()


def _delete(spark, path: str) -> None:
    at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)


#: More parts would read the input more often than their smaller shuffles are worth.
MOST_PARTS = 8


def parts_for(df: DataFrame, each: int, bounded: bool = True) -> int:
    """In how many parts to take what reads df, by the optimizer's size of it: one for so many bytes or if it knows no size; bounded: MOST_PARTS at most."""
    size = int(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())
    n = max(1, -(-size // each)) if size < 2**62 else 1
    return min(MOST_PARTS, n) if bounded else n


def part_of(key: str, i: int, n: int) -> Column:
    """Is a row in part i of n by its key? Null is a key."""
    return F.pmod(F.xxhash64(key, F.lit("part")), F.lit(n)) == i


_tables: list[str] = []
_settled: list[tuple[DataFrame, str]] = []


def settle(df: DataFrame, by: str, distinct: bool = False) -> DataFrame:
    """df in the shared folder, bucketed and sorted by a column: joins on it leave this side where it is, as often as they come.

    distinct: as a set; repeated rows go in the shuffle by that column. What has been settled by it stays as it is.
    """
    if any(df is kept and by == key for kept, key in _settled):
        return df
    spark = df.sparkSession
    buckets, name = int(spark.conf.get("spark.sql.shuffle.partitions")), f"settled_{uuid.uuid4().hex}"
    path = f"{work_folder(spark)}/{name}"
    _written.append(path)
    _tables.append(name)
    with _cleaned(spark):
        dealt = df.repartition(buckets, by)
        (dealt.distinct() if distinct else dealt).write.option("compression", PACKED).bucketBy(buckets, by).sortBy(by).option("path", path).saveAsTable(name)
    out = spark.table(name)
    _settled.append((out, by))
    return out


def clear_work(spark) -> int:
    """Delete what cut_lineage and settle have written in this process, once no result reads it any more; gives the number of tables."""
    n = len(_written)
    _settled.clear()
    _parts.clear()
    while _tables:
        spark.sql(f"drop table if exists {_tables.pop()}")
    while _written:
        _delete(spark, _written.pop())
    return n


def stream_to(df: DataFrame, name: str | None = None, each=None, mode: str = "append", checkpoint: str | None = None, watch: bool = False):
    """Start a query into a memory table or a function of (batch, id); by default over what is there, then stop."""
    out = df.writeStream.outputMode(mode)
    out = out.foreachBatch(each) if each else out.format("memory").queryName(name)
    if checkpoint:
        out = out.option("checkpointLocation", checkpoint)
    return (out if watch else out.trigger(availableNow=True)).start()
