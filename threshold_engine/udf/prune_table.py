"""Python table function and aggregates for pruning and bounded counts. Variants beside the native operators."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame, Row, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructType
from pyspark.sql.udtf import AnalyzeResult, SkipRestOfInputTableException

from ..io.ship import ship_package


class PruneRows:
    """prune_rows(t, TABLE(r) PARTITION BY x ORDER BY y): the first t rows of each partition; the rest is not read."""

    def __init__(self):
        self.seen = 0

    @staticmethod
    def analyze(t, rows):
        return AnalyzeResult(schema=StructType(rows.dataType.fields))

    def eval(self, t: int, row: Row):
        if self.seen >= t:
            raise SkipRestOfInputTableException()
        self.seen += 1
        yield tuple(row)


def register(spark: SparkSession) -> None:
    """prune_rows as a SQL table function, count_upto and within_bounds as SQL functions."""
    ship_package(spark)
    spark.udtf.register("prune_rows", F.udtf(PruneRows))
    spark.udf.register("count_upto", count_upto)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION within_bounds(n BIGINT, lo BIGINT, hi BIGINT) RETURNS BOOLEAN RETURN n >= lo AND (hi IS NULL OR n <= hi)")


def prune_with_udtf(df: DataFrame, keys: list[str], witness: list[str], t: int) -> DataFrame:
    spark = df.sparkSession
    ship_package(spark)
    spark.udtf.register("prune_rows", F.udtf(PruneRows))
    view = f"prune_input_{abs(hash(tuple(df.columns))) % 10**8}_{id(df)}"
    df.createOrReplaceTempView(view)
    cols = lambda names: ", ".join(f"`{c}`" for c in names)
    return spark.sql(f"SELECT * FROM prune_rows({t}, TABLE({view}) PARTITION BY ({cols(keys)}) ORDER BY ({cols(witness)}))").select(*keys, *witness)


@F.pandas_udf(LongType())
def count_upto(y: pd.Series, t: pd.Series) -> int:
    """The least of t and the distinct values of y; prune first, since each group comes whole to one task."""
    return int(min(y.nunique(), t.iloc[0])) if len(y) else 0


def merge_witness(a: str | Column, b: str | Column, t: int) -> Column:
    """The t smallest of two witness arrays."""
    return F.slice(F.array_sort(F.array_union(F.coalesce(a, F.array()) if isinstance(a, Column) else F.col(a), F.col(b) if isinstance(b, str) else b)), 1, t)
