"""Answers one after the other, without repeats."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, Row
from pyspark.sql import functions as F

from ..model.query import ConjunctiveQuery
from .sample import RankedAnswers, join_reduced


def enumerate_answers(q: ConjunctiveQuery, limit: int | None = None) -> Iterator[Row]:
    """All answers, partition by partition, after semi-join reduction; with a limit, that many, from pruned witnesses."""
    from ..engine import limit_query

    out = join_reduced(q) if limit is None else limit_query(q, limit)
    return out.toLocalIterator(prefetchPartitions=True)


def page(q: ConjunctiveQuery, start: int, n: int) -> DataFrame:
    """Answers of ranks start to start + n - 1, so an enumeration can resume anywhere."""
    spark = q.atoms[0].df.sparkSession
    return RankedAnswers(q).at(spark.range(start, start + n).select(F.col("id").alias("rank")))
