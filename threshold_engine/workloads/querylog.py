"""Statistics of thresholds in query logs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..io.sources import table


def profile(log: DataFrame, text_col: str = "query") -> DataFrame:
    """One row: queries, with limit, with limit and order, non-trivial (two patterns or more), and those with limits."""
    q = F.lower(F.col(text_col))
    limit = q.rlike(r"\blimit\s+\d+")
    ordered = q.rlike(r"\border\s+by\b")
    body = F.regexp_extract(q, r"(?s)\{(.*)\}", 1)
    patterns = F.size(F.filter(F.split(body, r"\s\.\s|\s\.$|;|\n"), lambda s: F.length(F.trim(s)) > 2))
    deep = (patterns >= 2) | q.rlike(r"\bjoin\b")
    n = lambda c, name: F.count(F.when(c, 1)).alias(name)
    return log.agg(F.count("*").alias("queries"), n(limit, "with_limit"), n(limit & ordered, "with_limit_and_order"), n(deep, "non_trivial"), n(deep & limit, "non_trivial_with_limit"), n(deep & limit & ordered, "non_trivial_with_limit_and_order"))


def limits(log: DataFrame, text_col: str = "query") -> DataFrame:
    """(threshold, decade, n): limit values of a log."""
    t = F.regexp_extract(F.lower(text_col), r"\blimit\s+(\d+)", 1)
    v = log.select(F.when(t != "", t).cast("long").alias("threshold")).where("threshold is not null")
    return v.groupBy("threshold").agg(F.count("*").alias("n")).withColumn("decade", F.floor(F.log10(F.greatest("threshold", F.lit(1)))).cast("int"))


def event_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A log in which each event asks one query, of five forms by its id, with the number in its props as limit."""
    e = table(spark, sf_dir, "events").select("event_id", "event_type", F.get_json_object("props", "$.k").cast("long").alias("k"))
    form = F.pmod("event_id", F.lit(5))
    text = (
        F.when(form == 0, F.format_string("select ?x where { ?x %s ?y . ?y b ?z } limit %d", "event_type", "k"))
        .when(form == 1, F.format_string("select ?x where { ?x %s ?y } LIMIT %d", "event_type", "k"))
        .when(form == 2, F.format_string("select ?x where { ?x %s ?y . ?x c ?w } order by ?x limit %d", "event_type", "k"))
        .when(form == 3, F.format_string("select ?x where { ?x %s ?y . ?y b 'limit' }", "event_type"))
        .otherwise(F.format_string("ask { ?x %s ?y }", "event_type"))
    )
    return e.where("k is not null and event_type is not null and event_id is not null").select(text.alias("query"))


def threshold_histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events").select("event_type", F.get_json_object("props", "$.k").cast("int").alias("k"))
    decade = F.when(F.col("k") < 10, 0).when(F.col("k") < 100, 1).otherwise(2)
    return e.groupBy("event_type", decade.alias("decade")).agg(F.count("*").alias("n"))


HISTOGRAM_SQL = """
select event_type, cast(case when k < 10 then 0 when k < 100 then 1 else 2 end as int) as decade, count(*) as n
from (select event_type, cast(json_extract_string(props, '$.k') as int) as k from events) group by 1, 2
"""
