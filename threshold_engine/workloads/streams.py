"""Streaming thresholds over `events` read as a file stream, brought to an end and returned as a frame."""

from __future__ import annotations

import time
import uuid

from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..io.sinks import work_folder
from ..io.sources import table
from ..stream.threshold_state import bounded_windows, stream_prune, stream_threshold
from ..stream.windows import dedupe, event_time, join_then_threshold, paired_events, session, sliding, tumbling, windowed_threshold
from .registry import workload


def _events(spark, sf_dir):
    path = f"{sf_dir}/events.parquet"
    schema = spark.read.parquet(path).schema
    return event_time(spark.readStream.schema(schema).parquet(f"{sf_dir}/event[s].parquet"))  # a pattern, since a stream takes no single file


def _finish(df, mode: str = "append"):
    """Run over what is there; the result as Parquet in the shared folder."""
    spark = df.sparkSession
    base = f"{work_folder(spark)}/stream-{uuid.uuid4().hex}"
    out = f"{base}/out"

    def put(batch, batch_id):
        batch.write.mode("overwrite").parquet(f"{out}/batch={batch_id}")

    df.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).foreachBatch(put).start().awaitTermination()
    got = spark.read.schema(T.StructType([*df.schema.fields, T.StructField("batch", T.IntegerType())])).parquet(out)
    if mode == "complete":
        got = got.where(F.col("batch") == got.agg(F.max("batch")).first()[0])
    return got.drop("batch")


@workload("stream_threshold", "select user_id, 60 as members from events group by 1 having count(distinct event_id) >= 60")
def stream_threshold_query(spark, sf_dir, lo=60):
    return _finish(stream_threshold(_events(spark, sf_dir), "user_id", "event_id", lo))


@workload("stream_prune", "select user_id, event_id from (select user_id, event_id, row_number() over (partition by user_id order by event_id) as i from (select distinct user_id, event_id from events)) where i <= 3")
def stream_prune_query(spark, sf_dir):
    return _finish(stream_prune(_events(spark, sf_dir), "user_id", "event_id", 3))


def _plain(got):
    """Window bounds as they are in the table, without a time zone."""
    return got.withColumns({c: F.col(c).cast("timestamp_ntz") for c in ("start", "end") if c in got.columns})


def _windows_sql(size: str, lo: int, hi: int | None, cap: int, where: str = "true") -> str:
    """Windows that the greatest time of the stream has closed; it is the watermark, since rows may not be late."""
    test = f"n >= {lo}" if hi is None else f"n between {lo} and {hi}"
    return f"""with e as (select * from events where {where}), w as (select user_id, time_bucket(interval {size}, ts, timestamp '1970-01-01') as start, count(distinct event_id) as n from e group by 1, 2)
select user_id, start, start + interval {size} as "end", least(n, {cap})::bigint as n from w where {test} and start + interval {size} <= (select max(ts) from e)"""


@workload("stream_tumbling", _windows_sql("30 days", 6, None, 6))
def stream_tumbling(spark, sf_dir):
    return _plain(_finish(bounded_windows(_events(spark, sf_dir), "user_id", "event_id", 6, None, tumbling("ts", "30 days"))))


@workload("stream_sliding", """with w as (select user_id, unnest([time_bucket(interval 1 day, ts, timestamp '1970-01-01'), time_bucket(interval 1 day, ts, timestamp '1970-01-01') - interval 1 day]) as start, event_id from events)
select user_id, start, start + interval 2 day as "end", 2::bigint as n from w where start + interval 2 day <= (select max(ts) from events) group by 1, 2 having count(distinct event_id) >= 2""")
def stream_sliding(spark, sf_dir):
    return _plain(_finish(bounded_windows(_events(spark, sf_dir), "user_id", "event_id", 2, None, sliding("ts", "2 days", "1 day"))))


@workload("stream_session", """with o as (select *, lag(ts) over (partition by user_id order by ts, event_id) as prev from events),
s as (select *, sum(case when prev is null or ts > prev + interval 12 hour then 1 else 0 end) over (partition by user_id order by ts, event_id rows unbounded preceding) as i from o)
select user_id, min(ts) as start, max(ts) + interval 12 hour as "end", count(distinct event_id) as n from s group by user_id, i having count(distinct event_id) >= 3""")
def stream_session(spark, sf_dir):
    """Sessions merge as they grow, which Spark does for built-in aggregates only: the state is the events of open sessions."""
    return _plain(_finish(windowed_threshold(_events(spark, sf_dir), ["user_id"], "event_id", 3, None, session("ts", "12 hours")), "complete"))


_MIDDLE = "(select time_bucket(interval 1 day, min(ts) + (max(ts) - min(ts)) / 2, timestamp '1970-01-01') from events)"


@workload("stream_late", f"""with e as (select * from events where ts >= {_MIDDLE}), w as (select event_type, time_bucket(interval 1 day, ts, timestamp '1970-01-01') as start, count(*) as n from e group by 1, 2)
select event_type, start, start + interval 1 day as "end", n from w where start + interval 1 day <= (select max(ts) - interval 2 day from e)""")
def stream_late(spark, sf_dir):
    """Three files: the third and the last quarter of the time, then the first half, whose windows have been closed by then: none of its rows counts.

    Rows count as late by the watermark of the batch before, so it takes a second batch until the first one's does.
    """
    whole = event_time(table(spark, sf_dir, "events"))
    low, high = whole.agg(F.min("ts"), F.max("ts")).first()
    middle = (low + (high - low) / 2).replace(hour=0, minute=0, second=0, microsecond=0)
    base, ts = f"{work_folder(spark)}/late-{uuid.uuid4().hex}", F.col("ts")
    last = middle + (high - middle) / 2
    for i, part in enumerate((ts.between(middle, last), ts > last, ts < middle)):
        whole.where(part).coalesce(1).write.parquet(f"{base}/{i}")
        time.sleep(1.1)  # files come in order of their times, which some stores keep in seconds
    stream = spark.readStream.schema(whole.schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", True).parquet(base)
    n = stream.withWatermark("ts", "2 days").groupBy("event_type", tumbling("ts", "1 day").alias("w")).agg(F.count("*").alias("n"))
    return _plain(_finish(n.select("event_type", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")))


@workload("stream_upper_bound", _windows_sql("1 day", 1, 2, 3))
def stream_upper_bound(spark, sf_dir):
    """An upper bound holds only when the window has ended."""
    return _plain(_finish(bounded_windows(_events(spark, sf_dir), "user_id", "event_id", 1, 2, tumbling("ts", "1 day"))))


@workload("stream_dedupe", "select distinct user_id, event_type from events")
def stream_dedupe(spark, sf_dir):
    return _finish(dedupe(_events(spark, sf_dir), ["user_id", "event_type"], within_watermark=False).select("user_id", "event_type"))


@workload("stream_join", "select c_mktsegment, count(distinct event_id) as n from events join customer on user_id = c_custkey group by 1 having count(distinct event_id) >= 10")
def stream_join(spark, sf_dir):
    dim = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    return _finish(join_then_threshold(_events(spark, sf_dir), dim, "user_id", ["c_mktsegment"], "event_id", 10), "complete")


@workload("stream_stream_join", """select a.user_id as key, a.event_id as a_id, b.event_id as b_id from events a join events b on a.user_id = b.user_id
where a.event_type = 'view' and b.event_type = 'purchase' and b.ts >= a.ts and b.ts <= a.ts + interval 1 day""")
def stream_stream_join(spark, sf_dir):
    e = _events(spark, sf_dir)
    return _finish(paired_events(e.where("event_type = 'view'"), e.where("event_type = 'purchase'"), "user_id", "1 day").select("key", "a_id", "b_id"))
