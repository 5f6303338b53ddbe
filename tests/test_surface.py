"""SQL front end, sources and sinks, functions, streams, and the registered queries."""

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from threshold_engine.exec.bounded_count import bounded_count
from threshold_engine.io import sinks, sources
from threshold_engine.model.catalog import TABLES, validate
from threshold_engine.sql import frontend
from threshold_engine.stream.threshold_state import stream_prune, stream_threshold
from threshold_engine.udf import prune_table


def test_catalog(spark, sf):
    for name in TABLES:
        if name not in ("nation", "region"):
            validate(sources.table(spark, sf, name), name)
    with pytest.raises(ValueError):
        validate(spark.range(3), "orders")


def test_round_trips(spark, tmp_path):
    e = spark.createDataFrame([(1, 2), (2, 3), (2, 3), (None, 4)], "src bigint, dst bigint")
    for fmt in ("parquet", "csv", "json", "orc"):
        w = e.write.format(fmt).option("header", True)
        w.save(f"{tmp_path}/{fmt}")
        assert sources.edges(spark, f"{tmp_path}/{fmt}", fmt).count() == 2
    (tmp_path / "t.txt").write_text("1\t2\n2\t3\nx\t1\n")
    assert sources.edges(spark, f"{tmp_path}/t.txt", "text").count() == 2
    sinks.write(e, f"{tmp_path}/out", partition_by=["src"])
    assert spark.read.parquet(f"{tmp_path}/out").count() == 4
    assert sinks.cut_lineage(e).count() == 4
    assert sinks.clear_work(spark) >= 1 and sinks.clear_work(spark) == 0


def test_sql_front_end(spark):
    spark.createDataFrame([(1, 1), (1, 2), (2, 1), (2, 1)], "a int, b int").createOrReplaceTempView("r")
    spark.createDataFrame([(1, 7), (2, 7), (2, 8)], "b int, c int").createOrReplaceTempView("s")
    run = lambda q: sorted(tuple(r) for r in frontend.run(spark, q).collect())
    assert run("SELECT r.a FROM r HAVING COUNT(DISTINCT r.b) >= 2".replace("FROM r", "FROM r r GROUP BY r.a")) == [(1,)]
    assert run("SELECT t.a FROM r t, s u WHERE t.b = u.b AND u.c < 9 GROUP BY t.a HAVING COUNT(DISTINCT u.c) BETWEEN 2 AND 3") == [(1,)]
    assert run("SELECT t.a FROM r t, s u WHERE t.b = u.b GROUP BY t.a HAVING COUNT(DISTINCT u.c) = 1") == [(2,)]
    with pytest.raises(ValueError):
        frontend.parse(spark, "SELECT 1")


def test_functions(spark):
    prune_table.register(spark)
    spark.range(10).select((F.col("id") % 2).alias("x"), F.col("id").alias("y")).createOrReplaceTempView("r10")
    got = spark.sql("SELECT * FROM prune_rows(2, TABLE(r10) PARTITION BY (x) ORDER BY (y))")
    assert sorted(map(tuple, got.collect())) == [(0, 0), (0, 2), (1, 1), (1, 3)]
    assert spark.sql("SELECT within_bounds(3, 2, NULL) AND NOT within_bounds(3, 1, 2)").first()[0]
    n = spark.sql("SELECT x, count_upto(y, CAST(3 AS BIGINT)) AS n FROM r10 GROUP BY x")
    assert {r["n"] for r in n.collect()} == {3}
    merged = spark.range(1).select(prune_table.merge_witness(F.array(F.lit(3), F.lit(1)), F.array(F.lit(2), F.lit(1)), 2).alias("w"))
    assert merged.first()["w"] == [1, 2]


def test_stream_equals_batch(spark, tmp_path):
    data = [(i % 7, i % 11) for i in range(150)]
    for part in range(3):
        spark.createDataFrame(data[part * 50 : part * 50 + 50], "x bigint, y bigint").coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    live = sources.stream(spark, f"{tmp_path}/in", "x bigint, y bigint", files_per_batch=1)
    q = sinks.stream_to(stream_threshold(live, "x", "y", 8), "thr", checkpoint=f"{tmp_path}/c1")
    q.awaitTermination()
    batch = bounded_count(spark.read.parquet(f"{tmp_path}/in"), ["x"], 8)
    assert sorted(r["x"] for r in spark.table("thr").collect()) == sorted(r["x"] for r in batch.collect())
    q = sinks.stream_to(stream_prune(live, "x", "y", 2), "pru", checkpoint=f"{tmp_path}/c2")
    q.awaitTermination()
    assert spark.table("pru").groupBy("x").count().where("count <> 2").isEmpty()


SOME = ["tq1_limit_join", "tq2_within3", "tq3_customers_many_parts", "tq5_orders_few_lines", "tq_general_customer", "q1_reach_k3", "q2_neighbour_k3", "q3_path_k2", "cycle_opposite_pairs", "count_customer_chain", "prune_canonical", "join_asof", "stream_threshold", "measure_widths"]


def test_oracles_name_queries():
    q, o = entry.queries(), entry.oracle_sql()
    assert set(o) <= set(q) and len(q) > 150


@pytest.mark.parametrize("name", SOME)
def test_query_equals_oracle(spark, sf, name):
    con = duckdb.connect()
    for t in [*TABLES]:
        con.sql(f"create view {t} as select * from '{sf}/{t}.parquet'")
    want = con.sql(entry.oracle_sql()[name]).df()
    got = entry.queries()[name](spark, sf).toPandas()
    assert sorted(got.columns) == sorted(want.columns)
    cols = sorted(got.columns)
    norm = lambda df: sorted(repr([None if v != v else v.item() if hasattr(v, "item") else v for v in r]) for r in df[cols].itertuples(index=False))
    assert norm(got) == norm(want)


def test_entry(spark):
    assert entry.entry(spark).count() == 5
