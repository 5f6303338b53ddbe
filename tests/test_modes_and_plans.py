"""Rank access and draws over nested joins, plans that leave rows where they are, and streams that start again."""

import uuid
from datetime import datetime, timedelta

import pytest
from pyspark.sql import functions as F

from threshold_engine.engine import atom, cq, limit_query, threshold_query
from threshold_engine.exec.bounded_count import bounded_count
from threshold_engine.exec.prune import prune
from threshold_engine.gen import graphs
from threshold_engine.graph.cycles import opposite_on_cycles
from threshold_engine.graph.neighbours import k_hop_neighbours, levels, named
from threshold_engine.graph.paths import k_hop_multipaths
from threshold_engine.io import sinks
from threshold_engine.io.sinks import clear_work, settle
from threshold_engine.measure import spark_metrics, uniformity
from threshold_engine.model.query import ThresholdQuery
from threshold_engine.modes.sample import RankedAnswers, join_reduced, sample_answers, sample_by_alias
from threshold_engine.plan.cost import choose, statistics
from threshold_engine.stream.threshold_state import bounded_windows, stream_prune, stream_threshold
from threshold_engine.stream.windows import tumbling


def rows(df):
    return sorted(map(tuple, df.collect()))


def tree_query(spark, branch):
    pairs = [("a", "b", [(a, b) for a in range(2) for b in range(3)]), ("b", "c", [(b, c) for b in range(3) for c in range(b + 1)]), ("c", "d", [(c, d) for c in range(3) for d in range(c + 2)])]
    if branch:
        pairs += [("b", "e", [(b, e) for b in range(3) for e in range(3 - b)]), ("c", "f", [(c, f) for c in range(3) for f in range(2)])]
    atoms = [atom(spark.createDataFrame(p, f"{x} long, {y} long"), {x: x, y: y}) for x, y, p in pairs]
    return cq(*atoms, out=sorted({v for x, y, _ in pairs for v in (x, y)}))


@pytest.mark.parametrize("branch", [False, True])
def test_every_rank_has_its_own_answer(spark, branch):
    q = tree_query(spark, branch)
    want = rows(join_reduced(q))
    ranked = RankedAnswers(q)
    assert ranked.total().first()["total"] == len(want)
    got = ranked.at(spark.range(len(want)).withColumnRenamed("id", "rank")).drop("rank")
    assert rows(got) == want
    drawn = sample_answers(q, 40 * len(want), 5).select(*q.out)
    assert abs(uniformity.chi_square(drawn, join_reduced(q)).first()["score"]) < 3.3


def test_draws_by_alias_tables_are_uniform(spark):
    left = spark.createDataFrame([(i, i % 5) for i in range(30)] + [(99, None), (98, 77)], "x long, k long")
    right = spark.createDataFrame([(k, y) for k in range(5) for y in range(k * 3 + 1)] + [(None, 1)], "k long, y long")
    answers = left.join(right, "k").select("x", "k", "y")
    for size in (4, 1000):
        got = sample_by_alias(left, right, 6000, 3, bucket_size=size)
        assert got.count() == 6000
        assert abs(uniformity.chi_square(got.select("x", "k", "y"), answers).first()["score"]) < 3.3
    assert sample_by_alias(left.limit(0), right, 10).count() == 0


def test_a_hub_key_sends_few_rows(spark):
    """30,000 duplicates of three witnesses: no task sends more than the witnesses of its rows."""
    hub = spark.range(30_000, numPartitions=4).select(F.lit(1).alias("x"), (F.col("id") % 3).alias("y")).persist()
    hub.count()
    before = spark_metrics.shuffle_totals(spark)["shuffle_rows"]
    assert rows(prune(hub, ["x"], 10, ["y"])) == [(1, 0), (1, 1), (1, 2)]
    assert spark_metrics.shuffle_totals(spark)["shuffle_rows"] - before <= 4 * 3 + 3
    before = spark_metrics.shuffle_totals(spark)["shuffle_rows"]
    many = spark.range(30_000, numPartitions=4).select(F.lit(1).alias("x"), F.col("id").alias("y"))
    assert prune(many, ["x"], 10, ["y"], is_set=True).count() == 10
    assert spark_metrics.shuffle_totals(spark)["shuffle_rows"] - before <= 4 * 10 + 10
    hub.unpersist()


def test_auto_does_not_read_its_inputs(spark, sf):
    orders, line = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("orders", "lineitem"))
    derived = line.groupBy("l_orderkey", "l_partkey").agg(F.count("*").alias("n"))
    before = spark_metrics.shuffle_totals(spark)["shuffle_rows"]
    o, l = atom(orders, {"o_custkey": "cust", "o_orderkey": "order"}), atom(line, {"l_orderkey": "order", "l_partkey": "part"})
    assert statistics(o)["order"] > 1000 and statistics(atom(derived, {"l_orderkey": "order", "l_partkey": "part"}))["part"] is None
    assert choose(ThresholdQuery(cq(o, l, out=["cust", "part"]), ("cust",), ("part",), 40)) == "early"
    assert choose(ThresholdQuery(cq(o, atom(derived, {"l_orderkey": "order", "l_partkey": "part"}), out=["cust", "part"]), ("cust",), ("part",), 40)) == "from_key"
    assert spark_metrics.shuffle_totals(spark)["shuffle_rows"] == before
    want = rows(threshold_query(cq(o, l, out=["cust", "part"]), ["cust"], ["part"], 40, strategy="naive"))
    assert rows(threshold_query(cq(o, l, out=["cust", "part"]), ["cust"], ["part"], 40)) == want


def test_counts_are_partial_before_they_are_final(spark):
    nodes = spark_metrics.plan_nodes(bounded_count(spark.range(50).select((F.col("id") % 5).alias("x"), "id"), ["x"], 3, distinct=False))
    assert nodes["HashAggregate"] == 2 and nodes["Exchange"] == 1


def test_a_limit_does_not_go_through_a_projection(spark):
    """Two rows below a projection may be one above it: the limit belongs on top, the prune below counts what is left."""
    r = spark.createDataFrame([(1, 1), (1, 2), (1, 3), (2, 9)], "x int, h int")
    s = spark.createDataFrame([(1, 5), (2, 6)], "x int, y int")
    q = cq(atom(r, {"x": "x", "h": "h"}), atom(s, {"x": "x", "y": "y"}), out=["y"])
    assert rows(limit_query(q, 2)) == rows(limit_query(q, 2, canonical=True)) == [(5,), (6,)]
    assert rows(r.orderBy("x", "h").limit(2).join(s, "x").select("y").distinct()) == [(5,)]
    with pytest.raises(ValueError):
        limit_query(q, 2, canonical=True, how="arbitrary")


def test_settled_edges_stay_where_they_are(spark):
    e = graphs.random_graph(spark, 200, 900, 4)
    kept = settle(e, "dst")
    level = prune(named(e, "x", "y"), ["x"], 3, ["y"], is_set=True)
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        moved, still = (spark_metrics.exchanges(named(g, "from", "x").join(level, "x")) for g in (e, kept))
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    assert still < moved
    assert rows(k_hop_neighbours(e, 6, 5)) == rows(bounded_count(levels(e, 6, 5, cut_every=9), ["x"], 5, None, ["y"]))
    assert rows(k_hop_multipaths(e, 5, 3)) == rows(k_hop_multipaths(e, 5, 3, witness="path"))
    assert clear_work(spark) > 0


@pytest.mark.parametrize("lo", [1, 2, 3])
def test_cycle_plans_agree(spark, lo):
    e = graphs.random_graph(spark, 25, 160, 5)
    assert rows(opposite_on_cycles(e, lo)) == rows(opposite_on_cycles(e, lo, plan="pruned")) == rows(opposite_on_cycles(e, lo, plan="bushy"))


def _write(spark, path, part, data):
    spark.createDataFrame(data, "user_id long, event_id long, ts timestamp").coalesce(1).write.parquet(f"{path}/{part}")


def _stream(spark, path, build, sink, mode="append"):
    src = spark.readStream.schema("user_id long, event_id long, ts timestamp").option("recursiveFileLookup", True).parquet(f"{path}/in")
    q = build(src).writeStream.outputMode(mode).option("checkpointLocation", f"{path}/state").trigger(availableNow=True)
    q.foreachBatch(lambda df, i: sink.extend(map(tuple, df.collect()))).start().awaitTermination()


def test_a_stream_goes_on_from_its_checkpoint(spark, tmp_path):
    """Two runs on one checkpoint: what the first has counted is there in the second, and nothing comes twice."""
    path, at, out = f"{tmp_path}/{uuid.uuid4().hex}", datetime(2024, 1, 1), []
    _write(spark, f"{path}/in", "a", [(u, e, at) for u in range(4) for e in range(u + 1)])
    _stream(spark, path, lambda s: stream_threshold(s, "user_id", "event_id", 3), out)
    assert sorted(out) == [(2, 3), (3, 3)]
    _write(spark, f"{path}/in", "b", [(u, 50 + e, at) for u in range(4) for e in range(1)] + [(1, 0, at), (1, 1, at)])
    _stream(spark, path, lambda s: stream_threshold(s, "user_id", "event_id", 3), out)
    assert sorted(out) == [(1, 3), (2, 3), (3, 3)]


def test_update_mode_gives_what_changed(spark, tmp_path):
    path, at, out = f"{tmp_path}/{uuid.uuid4().hex}", datetime(2024, 1, 1), []
    build = lambda s: s.groupBy("user_id").agg(F.count("*").alias("n"))
    _write(spark, f"{path}/in", "a", [(1, 1, at), (2, 1, at)])
    _stream(spark, path, build, out, "update")
    _write(spark, f"{path}/in", "b", [(2, 2, at)])
    _stream(spark, path, build, out, "update")
    assert sorted(out) == [(1, 1), (2, 1), (2, 2)]


def test_windows_close_once_and_late_rows_do_not_count(spark, tmp_path):
    path, out = f"{tmp_path}/{uuid.uuid4().hex}", []
    at = lambda day, hour=1: datetime(2024, 1, 1) + timedelta(days=day, hours=hour)
    build = lambda s: bounded_windows(s, "user_id", "event_id", 1, 2, tumbling("ts", "1 day")).select("user_id", "n")
    _write(spark, f"{path}/in", "a", [(1, 1, at(0)), (1, 1, at(0, 3)), (1, 2, at(0)), (2, 1, at(0)), (2, 2, at(0)), (2, 3, at(0)), (3, None, at(0)), (9, 1, at(5))])
    _stream(spark, path, build, out)
    assert sorted(out) == [(1, 2)]
    _write(spark, f"{path}/in", "b", [(1, 3, at(0)), (4, 1, at(1)), (9, 2, at(5, 3)), (8, 1, at(9))])
    _stream(spark, path, build, out)
    assert sorted(out) == [(1, 2), (9, 2)]


def test_a_group_in_several_pieces_keeps_its_smallest(spark, tmp_path):
    """Arrow cuts a large group into pieces; the smallest members may be in the last one."""
    path, at, out = f"{tmp_path}/{uuid.uuid4().hex}", datetime(2024, 1, 1), []
    _write(spark, f"{path}/in", "a", [(1, e, at) for e in range(9, -1, -1)] + [(1, None, at), (2, 5, at)])
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 3)
    try:
        _stream(spark, path, lambda s: stream_prune(s, "user_id", "event_id", 2), out)
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    assert sorted(out) == [(1, 0), (1, 1), (2, 5)]


def test_the_keys_of_a_window_share_state(spark, tmp_path):
    """A state of its own for each key and window takes a call of Python each: hours for millions of them."""
    path, at = f"{tmp_path}/{uuid.uuid4().hex}", datetime(2024, 1, 1)
    _write(spark, f"{path}/in", "a", [(u, e, at) for u in range(500) for e in range(2)])
    live = spark.readStream.schema("user_id long, event_id long, ts timestamp").option("recursiveFileLookup", True).parquet(f"{path}/in")
    q = bounded_windows(live, "user_id", "event_id", 1, 2, tumbling("ts", "1 day")).writeStream.format("memory").queryName(f"w{uuid.uuid4().hex}").option("checkpointLocation", f"{path}/c").trigger(availableNow=True).start()
    q.awaitTermination()
    assert 0 < max(p["stateOperators"][0]["numRowsTotal"] for p in q.recentProgress) <= 64


def test_bounds_from_zero_keep_exact_members(spark, tmp_path):
    path, out = f"{tmp_path}/{uuid.uuid4().hex}", []
    at = lambda day: datetime(2024, 1, 1) + timedelta(days=day, hours=1)
    build = lambda s: bounded_windows(s, "user_id", "event_id", 0, 1, tumbling("ts", "1 day"), buckets=1).select("user_id", "n")
    _write(spark, f"{path}/in", "a", [(1, None, at(0)), (1, None, at(0)), (2, None, at(0)), (2, 2**60 + 1, at(0)), (3, 1, at(0)), (3, 2, at(0)), (9, 1, at(5))])
    _stream(spark, path, build, out)
    assert sorted(out) == [(1, 0), (2, 1)]


def test_levels_of_many_hops_are_written_and_stop_when_nothing_changes(spark):
    e = graphs.random_graph(spark, 60, 240, 8)
    before = len(sinks._written)
    got = levels(e, 10, 4)
    assert spark_metrics.exchanges(got) == 0  # the last hops were left in the plan
    assert len(sinks._written) - before < 11
    assert rows(got) == rows(levels(e, 10, 4, cut_every=10))
    assert rows(levels(e, 7, 4, within=True)) == rows(levels(e, 7, 4, within=True, cut_every=7))
    ring = graphs.cycle(spark, 5)
    assert rows(levels(ring, 7, 2)) == [(i, (i + 7) % 5) for i in range(5)]


def test_windows_share_their_state(spark, sf):
    """A call of Python is for a bucket and many windows, not for each window."""
    from threshold_engine.stream.threshold_state import bounded_windows
    from threshold_engine.stream.windows import tumbling
    from threshold_engine.workloads.streams import _events

    got = bounded_windows(_events(spark, sf), "user_id", "event_id", 1, 2, tumbling("ts", "1 day"))
    plan = next(line for line in got._jdf.queryExecution().analyzed().toString().splitlines() if "FlatMapGroupsInPandasWithState" in line)
    assert "span#" in plan and "start#" not in plan.split("step(")[0]
