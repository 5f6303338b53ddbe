"""What the whole graph needs at larger sizes: plans that move no pair of a hop, against brute force."""

import random

import pytest

from threshold_engine.baseline.early import early_neighbours
from threshold_engine.graph import blocks
from threshold_engine.graph.paths import k_hop_multipaths


def graph(spark, n, m, seed):
    r = random.Random(seed)
    edges = sorted({(r.randrange(n) * 2**33, r.randrange(n) * 2**33) for _ in range(m)})
    return edges, spark.createDataFrame(edges, "src bigint, dst bigint")


def counted(edges, k):
    out, level = {}, {}
    for a, b in edges:
        out.setdefault(a, []).append(b)
    level = {(a, b): 1 for a, b in edges}
    for _ in range(k - 1):
        nxt = {}
        for (a, b), c in level.items():
            for z in out.get(b, ()):
                nxt[a, z] = nxt.get((a, z), 0) + c
        level = nxt
    return level


@pytest.mark.parametrize("seed,k,at_once", [(1, 1, 250_000), (2, 2, 50), (3, 3, 50), (4, 4, 250_000), (5, 3, 1)])
def test_walks_in_stripes(spark, monkeypatch, seed, k, at_once):
    monkeypatch.setattr(blocks, "AT_ONCE", at_once)
    edges, df = graph(spark, 40, 110, seed)
    want = counted(edges, k)
    assert {(r["x"], r["y"]): r["walks"] for r in blocks.walk_counts(df, k).collect()} == want
    assert {tuple(r) for r in k_hop_multipaths(df, k, 2, 5, witness="walks").collect()} == {p for p, c in want.items() if 2 <= c <= 5}
    assert {tuple(r) for r in k_hop_multipaths(df, k, 3, witness="walks").collect()} == {p for p, c in want.items() if c >= 3}
    n = {}
    for a, _ in want:
        n[a] = n.get(a, 0) + 1
    assert {r["node"] for r in early_neighbours(df, k, 4, striped=True).collect()} == {a for a, c in n.items() if c >= 4}


def test_walks_in_stripes_without_edges(spark):
    assert blocks.walk_counts(spark.createDataFrame([], "src bigint, dst bigint"), 3).isEmpty()


@pytest.mark.parametrize("shift", [1, 2**35])
def test_whole_graph_to_each_core(spark, shift):
    """Where stripes reach nearly all of the graph, there are no more of them than cores; all pairs are counted as before."""
    spark.conf.set("spark.sql.shuffle.partitions", "16")
    try:
        edges, df = graph(spark, 70, 260, 11)
        edges = [(a // 2**33 * shift - 9, b // 2**33 * shift - 9) for a, b in edges]
        got = blocks.pair_counts(spark.createDataFrame(edges, "src bigint, dst bigint"), 3)
        assert got.rdd.getNumPartitions() == spark.sparkContext.defaultParallelism
        want = {}
        for hop in (1, 2, 3):
            for a, _ in counted(edges, hop):
                want[a, hop] = want.get((a, hop), 0) + 1
        assert {(r["x"], r["hop"]): r["n"] for r in got.collect()} == want
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", "4")


@pytest.mark.parametrize("name", ["baseline_early_dense_k3", "join_self_dense_k", "q3_path_dense_k4", "q3_path_k3"])
def test_no_pair_is_grouped_after_a_shuffle(spark, sf, name):
    """The pairs of a hop come out of the task that made them: no aggregate and no exchange is above it."""
    import __spark_entry__ as entry

    plan = entry.queries()[name](spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert "MapInArrow" in plan and "Aggregate" not in plan.split("MapInArrow")[0]


@pytest.mark.parametrize("within", [False, True])
def test_long_levels_as_lists(spark, within):
    """An edge offers one row a hop: the level that is written holds a list for each node."""
    from threshold_engine.graph import neighbours
    from threshold_engine.io.sinks import _written

    edges, df = graph(spark, 60, 130, 7)
    n = len(_written)
    got = {tuple(r) for r in neighbours.levels(df, 6, 3, within=within).collect()}
    assert {"ys"} <= set(spark.read.parquet(_written[n + 1]).columns)
    hops = [set(counted(edges, k)) for k in ((1, 2, 3, 4, 5, 6) if within else (6,))]
    want = {}
    for a, b in set().union(*hops):
        want.setdefault(a, set()).add(b)
    assert got == {(a, b) for a, bs in want.items() for b in sorted(bs)[:3]}


def test_lists_are_merged_as_they_come():
    import numpy as np

    from threshold_engine.graph.neighbours import _smallest

    x, y = _smallest(np.array([2, 1, 2, 2, 1, 2]), np.array([5, 9, 4, 5, 9, 7]), 2)
    assert list(zip(x.tolist(), y.tolist())) == [(1, 9), (2, 4), (2, 5)]


def test_level_rows_in_stripes(spark):
    """Both ways of counting the rows of a hop agree, and each level is written once."""
    from threshold_engine.io.sinks import _written
    from threshold_engine.measure.intermediates import level_rows

    _, df = graph(spark, 40, 110, 9)
    want, n = {tuple(r) for r in level_rows(df, 3, 2).collect()}, len(_written)
    assert {tuple(r) for r in level_rows(df, 3, 2, striped=True).collect()} == want
    assert len(_written) - n == 1 + 3 + 3
    path = spark.createDataFrame([(1, 2), (2, 3)], "src bigint, dst bigint")
    assert {tuple(r) for r in level_rows(path, 4, 2, striped=True).collect()} == {(1, 2, 2), (2, 1, 1), (3, 0, 0), (4, 0, 0)}


@pytest.mark.parametrize("at_once", [500_000, 3])
def test_plan_profile_in_lists(spark, monkeypatch, at_once):
    """Each hop is made once: three levels are written, where every node of the plan was made from the edges again."""
    from threshold_engine.graph import neighbours
    from threshold_engine.io.sinks import _written
    from threshold_engine.workloads.tables import _plan_profile

    monkeypatch.setattr(neighbours, "AT_ONCE", at_once)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "4")
    try:
        edges, df = graph(spark, 30, 140, 9)
        df = df.unionByName(spark.createDataFrame([(-5, b) for b in {b for _, b in edges}], df.schema))
        want, n = [tuple(r) for r in _plan_profile(spark, df).collect()], len(_written)
        assert [tuple(r) for r in _plan_profile(spark, df, lists=True).collect()] == want and want[0][4] == 10
        assert len(_written) == n + 3
        none = df.where("src is null")
        assert [r["rows"] for r in _plan_profile(spark, none, lists=True).collect()] == [0] * 10
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")


def test_a_list_goes_once_to_a_stripe(spark, monkeypatch):
    """Members are spread out after the shuffle: what is sent for a list does not grow with the nodes that it is offered to."""
    from threshold_engine.graph import neighbours

    monkeypatch.setattr(neighbours, "AT_ONCE", 7)
    offers = [([i * 2**40 - 3 for i in range(90)], [5, -(2**62), 9]), ([-3, 2**40 - 3], [2**62, 5]), ([8], [1, 2])]
    df = spark.createDataFrame(offers, "xs array<bigint>, ys array<bigint>").coalesce(1)
    want = {}
    for xs, ys in offers:
        for x in xs:
            want.setdefault(x, []).extend(ys)
    got = neighbours.counted_lists(df, 2, 3).collect()
    assert {r["x"]: (r["ys"], r["offered"], r["different"]) for r in got} == {x: (sorted(set(ys))[:2], len(ys), len(set(ys))) for x, ys in want.items()}
    assert {r["x"]: r["ys"] for r in neighbours._merged(df, 9, 2).collect()} == {x: sorted(set(ys)) for x, ys in want.items()}
    for a in ([], [0, 255, 256], [-1, 3], [2**63 - 1]):
        assert neighbours.unpack(neighbours.pack(a)).tolist() == a
    assert len(neighbours.pack([70_000] * 10)) == 31


def test_follow_reads_what_it_orders_by(spark, sf):
    """Equal lines of an order are equal parts, so no further column is moved; the rows are those of the full order."""
    from pyspark.sql import Window
    from pyspark.sql import functions as F

    from threshold_engine.io.derived import follow, follow_graph
    from threshold_engine.io.sources import edge_set, table

    lines = table(spark, sf, "lineitem")
    ties = lines.unionByName(lines.limit(50).withColumn("l_suppkey", F.col("l_suppkey") + 1)).unionByName(lines.limit(50).withColumn("l_partkey", F.lit(None).cast("long")))
    order = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice")
    want = edge_set(ties.withColumn("dst", F.lead("l_partkey").over(order)), "l_partkey", "dst")
    assert sorted(map(tuple, follow_graph(ties).collect())) == sorted(map(tuple, want.collect()))
    assert "l_extendedprice" not in follow(spark, sf)._jdf.queryExecution().executedPlan().toString()


def test_old_levels_go(spark):
    """Of the levels of a long walk the last two stay on disk, and what is written takes few bytes for keys without order."""
    import os

    from threshold_engine.graph import neighbours
    from threshold_engine.io.sinks import _written

    chain = [(i, i + 1) for i in range(30)]
    n = len(_written)
    got = neighbours.levels(spark.createDataFrame(chain, "src bigint, dst bigint"), 8, 3)
    assert {tuple(r) for r in got.collect()} == {(i, i + 8) for i in range(23)}
    settled, *levels = (p.removeprefix("file://") for p in _written[n:])
    assert len(levels) == 2
    for folder in (settled, *levels):
        assert all(f.endswith(".zstd.parquet") for f in os.listdir(folder) if f.startswith("part-"))


@pytest.mark.parametrize("within", [False, True])
def test_hops_come_in_parts(spark, sf, monkeypatch, within):
    """The follow graph and each hop after the first are made in parts, whose shuffles do not lie beside each other."""
    from threshold_engine.graph import neighbours
    from threshold_engine.io import derived, sinks

    monkeypatch.setattr(derived, "LINES_AT_ONCE", 1)
    monkeypatch.setattr(neighbours, "EDGES_AT_ONCE", 1)
    n = len(sinks._written)
    edges = derived.settled_follow(spark, sf)
    assert len(sinks._written) == n + 1  # the pairs have gone
    want = derived.follow(spark, sf)
    assert edges.count() == want.count() and edges.exceptAll(want).isEmpty()
    got = list(neighbours.list_levels(edges, 2, 3, within))[-1]
    assert len(sinks._written) == n + 2 + sinks.MOST_PARTS
    level = {}
    out = {}
    for a, b in want.collect():
        out.setdefault(a, set()).add(b)
    for a in out:
        second = set().union(*(out.get(b, ()) for b in out[a]))
        if full := second | out[a] if within else second:
            level[a] = sorted(full)[:3]
    assert {r["x"]: r["ys"] for r in got.collect()} == level


@pytest.mark.parametrize("name", ["q1_reach_dense_k8", "measure_level_rows_dense"])
def test_whole_graph_is_settled_once(spark, sf, monkeypatch, name):
    import __spark_entry__ as entry
    from threshold_engine.io import derived, sinks

    made = []
    monkeypatch.setattr(derived, "cut_in_parts", lambda parts: made.append(sinks.cut_in_parts(parts)) or made[-1])
    n = len(sinks._tables)
    entry.queries()[name](spark, sf)
    assert len(sinks._tables) == n + 1 and len(made) == 1


def related(path, edges, nodes):
    """All pairs of an expression, by its definition."""
    if path.kind == "label":
        return {(s, d) for s, label, d in edges if label == path.name}
    parts = [related(p, edges, nodes) for p in path.parts]
    compose = lambda a, b: {(s, z) for s, d in a for y, z in b if d == y}
    if path.kind == "then":
        return compose(*parts)
    if path.kind == "or":
        return set().union(*parts)
    out, power = set(), {(n, n) for n in nodes}
    for i in range(path.hi + 1):
        out |= power if i >= path.lo else set()
        power = compose(power, parts[0])
    return out


@pytest.mark.parametrize("shape,directed", [("p/(q|r){0,2}", True), ("p{0,1}", False), ("s", True)])
def test_path_ends_are_the_pairs(spark, monkeypatch, shape, directed):
    """Ends as bits, of more than one block, and the threshold over them, against all pairs."""
    from threshold_engine.engine import PathAtom, atom, cq, path_threshold
    from threshold_engine.graph.rpq import label
    from threshold_engine.io import sinks

    monkeypatch.setattr(sinks, "MOST_PARTS", 2)
    p, q, r = map(label, "pqr")
    path = {"p/(q|r){0,2}": p / (q | r).repeat(0, 2), "p{0,1}": p.repeat(0, 1), "s": label("s")}[shape]
    rand = random.Random(3)
    edges = [(f"n{rand.randrange(90)}", rand.choice("pqr"), f"n{rand.randrange(90)}") for _ in range(170)]
    e = spark.createDataFrame(edges + edges[:20], "src string, label string, dst string").coalesce(1)
    both = edges if directed else edges + [(d, label, s) for s, label, d in edges]
    ends = {}
    for s, d in related(path, both, {n for s, _, d in edges for n in (s, d)}):
        ends.setdefault(int(s[1:]) % 7, set()).add(d)
    head = cq(atom(spark.createDataFrame([(i % 7, f"n{i}") for i in range(90)], "k int, a string").coalesce(1), {"k": "k", "a": "a"}, name="head"), out=["k", "a"])
    for lo, hi in ((1, None), (15, 40)):
        got = path_threshold(head, PathAtom(e, path, "a", "b", directed), ["k"], lo, hi)
        assert sorted(r["k"] for r in got.collect()) == sorted(k for k, d in ends.items() if lo <= len(d) <= (hi or 99))


def test_path_atom_makes_no_pair(spark, sf, monkeypatch):
    import __spark_entry__ as entry
    from threshold_engine.graph import rpq

    monkeypatch.setattr(rpq, "path_pairs", None)
    plan = entry.queries()["path_atom_in_cq"](spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert "bit_or" in plan and "Expand" not in plan and "Generate" not in plan
