"""The paper's worked examples, identities and bounds on small inputs."""

import itertools
import random

import pytest
from pyspark.sql import functions as F

from threshold_engine.baseline.early import early_neighbours, early_pairs
from threshold_engine.baseline.limit_restart import limit_restart
from threshold_engine.baseline.naive import naive, naive_neighbours, naive_paths
from threshold_engine.engine import atom, cq, explain_threshold, limit_query, threshold_query, threshold_union
from threshold_engine.exec.bounded_count import bounded_count
from threshold_engine.exec.prune import HOWS, prune, prune_salted, prune_union
from threshold_engine.gen import graphs
from threshold_engine.graph.cycles import opposite_on_cycles
from threshold_engine.graph.neighbours import forward_levels, k_hop_neighbours, levels
from threshold_engine.graph.paths import k_hop_multipaths
from threshold_engine.graph.reach import k_hop_pairs
from threshold_engine.graph.rpq import automaton, label, path_pairs
from threshold_engine.graph.varpath import reach
from threshold_engine.measure import bounds, delay, equivalence, growth, speedup, spark_metrics, timing, uniformity, validity
from threshold_engine.model.query import ThresholdQuery
from threshold_engine.modes.boolean import clique, exists
from threshold_engine.modes.count import count_answers, count_up_to
from threshold_engine.modes.enumerate import enumerate_answers, page
from threshold_engine.modes.sample import RankedAnswers, alias_arrays, alias_table, sample_join
from threshold_engine.plan.cost import choose, estimate
from threshold_engine.plan.hypergraph import analyse
from threshold_engine.plan.planner import STRATEGIES, plan_threshold
from threshold_engine.plan.threshold import witness_bound


def rows(df):
    return sorted(map(tuple, df.collect()), key=lambda r: [(v is None, v) for v in r])


@pytest.fixture(scope="module")
def groups(spark):
    data = [(1, 1, 1, 1), (1, 2, 1, 1), (1, 2, 1, 2), (2, 1, 1, 1), (2, 1, 1, 2), (2, 1, 2, 1), *[(2, 2, c, d) for c in (1, 2) for d in (1, 2)]]
    return spark.createDataFrame(data, "A int, B int, C int, D int").cache()


@pytest.fixture(scope="module")
def forked(spark):
    e = [("u", f"v{i}") for i in range(1, 5)] + [("v1", "w1"), ("v2", "w1"), ("v2", "w2"), ("v3", "w2"), *[("v4", f"w{i}") for i in (2, 3, 4, 5)]]
    return spark.createDataFrame(e, "src string, dst string").cache()


def test_operators_by_definition(groups):
    assert rows(bounded_count(groups, ["A", "B"], 2, 3)) == [(1, 2), (2, 1)]
    assert prune(groups, ["A", "B"], 2).count() == 7
    assert (2, 2, 1, 1) in rows(prune(groups, ["A", "B"], 2)) and (2, 2, 2, 1) not in rows(prune(groups, ["A", "B"], 2))


@pytest.mark.parametrize("how", [h for h in HOWS if h != "array"])
def test_prune_variants_cap_groups(groups, how):
    twice = groups.unionByName(groups)
    got = prune(twice, ["A", "B"], 3, ["C", "D"], how)
    assert rows(got.groupBy("A", "B").count()) == [(1, 1, 1), (1, 2, 2), (2, 1, 3), (2, 2, 3)]
    assert got.subtract(groups).isEmpty()


def test_prune_special_cases(groups):
    assert prune(groups, ["A"], 0).count() == 0
    assert prune(groups, ["A"], 1).count() == 2
    assert prune(groups, [], 4).count() == 4
    assert prune(groups, ["A", "B", "C", "D"], 1).count() == 10
    arrays = prune(groups, ["A", "B"], 2, ["C", "D"], "array")
    assert {r["A"] * 10 + r["B"]: len(r["witnesses"]) for r in arrays.collect()} == {11: 1, 12: 2, 21: 2, 22: 2}
    with pytest.raises(ValueError):
        prune(groups, ["A"], -1)
    with pytest.raises(ValueError):
        prune(groups.select(F.create_map("A", "B").alias("m")), ["m"], 1)
    parts = [groups.where("C = 1"), groups.where("C = 2")]
    want = rows(prune(groups, ["A", "B"], 2))
    assert rows(prune_union(parts, ["A", "B"], 2, ["C", "D"])) == want
    assert rows(prune_salted(groups, ["A", "B"], 2, ["C", "D"], 3)) == want
    assert rows(prune(groups.repartition(7), ["A", "B"], 2)) == want


def test_bounded_count_edges(spark, groups):
    assert bounded_count(groups, ["A"], 3, 2).count() == 0
    assert rows(bounded_count(groups, [], 10, 10)) == [(True,)]
    with pytest.raises(ValueError):
        bounded_count(groups, ["A"], 0, 2)
    nulls = spark.createDataFrame([(None, 1), (None, 2), (1, None), (1, 5), (1, 5)], "x int, y int")
    assert rows(bounded_count(nulls, ["x"], 2)) == [(None,)]
    assert rows(bounded_count(nulls, ["x"], 2, distinct=False)) == [(1,), (None,)]


def test_witness_bound_is_tight(spark):
    assert [witness_bound(*b) for b in ((3, None), (0, 2), (2, 4), (1, 1), (0, None))] == [3, 3, 5, 2, 1]
    r = spark.createDataFrame([(g, i) for g in (2, 3, 4) for i in range(g)], "x int, y int")
    full = rows(bounded_count(r, ["x"], 1, 3))
    assert rows(bounded_count(prune(r, ["x"], 4), ["x"], 1, 3)) == full
    assert rows(bounded_count(prune(r, ["x"], 3), ["x"], 1, 3)) != full


def test_direction_matters(forked):
    assert rows(k_hop_neighbours(forked, 2, 3)) == [("u",)]
    assert rows(k_hop_neighbours(forked, 1, 3)) == [("u",), ("v4",)]
    kept = k_hop_neighbours(forked, 2, 3, return_witnesses=True)
    assert kept.count() == 3 and {r["witness"] for r in kept.collect()} <= {f"w{i}" for i in range(1, 6)}
    assert bounded_count(forward_levels(forked, 2, 3), ["x"], 3).where("x = 'u'").count() == 0


def test_hub_is_quadratic_without_pruning(spark):
    hub = graphs.hub_fan(spark, 41)
    p = 20
    assert early_pairs(hub, 2).count() == early_pairs(hub, 4).count() == (p + 1) ** 2
    level = levels(hub, 3, 5)
    assert level.count() == 5 * (p + 1)
    assert k_hop_neighbours(hub, 3, 5).count() == p + 1
    assert bounds.check(hub, 3, 5).where("not ok").isEmpty()


def test_layers_and_paths(spark):
    g = graphs.layered(spark, 3, 3)
    assert k_hop_multipaths(g, 3, 9).count() == 9 and k_hop_multipaths(g, 3, 10).count() == 0
    assert k_hop_multipaths(g, 3, 9, witness="path").count() == 9
    assert rows(naive_paths(g, 3, 9)) == rows(k_hop_multipaths(g, 3, 9, 9))


@pytest.mark.parametrize("seed", range(3))
def test_neighbours_against_baselines(spark, seed):
    g = graphs.random_graph(spark, 30, 70, seed).cache()
    for k, lo, hi in ((1, 2, None), (2, 3, 5), (3, 4, None)):
        want = rows(naive_neighbours(g, k, lo, hi))
        assert rows(early_neighbours(g, k, lo, hi)) == want
        for how in ("rank_fused", "canonical", "hashed", "arbitrary"):
            assert rows(k_hop_neighbours(g, k, lo, hi, how=how)) == want
    full = early_pairs(g, 3)
    assert rows(levels(g, 3, 2)) == rows(prune(full, ["x"], 2, ["y"], "canonical"))
    pairs = rows(early_pairs(g, 2))
    assert rows(k_hop_pairs(g, 2, 7)) == pairs[:7] if len(pairs) >= 7 else True
    assert validity.limit_ok(k_hop_pairs(g, 3, 5, canonical=False), full.select(F.col("x").alias("a0"), F.col("y").alias("ak")), 5).first()["ok"]
    assert rows(opposite_on_cycles(g, 1, plan="bushy")) == rows(opposite_on_cycles(g, 1)) == rows(opposite_on_cycles(g, 1, plan="pruned"))


def random_query(spark, rnd):
    facts, atoms = [], []
    for i in range(rnd.randint(1, 3)):
        vs = rnd.sample("abcde", rnd.randint(1, 3))
        data = sorted({tuple(rnd.randint(0, 3) for _ in vs) for _ in range(rnd.randint(1, 12))})
        facts.append((vs, set(data)))
        atoms.append(atom(spark.createDataFrame(data, ", ".join(f"{v} int" for v in vs)), {v: v for v in vs}, name=f"R{i}"))
    return facts, atoms


def solve(facts, out):
    vs = sorted({v for f, _ in facts for v in f})
    found = set()
    for vals in itertools.product(range(4), repeat=len(vs)):
        b = dict(zip(vs, vals))
        if all(tuple(b[v] for v in f) in data for f, data in facts):
            found.add(tuple(b[v] for v in out))
    return found


@pytest.mark.parametrize("seed", range(6))
def test_planner_against_brute_force(spark, seed):
    rnd = random.Random(seed)
    while True:
        facts, atoms = random_query(spark, rnd)
        vs = sorted({v for f, _ in facts for v in f})
        roles = {v: rnd.choice("XYH") for v in vs}
        x, y = [v for v in vs if roles[v] == "X"], [v for v in vs if roles[v] == "Y"]
        if x and y:
            break
    lo = rnd.randint(1, 3)
    hi = rnd.choice([None, lo, lo + 1])
    counts = {}
    for a in solve(facts, x + y):
        counts[a[: len(x)]] = counts.get(a[: len(x)], 0) + 1
    want = sorted(k for k, c in counts.items() if c >= lo and (hi is None or c <= hi))
    q = cq(*atoms, out=[*x, *y])
    for s in STRATEGIES:
        assert rows(threshold_query(q, x, y, lo, hi, strategy=s).select(*x)) == want, s
    assert rows(naive(ThresholdQuery(q, tuple(x), tuple(y), lo, hi)).select(*x)) == want
    every = solve(facts, x + y)
    assert count_answers(q).first()[0] == len(every)
    assert count_up_to(q, 3).first()[0] == min(3, len(every))
    assert exists(q).first()[0] == bool(every)
    first = limit_query(q, 2, canonical=True)
    assert sorted(map(tuple, first.select(*x, *y).collect())) == sorted(every)[:2]


def test_zero_lower_bound(spark):
    dom = spark.createDataFrame([(0, "a"), (1, "b"), (2, "c"), (3, "d")], "x int, z string")
    p = cq(atom(spark.createDataFrame([(1, 1), (2, 1), (2, 2), (3, 1), (3, 2), (3, 3), (9, 1), (3, None)], "x int, y int"), {"x": "x", "y": "y"}), out=["x", "y"])
    size = {0: 0, 1: 1, 2: 2, 3: 3}
    for lo in range(4):
        for hi in (None, 0, 1, 2, 3):
            want = sorted(x for x, n in size.items() if n >= lo and (hi is None or n <= hi))
            got = threshold_query(p, ["x"], ["y"], lo, hi, dom)
            assert sorted(r["x"] for r in got.collect()) == want, (lo, hi)
    assert rows(threshold_union(p, ["x"], ["y"], 2, dom)) == rows(threshold_query(p, ["x"], ["y"], 0, 2, dom))
    with pytest.raises(ValueError):
        threshold_query(p, ["x"], ["y"], 0, 2)
    with pytest.raises(ValueError):
        threshold_query(p, ["x"], ["x"], 1)


def test_widths_and_plan(spark):
    chain = analyse([("a", "b"), ("b", "c"), ("c", "d")], ("a", "d"), ("a",))
    assert (chain.acyclic, chain.width, chain.projection_width, chain.tree_width) == (True, 3, 2, 1)
    cyc = analyse([("a", "b"), ("b", "c"), ("c", "d"), ("d", "a")], "abcd", ("b", "d"))
    assert (cyc.acyclic, cyc.width, cyc.projection_width) == (False, 4, 3)
    k5 = analyse([(f"v{i}", f"v{j}") for i in range(5) for j in range(i)], (), ())
    assert k5.tree_width == 4
    assert analyse([("c", "x"), ("c", "y"), ("c", "z")], "xyz").star_size == 3
    e = graphs.chain(spark, 5)
    tq = ThresholdQuery(cq(atom(e, {"src": "a", "dst": "b"}), atom(e, {"src": "b", "dst": "c"}), out=["a", "c"]), ("a",), ("c",), 1)
    assert "prune[b;1]" in explain_threshold(tq) and "width of this plan: 2" in explain_threshold(tq)
    assert choose(tq) in ("early", "from_key") and set(estimate(tq)) == {"early", "from_key"}
    assert plan_threshold(tq, "auto")


def test_modes(spark):
    a = spark.createDataFrame([(x, x % 3) for x in range(6)], "x int, y int")
    b = spark.createDataFrame([(y, z) for y in range(3) for z in range(y + 1)], "y int, z int")
    q = cq(atom(a, {"x": "x", "y": "y"}), atom(b, {"y": "y", "z": "z"}), out=["x", "y", "z"])
    want = rows(a.join(b, "y").select("x", "y", "z"))
    assert count_answers(q).first()[0] == len(want) == 12
    ranked = RankedAnswers(q)
    assert rows(ranked.at(spark.range(12).withColumnRenamed("id", "rank")).drop("rank")) == want
    assert page(q, 3, 4).count() == 4
    assert sorted(map(tuple, enumerate_answers(q))) == want
    assert len(list(enumerate_answers(q, 5))) == 5
    assert delay.delays(enumerate_answers(q))["answers"] == 12
    draws = sample_join(a, b, 1200, 5)
    assert abs(uniformity.chi_square(draws.select("x", "y", "z"), spark.createDataFrame(want, "x int, y int, z int")).first()["score"]) < 3.3
    p, alias = alias_arrays([1, 2, 3, 4])
    got = [sum((p[i] if i == j else 0) + ((1 - p[i]) if alias[i] == j else 0) for i in range(4)) / 4 for j in range(4)]
    assert got == pytest.approx([0.1, 0.2, 0.3, 0.4])
    table = alias_table(spark.range(8).select(F.col("id"), (F.col("id") + 1.0).alias("w"), (F.col("id") % 2).alias("b")), "id", "w", "b")
    assert table.count() == 8
    assert exists(clique(graphs.clique(spark, 4), 4), "decompose").first()[0]
    assert not exists(clique(graphs.cycle(spark, 5), 3), "decompose").first()[0]
    cyclic = cq(*(atom(graphs.clique(spark, 4), {"src": s, "dst": d}) for s, d in ("ab", "bc", "ca")), out="abc")
    assert count_answers(cyclic).first()[0] == 24


def test_paths_with_labels(spark):
    e = spark.createDataFrame([("a", "p", "b"), ("b", "q", "c"), ("b", "p", "d"), ("c", "q", "e"), ("e", "r", "a")], "src string, label string, dst string")
    assert rows(path_pairs(e, label("p") / label("q").repeat(1, 2))) == [("a", "c"), ("a", "e")]
    assert rows(path_pairs(e, (label("p") | label("q")) / label("q"))) == [("a", "c"), ("b", "e")]
    assert rows(path_pairs(e, label("r"), seeds=spark.createDataFrame([("a",)], "node string"), directed=False)) == [("a", "e")]
    assert len(automaton(label("p").repeat(0, 2))[0]) >= 2
    seeds = spark.createDataFrame([("a",)], "node string")
    assert rows(reach(e, seeds, ["p", "q"], 2, None, directed=True)) == [(0, "a"), (1, "b"), (2, "c"), (2, "d")]
    assert reach(e, seeds, None, 10, 3).count() == 3


def test_limit_restart_and_measures(spark):
    a = spark.range(200).select(F.col("id").alias("x"))
    b = spark.range(150, 200).select(F.col("id").alias("x"), (F.col("id") * 2).alias("y"))
    q = cq(atom(a, {"x": "x"}), atom(b, {"x": "x", "y": "y"}), out=["x", "y"])
    got, tries = limit_restart(q, 10)
    assert got.count() == 10 and len(tries) > 1
    assert limit_query(q, 10).count() == 10
    f = growth.fit([(k, 5.0 * k) for k in range(1, 6)])
    assert f["linear"] == pytest.approx(5) and f["linear_r2"] == pytest.approx(1)
    t = timing.compare(spark, {"early": lambda: a, "pruned": lambda: b})
    assert speedup.table(t.withColumn("k", F.lit(1)), ["k"]).count() == 1
    assert equivalence.prune_congruent(a.unionByName(a), a, ["x"], 2)
    g = graphs.random_graph(spark, 30, 90, 1)
    assert spark_metrics.plan_nodes(k_hop_neighbours(g, 2, 2))["WindowGroupLimit"] >= 2
    assert spark_metrics.shuffle_totals(spark)["tasks"] > 0


def test_preferential_attachment(spark):
    g = graphs.preferential_attachment(spark, 400, 5, 3).cache()
    assert rows(g) == rows(graphs.preferential_attachment(spark, 400, 5, 3).repartition(3))
    assert g.where("src = dst or dst < 0 or dst > src").isEmpty()
    n = g.count()
    assert 0.75 * 400 * 5 < n <= 400 * 5
    top = g.groupBy("dst").count().agg(F.max("count")).first()[0]
    assert top > 5 * n / 400
