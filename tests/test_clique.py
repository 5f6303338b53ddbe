"""Is there a clique, without the join of all edges of a node."""

from test_large_graphs import graph


def test_has_clique(spark):
    from itertools import combinations

    from threshold_engine.modes.boolean import has_clique

    for seed in range(3):
        edges, df = graph(spark, 12, 60, seed)
        up = {e for e in edges if e[0] < e[1]}
        for k in (2, 3, 4, 5):
            want = any(all(p in up for p in combinations(c, 2)) for c in combinations(sorted({v for e in up for v in e}), k))
            assert has_clique(df, k).first()["answer"] == want
    assert not has_clique(spark.createDataFrame([], "src bigint, dst bigint"), 4).first()["answer"]


def test_clique_query_meets_no_three_edges_of_a_node(spark, sf):
    import __spark_entry__ as entry

    plan = entry.queries()["boolean_clique4_dense"](spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Join") == 2
