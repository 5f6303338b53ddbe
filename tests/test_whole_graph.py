"""Queries on the whole follow graph against brute force on the small fixture."""

import __spark_entry__ as entry
from threshold_engine.io.derived import follow


def test_every_k_on_the_whole_graph(spark, sf):
    edges = {(r["src"], r["dst"]) for r in follow(spark, sf).collect()}
    out = {}
    for a, b in edges:
        out.setdefault(a, set()).add(b)
    level, q = dict(out), entry.queries()
    for k in range(1, 11):
        if k > 1:
            level = {a: set().union(*(level.get(b, set()) for b in bs)) for a, bs in out.items()}
        if k not in (4, 6, 10):
            continue
        pairs = sorted((a, b) for a, bs in level.items() for b in bs)[:10]
        assert [tuple(r) for r in q[f"q1_reach_dense_k{k}"](spark, sf).collect()] == pairs
        assert {r["node"] for r in q[f"q2_neighbour_dense_k{k}"](spark, sf).collect()} == {a for a, bs in level.items() if len(bs) >= 10}
    walks = {}
    for a, b in edges:
        for c in out.get(b, ()):
            walks[a, c] = walks.get((a, c), 0) + 1
    assert {(r["a0"], r["ak"]) for r in q["baseline_paths_dense_k2"](spark, sf).collect()} == {p for p, n in walks.items() if n >= 2}
    assert {"table1_dense", "table2_grid", "measure_bounds_dense", "boolean_clique4_dense"} <= set(q)
