"""Pairs of all walks are the output: what they take on disk follows from the order in which they come."""

import random

import numpy as np
import pytest

from threshold_engine.graph import blocks
from threshold_engine.graph.paths import k_hop_multipaths


def changes(values):
    return sum(a != b for a, b in zip(values, values[1:]))


@pytest.mark.parametrize("k", [2, 3])
def test_pairs_come_by_target(spark, tmp_path, k):
    """A target is one run for many sources; in the order of the sources a page has more different targets than a dictionary bears."""
    r = random.Random(k)
    edges = sorted({(r.randrange(600) * 7, r.randrange(600) * 7) for _ in range(9000)})
    df = spark.createDataFrame(edges, "src bigint, dst bigint")
    for rows, y, most in ((blocks.walk_counts(df, k), "y", 5), (k_hop_multipaths(df, k, 2, 9, witness="walks"), "ak", 5)):
        got = rows.rdd.glom().collect()
        n = sum(map(len, got))
        assert n > 10_000 and sum(changes([row[y] for row in part]) for part in got) < n / most
        if y == "y":
            assert sum(changes([min(row["walks"], 3) for row in part]) for part in got) < 100
    a = np.zeros((600, 600), int)
    for s, d in edges:
        a[s // 7, d // 7] = 1
    paths = np.linalg.matrix_power(a, k)
    assert {(row["a0"] // 7, row["ak"] // 7) for part in got for row in part} == set(zip(*map(np.ndarray.tolist, np.nonzero((paths >= 2) & (paths <= 9)))))


@pytest.mark.parametrize("seed,n,m,k,group", [(1, 40, 110, 2, 2048), (2, 40, 300, 3, 7), (3, 60, 500, 4, 2048), (4, 200, 900, 3, 2048), (5, 30, 200, 4, 5), (6, 50, 120, 1, 9)])
@pytest.mark.parametrize("dense", [1e-9, 1 / 8, 1e9])
def test_both_last_hops_count_all_walks(monkeypatch, seed, n, m, k, group, dense):
    """The last hop over all edges and the one over walks, with targets of many edges, against powers of the matrix."""
    monkeypatch.setattr(blocks, "GROUP", group)
    monkeypatch.setattr(blocks, "DENSE", dense)
    r = np.random.default_rng(seed)
    to = np.minimum(r.integers(0, n, m), r.integers(0, n, m)) if seed % 2 else r.integers(0, n, m)
    e = np.unique(np.stack([r.integers(0, n, m), to], 1), axis=0)
    a = np.zeros((n, n), int)
    a[e[:, 0], e[:, 1]] = 1
    walks = np.linalg.matrix_power(a, k)
    nodes, lens = np.unique(e[:, 0], return_counts=True)
    graph = blocks.Local(nodes * 3 - 5, lens.astype("i8"), [e[:, 1] * 3 - 5])
    for at_once in (1, 50, 10**6):
        for cap in (None, 6):
            want = {(x * 3 - 5, y * 3 - 5): min(int(walks[x, y]), cap or 10**9) for x, y in zip(*map(np.ndarray.tolist, np.nonzero(walks)))}
            got = [row for part in graph.ends(nodes * 3 - 5, k, cap, lambda c: [c == 1, c > 1], at_once) for row in zip(*map(np.ndarray.tolist, part))]
            assert len(got) == len(want) and {(x, y): int(c) for x, y, c in got} == want


@pytest.mark.parametrize("name", ["join_self_dense_k", "q3_path_dense_k4"])
def test_graph_of_all_pairs_is_settled(spark, sf, monkeypatch, name):
    """The shuffles that make the follow graph are gone before its lists are made."""
    import __spark_entry__ as entry
    from threshold_engine.io import derived, sinks

    made = []
    monkeypatch.setattr(derived, "cut_in_parts", lambda parts: made.append(sinks.cut_in_parts(parts)) or made[-1])
    n = len(sinks._tables)
    entry.queries()[name](spark, sf)
    assert len(sinks._tables) == n + 1 and len(made) == 1
