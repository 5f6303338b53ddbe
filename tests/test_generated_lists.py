"""The generated graph at size: few steps for most slots, and hops that move lists."""

from threshold_engine.gen import graphs
from threshold_engine.graph.neighbours import k_hop_neighbours, list_neighbours


def test_steps_in_two_parts_end_where_one_does(spark, monkeypatch):
    nodes = spark.range(400).withColumnRenamed("id", "i")
    got = {}
    for first in (1, 6, 99):
        monkeypatch.setattr(graphs, "FIRST_STEPS", first)
        got[first] = {tuple(r) for r in graphs.preferential_attachment(spark, 0, 4, 1, nodes=nodes).collect()}
    assert got[1] == got[6] == got[99] == {tuple(r) for r in graphs.preferential_attachment(spark, 400, 4, 1).collect()}


def test_generated_neighbours_in_lists(spark, sf):
    """The hops offer lists, and no level is ranked row by row; the nodes are those of the plan in rows."""
    import __spark_entry__ as entry
    from threshold_engine.io.derived import numbered
    from threshold_engine.io.sources import table

    rows = entry.queries()["generated_neighbours_k3"](spark, sf)
    plan = rows._jdf.queryExecution().optimizedPlan().toString()
    assert "MapInArrow" in plan and "row_number" not in plan
    edges = graphs.preferential_attachment(spark, 0, 10, 1, nodes=numbered(table(spark, sf, "customer"), "c_custkey"))
    got = sorted(r["node"] for r in rows.collect())
    assert got and got == sorted(r["node"] for r in k_hop_neighbours(edges, 3, 10).collect())
    few = graphs.chain(spark, 9).unionByName(graphs.star(spark, 5)).distinct()
    for k, lo in ((2, 1), (2, 2), (3, 1)):
        assert {r["node"] for r in list_neighbours(few, k, lo).collect()} == {r["node"] for r in k_hop_neighbours(few, k, lo).collect()}
