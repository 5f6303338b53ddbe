"""Rows that leave each node of an expression, and the largest group of a frame."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import algebra as A
from ..model.printer import expression
from ..plan.compile import to_df


def profile(spark, e: A.Expr, lists: bool = False) -> DataFrame:
    """One row per node below the root: kind, expression, columns, rows, largest_group (prunes only) and bound.

    lists: e prunes a chain of sets of bigint edges hop by hop. Each hop is made once, as lists, and its rows are counted where they arise.
    """
    nodes = [node for node in A.walk(e) if not isinstance(node, (A.BoundedCount, A.Saturated))]
    known: dict[str, tuple[int, int | None]] = {}
    if lists:
        _hop_lists(nodes[0], known)
    rows = []
    for node in nodes:
        if lists:
            n, big = known[expression(node)]
        else:
            df = to_df(node)
            n, big = df.count(), max_group(df, list(node.keys)).first()["largest_group"] if isinstance(node, A.Prune) else None
        rows.append((type(node).__name__, expression(node), len(node.cols), n, big, node.t if isinstance(node, A.Prune) else None))
    return spark.createDataFrame(rows, "kind string, expression string, columns int, rows long, largest_group long, bound int")


def _hop_lists(e: A.Prune, known: dict) -> DataFrame:
    """(x, ys) of a pruned hop. known gets the rows of it and of all nodes below, and its largest group."""
    from ..graph.neighbours import counted_lists, list_hop

    (x,), (y,) = e.keys, e.witness
    step = None if isinstance(e.child, A.Scan) else e.child.child
    scan, to = (e.child, y) if step is None else (step.right, *step.left.keys)
    below = None if step is None else _hop_lists(step.left, known)
    edges = to_df(scan).select(F.col(x).alias("src"), F.col(to).alias("dst"))
    level = list_hop(edges, below, counted_lists, e.t)
    size = F.size("ys")
    r = level.agg(*[F.coalesce(f, F.lit(0)) for f in (F.sum("offered"), F.sum("different"), F.sum(size), F.max(size))]).first()
    known[expression(e)] = (r[2], r[3])
    if step is None:
        known[expression(scan)] = (r[0], None)
    else:
        known |= {expression(step): (r[0], None), expression(e.child): (r[1], None), expression(scan): (to_df(scan).count(), None)}
    return level


def max_group(df: DataFrame, keys: list[str]) -> DataFrame:
    return df.groupBy(*keys).agg(F.count("*").alias("n")).agg(F.coalesce(F.max("n"), F.lit(0)).alias("largest_group"))


def level_rows(edges: DataFrame, k: int, t: int, striped: bool = False) -> DataFrame:
    """For hops 1 to k: rows of the pruned level, of the candidates before it, and of the unpruned level.

    striped: each level is made once, as lists; unpruned pairs are all made too, in the tasks that count them. Nodes are bigint then.
    """
    if striped:
        return _striped_rows(edges, k, t)
    from ..baseline.early import early_pairs
    from ..graph.neighbours import levels

    out = None
    for hop in range(1, k + 1):
        level = levels(edges, hop, t).agg(F.count("*").alias("pruned_rows"))
        full = early_pairs(edges, hop).agg(F.count("*").alias("early_rows"))
        row = level.crossJoin(full).select(F.lit(hop).alias("k"), "pruned_rows", "early_rows")
        out = row if out is None else out.unionByName(row)
    return out


def _striped_rows(edges: DataFrame, k: int, t: int) -> DataFrame:
    from ..graph.blocks import pair_counts
    from ..graph.neighbours import list_levels
    from ..io.sinks import settle

    edges = settle(edges if edges.columns == ["src", "dst"] else edges.select("src", "dst"), "dst")
    got = list(list_levels(edges, k, t))
    out = None
    for hop in range(1, k + 1):
        row = got[min(hop, len(got)) - 1].agg(F.sum(F.size("ys")).alias("pruned_rows")).select(F.lit(hop).alias("k"), F.coalesce("pruned_rows", F.lit(0)).cast("long").alias("pruned_rows"))
        out = row if out is None else out.unionByName(row)
    full = pair_counts(edges, k).groupBy(F.col("hop").alias("k")).agg(F.sum("n").alias("early_rows"))
    return out.join(full, "k", "left").select("k", "pruned_rows", F.coalesce("early_rows", F.lit(0)).cast("long").alias("early_rows"))
