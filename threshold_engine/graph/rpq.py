"""Regular paths: labels, sequences, alternatives and bounded repetition, as an automaton joined to the edges."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..io.sinks import cut_in_parts, cut_lineage, part_of, parts_for

#: Bytes of edges that one move of path_ends takes at once.
EDGES_AT_ONCE = 128 << 20


@dataclass(frozen=True)
class PathExpr:
    """Build with label(), and combine with / (then), | (or) and repeat(lo, hi)."""

    kind: str
    parts: tuple = ()
    name: str = ""
    lo: int = 1
    hi: int = 1

    def __truediv__(self, other: PathExpr) -> PathExpr:
        return PathExpr("then", (self, other))

    def __or__(self, other: PathExpr) -> PathExpr:
        return PathExpr("or", (self, other))

    def repeat(self, lo: int, hi: int) -> PathExpr:
        if not 0 <= lo <= hi:
            raise ValueError("repeat needs 0 <= lo <= hi")
        return PathExpr("repeat", (self,), lo=lo, hi=hi)


def label(name: str) -> PathExpr:
    return PathExpr("label", name=name)


def automaton(path: PathExpr) -> tuple[list[tuple[int, str, int]], int, frozenset[int]]:
    """(moves, start, ends) without empty moves."""
    moves: list[tuple[int, str | None, int]] = []
    count = 0

    def fresh() -> int:
        nonlocal count
        count += 1
        return count - 1

    def build(e: PathExpr, a: int, b: int) -> None:
        if e.kind == "label":
            moves.append((a, e.name, b))
        elif e.kind == "then":
            m = fresh()
            build(e.parts[0], a, m)
            build(e.parts[1], m, b)
        elif e.kind == "or":
            for p in e.parts:
                build(p, a, b) if p.kind == "label" else _boxed(p, a, b)
        else:
            at = a
            for i in range(e.hi):
                if i >= e.lo:
                    moves.append((at, None, b))
                nxt = fresh()
                _boxed(e.parts[0], at, nxt)
                at = nxt
            moves.append((at, None, b))

    def _boxed(e, a, b):
        s, f = fresh(), fresh()
        moves.append((a, None, s))
        build(e, s, f)
        moves.append((f, None, b))

    start, end = fresh(), fresh()
    build(path, start, end)

    def closure(s: int) -> set[int]:
        out, todo = {s}, [s]
        while todo:
            u = todo.pop()
            for x, l, y in moves:
                if x == u and l is None and y not in out:
                    out.add(y)
                    todo.append(y)
        return out

    flat = sorted({(s, l, y) for s in range(count) for u in closure(s) for x, l, y in moves if x == u and l is not None})
    return flat, start, frozenset(s for s in range(count) if end in closure(s))


def path_pairs(edges: DataFrame, path: PathExpr, seeds: DataFrame | None = None, directed: bool = True, max_rounds: int = 64) -> DataFrame:
    """(src, dst) joined by a path of the expression; from the seeds (column node) only, if given.

    The automaton, of the size of the expression, is broadcast; each round moves only pairs not seen in that state.
    """
    moves, start, ends = automaton(path)
    spark = edges.sparkSession
    table = F.broadcast(spark.createDataFrame(moves, "state int, label string, next int"))
    e = edges.select("src", "label", "dst")
    if not directed:
        e = e.unionByName(e.select(F.col("dst").alias("src"), "label", F.col("src").alias("dst")))
    e = cut_lineage(e)  # every round reads the edges
    nodes = e.select(F.col("src").alias("node")).unionByName(e.select(F.col("dst").alias("node"))).distinct() if seeds is None else seeds.select("node").distinct()
    last = cut_lineage(nodes.select(F.col("node").alias("origin"), "node", F.lit(start).alias("state")))
    seen = last
    for _ in range(max_rounds):
        step = last.join(table, "state").join(e.withColumnRenamed("src", "node"), ["node", "label"])
        new = step.select("origin", F.col("dst").alias("node"), F.col("next").alias("state")).distinct()
        last = cut_lineage(new.join(seen, ["origin", "node", "state"], "left_anti"))
        if last.isEmpty():
            break
        seen = seen.unionByName(last)
    return seen.where(F.col("state").isin(sorted(ends))).select(F.col("origin").alias("src"), F.col("node").alias("dst")).distinct()


def path_ends(edges: DataFrame, path: PathExpr, directed: bool = True) -> DataFrame:
    """(node, block, bits): the nodes that a path of the expression leads to, as bits of their numbers, 64 to a block; nodes without a path are not there.

    Ends are numbered, so a node has one row for each block that it reaches and not one for each end; bits or-ed together count no end
    twice. Repetitions are bounded, so the automaton has no cycle: the sets come from its ends back to its start, each state once.
    Edges may come repeatedly. Those of a move come in parts by source, so the shuffles of one part alone are on disk at once.
    """
    moves, start, ends = automaton(path)
    e = edges.select("src", "label", "dst").where("src is not null and dst is not null")
    if not directed:
        e = e.unionByName(e.select(F.col("dst").alias("src"), "label", F.col("src").alias("dst")))
    last = e if start in ends else e.where(F.col("label").isin(sorted({l for _, l, y in moves if y in ends})))
    nodes = last.select(F.col("dst").alias("node"))
    if start in ends:  # of the empty path each node is the end
        nodes = nodes.unionByName(e.select(F.col("src").alias("node")))
    from ..io.derived import numbered

    ids = numbered(nodes.distinct(), "node")
    marks = cut_lineage(ids.select("node", F.shiftright("i", 6).alias("block"), F.expr("shiftleft(1L, cast(i % 64 as int))").alias("bits")), alone=True)
    sets: dict[int, DataFrame | None] = {}

    def at(state: int) -> DataFrame | None:
        if state not in sets:
            after: dict[int, list[str]] = {}
            for s, l, y in moves:
                if s == state and at(y) is not None:
                    after.setdefault(y, []).append(l)
            steps = [(e.where(F.col("label").isin(sorted(ls))).select(F.col("src").alias("node"), F.col("dst").alias("_to")), at(y).select(F.col("node").alias("_to"), "block", "bits")) for y, ls in after.items()]
            own = marks if state in ends else None
            n = max((parts_for(step, EDGES_AT_ONCE) for step, _ in steps), default=1)

            def part(i: int) -> DataFrame:
                mine = [step.where(part_of("node", i, n)).join(reached, "_to").select("node", "block", "bits") for step, reached in steps]
                if own is not None:
                    mine.append(own.where(part_of("node", i, n)))
                out = mine[0]
                for m in mine[1:]:
                    out = out.unionByName(m)
                return out.groupBy("node", "block").agg(F.bit_or("bits").alias("bits"))

            sets[state] = cut_in_parts(part(i) for i in range(n)) if steps else own
        return sets[state]

    got = at(start)
    return marks.limit(0) if got is None else got
