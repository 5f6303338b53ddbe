"""Nodes with many k-hop neighbours, by sending bounded witness sets from targets back to sources."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..exec.bounded_count import bounded_count
from ..exec.prune import prune
from ..io.packed import pack, unpack
from ..io.ship import ship_package
from ..io.sinks import cut_in_parts, cut_lineage, discard, part_of, parts_for, settle
from ..plan.threshold import witness_bound

CUT_EVERY = 4
#: Bytes of settled edges whose offers are in a shuffle at once.
EDGES_AT_ONCE = 64 << 20
#: Bytes of settled edges to a stripe of sources, if there are more stripes than cores; each has a copy of the lists that it is offered.
STRIPE = 12 << 20
#: Members that a task spreads out at once, unless they are different ones of one node.
AT_ONCE = 500_000


def named(edges: DataFrame, src: str, dst: str) -> DataFrame:
    """The edges under other column names, so that a graph can be joined to what came from it."""
    return edges.select(F.col("src").alias(src), F.col("dst").alias(dst))


def levels(edges: DataFrame, k: int, t: int, how: str = "canonical", within: bool = False, cut_every: int = CUT_EVERY) -> DataFrame:
    """(x, y): for each node up to t of its k-hop targets (within: of its targets in 1 to k hops).

    edges are a set. A level is partitioned by x, which the edges' targets join. With more than cut_every hops the edges
    are settled in the shared folder, by their targets, and no hop moves them again; each level is written there too, so
    plans stay short and the shuffles of a hop go before the next one's come. The t smallest of a level follow from those
    of the level before alone, so a level that is equal to the one before stands for all later ones. Between bigint nodes
    such a long walk carries the t smallest as one list a node, and sends a list once to all sources of a stripe.
    """
    if k <= cut_every:
        level = prune(named(edges, "x", "y"), ["x"], t, ["y"], how, is_set=True)
        for _ in range(2, k + 1):
            level = _hop(edges, level, t, how, within)
        return level
    edges = settle(edges if edges.columns == ["src", "dst"] else edges.select("src", "dst"), "dst")
    if how == "canonical" and t > 0 and {kind for _, kind in edges.dtypes} == {"bigint"}:
        made: list[DataFrame] = []
        for level in list_levels(edges, k, t, within):
            made.append(level)
            if len(made) > 2:
                discard(made.pop(0))
        return level.select("x", F.explode("ys").alias("y"))
    level = cut_lineage(prune(named(edges, "x", "y"), ["x"], t, ["y"], how, is_set=True), alone=True)
    for hop in range(2, k + 1):
        last, level = level, cut_lineage(_hop(edges, level, t, how, within), alone=True)
        if how in ("canonical", "rank_fused") and hop < k and _same(last, level):
            break
    return level


def _hop(edges: DataFrame, level: DataFrame, t: int, how: str, within: bool) -> DataFrame:
    offers = named(edges, "from", "x").join(level, "x").select(F.col("from").alias("x"), "y")
    if within:
        offers = offers.unionByName(level)
    return prune(offers, ["x"], t, ["y"], how)


def list_levels(edges: DataFrame, k: int, t: int, within: bool = False) -> Iterator[DataFrame]:
    """levels for 1 to k hops over settled bigint edges, with a row (x, ys) for each node; the last one that comes stands for all later ones."""
    ship_package(edges.sparkSession)
    level = list_hop(edges, None, _merged, t)
    yield level
    for hop in range(2, k + 1):
        last, level = level, list_hop(edges, level, _merged, t, within)
        yield level
        if hop < k and _same(last, level):
            break


def list_hop(edges: DataFrame, level: DataFrame | None, merge, t: int, within: bool = False) -> DataFrame:
    """The level after one of lists (None: the first), written. Sources come in parts, so that the offers of one part alone are in a shuffle at once."""

    def part(i: int) -> DataFrame:
        mine = edges.where(part_of("src", i, n)) if n > 1 else edges
        offers = mine.groupBy("dst").agg(F.collect_list("src").alias("xs"))
        if level is None:
            return merge(offers.select("xs", F.array("dst").alias("ys")), t, stripes)
        before = level.select(F.col("x").alias("dst"), "ys")
        offers = offers.join(before, "dst").select("xs", "ys")
        return merge(offers.unionByName(before.where(part_of("dst", i, n)).select(F.array("dst").alias("xs"), "ys")) if within else offers, t, stripes)

    n = 1 if level is None else parts_for(edges, EDGES_AT_ONCE)
    stripes = _stripes(edges)
    return cut_in_parts(part(i) for i in range(n))


def _stripes(settled: DataFrame) -> int:
    spark = settled.sparkSession
    return min(int(spark.conf.get("spark.sql.shuffle.partitions")), max(spark.sparkContext.defaultParallelism, parts_for(settled, STRIPE, bounded=False)))


def list_neighbours(edges: DataFrame, k: int, lo: int) -> DataFrame:
    """k_hop_neighbours for two hops or more between bigint nodes: all levels but the last are written as lists, and the last hop reads edges as they come."""
    settled = settle(edges, "dst")
    for level in list_levels(settled, k - 1, lo):
        pass
    offers = edges.groupBy("dst").agg(F.collect_list("src").alias("xs")).join(level.select(F.col("x").alias("dst"), "ys"), "dst")
    return _merged(offers.select("xs", "ys"), lo, _stripes(settled)).where(F.size("ys") >= lo).select(F.col("x").alias("node"))


def _merged(offers: DataFrame, t: int, stripes: int) -> DataFrame:
    """(x, ys): the t smallest different members of all lists that are offered to an x, in order."""
    return _dealt(offers, t, stripes, False)


def counted_lists(offers: DataFrame, t: int, stripes: int) -> DataFrame:
    """(x, ys, offered, different): as _merged, with the number of all members that came for x, and of the different ones."""
    return _dealt(offers, t, stripes, True)


def _dealt(offers: DataFrame, t: int, stripes: int, counted: bool) -> DataFrame:
    """offers (xs, ys): each of xs is offered the list ys. A list goes once to each stripe that has some of its xs, packed with many others.

    A task holds the lists and xs of its stripe as they came, and spreads out AT_ONCE members at a time.
    """
    ship_package(offers.sparkSession)
    at_once = AT_ONCE

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            xs, ys = b.column("xs"), b.column("ys")
            x, y = (c.flatten().to_numpy(zero_copy_only=False) for c in (xs, ys))
            start, lens = ys.offsets.to_numpy().astype("i8"), np.diff(ys.offsets.to_numpy()).astype("i8")
            start -= start[0] if len(start) else 0
            row = np.repeat(np.arange(len(lens)), np.diff(xs.offsets.to_numpy()))
            home = (x.view("u8") * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(32)) % np.uint64(stripes)
            order = np.argsort(home.astype("u2" if stripes < 2**16 else "u8"), kind="stable")
            ends = np.searchsorted(home[order], np.arange(stripes + 1, dtype="u8"))
            out = []
            for stripe in np.flatnonzero(np.diff(ends)):
                mine = order[ends[stripe] : ends[stripe + 1]]
                lists, uses = np.unique(row[mine], return_counts=True)
                out.append((int(stripe), *map(pack, (x[mine], uses, lens[lists], y[_spread(start[lists], lens[lists])]))))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, kind) for c, kind in zip(zip(*out), (pa.int32(), *[pa.binary()] * 4))], names=["stripe", "x", "uses", "lens", "y"])

    def gather(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        came: list[list[np.ndarray]] = [[], [], [], []]
        for b in batches:
            for to, c in zip(came, ("x", "uses", "lens", "y")):
                to += [unpack(v.as_buffer()) for v in b.column(c)]
        if not came[0]:
            return
        x, uses, lens, y = (np.concatenate(came.pop(0)) for _ in range(4))
        which = np.repeat(np.arange(len(uses), dtype="i4"), uses)
        order = np.argsort(x, kind="stable")
        x, which, start = x[order], which[order], np.cumsum(lens) - lens
        first = np.flatnonzero(np.append(True, x[1:] != x[:-1]))
        offered = np.add.reduceat(lens[which], first)
        upto = np.cumsum(offered)
        cuts = np.flatnonzero(np.diff(upto // at_once)) + 1
        for i, j in zip([0, *cuts], [*cuts, len(first)]):
            mine = which[first[i] : first[j] if j < len(first) else len(x)]
            own = np.repeat(np.arange(j - i), offered[i:j])
            if j - i == 1 and len(own) > at_once:  # one x with many members: each is held once
                once = np.empty(0, "i8")
                for some in np.array_split(mine, len(own) // at_once + 1):
                    once = np.unique(np.concatenate((once, y[_spread(start[some], lens[some])])))
                own, member = np.zeros(len(once), "i8"), once
            else:
                own, member = _different(own, y[_spread(start[mine], lens[mine])])
            begin = np.searchsorted(own, np.arange(j - i + 1))
            different = np.diff(begin)
            keep = np.minimum(different, t)
            ends = np.append(0, np.cumsum(keep)).astype("i4")
            arrays = [pa.array(x[first[i:j]]), pa.ListArray.from_arrays(pa.array(ends), pa.array(member[_spread(begin[:-1], keep)])), pa.array(offered[i:j]), pa.array(different)]
            yield pa.RecordBatch.from_arrays(arrays[: len(names)], names=names)

    names = ["x", "ys", "offered", "different"] if counted else ["x", "ys"]
    dealt = offers.mapInArrow(deal, "stripe int, x binary, uses binary, lens binary, y binary").repartitionById(stripes, F.col("stripe"))
    return dealt.mapInArrow(gather, "x bigint, ys array<bigint>" + ", offered bigint, different bigint" * counted)


def _spread(start: np.ndarray, lens: np.ndarray) -> np.ndarray:
    """The places of lists that begin at start, one list after the other."""
    return np.repeat(start - (np.cumsum(lens) - lens), lens) + np.arange(int(lens.sum()))


def _different(x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The set of the pairs, in order; sorted as one number each, if there is room for that."""
    if len(x) and (room := int(y.max()) - (low := int(y.min())) + 1) * (int(x.max()) + 1) < 2**63 and x.min() >= 0:
        key = np.sort(x * room + (y - low))
        key = key[np.append(True, key[1:] != key[:-1])]
        x = key // room
        return x, key - x * room + low
    order = np.lexsort((y, x))
    x, y = x[order], y[order]
    new = np.ones(len(x), bool)
    new[1:] = (x[1:] != x[:-1]) | (y[1:] != y[:-1])
    return x[new], y[new]


def _smallest(x: np.ndarray, y: np.ndarray, t: int) -> tuple[np.ndarray, np.ndarray]:
    x, y = _different(x, y)
    keep = np.arange(len(x)) - np.searchsorted(x, x) < t
    return x[keep], y[keep]


def _same(a: DataFrame, b: DataFrame) -> bool:
    """Are two sets equal? Their sums of hashes tell most that are not, without a shuffle."""
    marks = [df.agg(F.count("*"), F.sum(F.xxhash64(*df.columns).cast("decimal(20,0)"))).first() for df in (a, b)]
    return marks[0] == marks[1] and a.join(b, a.columns, "left_anti").isEmpty()


def undirected(edges: DataFrame) -> DataFrame:
    return edges.unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).distinct()


def k_hop_neighbours(edges: DataFrame, k: int, lo: int, hi: int | None = None, how: str = "canonical", mode: str = "exact", directed: bool = True, return_witnesses: bool = False) -> DataFrame:
    """Nodes (column node) with lo to hi k-hop neighbours; mode within: neighbours in 1 to k hops.

    return_witnesses adds one row per kept neighbour (column witness): all of them below the cap, else cap many.
    """
    if k < 1 or lo < 1:
        raise ValueError("k and lo start at 1")
    level = levels(edges if directed else undirected(edges), k, witness_bound(lo, hi), how, mode == "within")
    keys = bounded_count(level, ["x"], lo, hi, ["y"], distinct=False)
    if return_witnesses:
        return level.join(keys, "x", "left_semi").select(F.col("x").alias("node"), F.col("y").alias("witness"))
    return keys.select(F.col("x").alias("node"))


def forward_levels(edges: DataFrame, k: int, t: int) -> DataFrame:
    """The wrong direction, for tests only: pruned sets are extended forwards, which loses answers."""
    level = prune(named(edges, "x", "y"), ["x"], t, ["y"])
    for _ in range(2, k + 1):
        level = prune(level.join(named(edges, "y", "to"), "y").select("x", F.col("to").alias("y")), ["x"], t, ["y"])
    return level
