"""Walks of all sources without moving a pair: sources come in stripes, each with the part of the graph that it reaches.

Pairs of k hops can be a thousand times as many as edges. Here they arise and are counted in the task that returns them, a
few sources at a time; only adjacency lists travel, packed, once to each stripe that reaches them in k - 1 hops. Nothing is pruned.

Pairs come out target by target, with some hundred sources below each: columnar files then hold a target as one run, and the
sources as codes that repeat. In the order of the sources nearly all targets of a page differ, and each takes its eight bytes.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..io.ship import ship_package
from ..io.packed import pack, unpack
from ..io.sinks import cut_in_parts, cut_lineage, discard

#: Walks that are looked at together in a task, unless a single source has more.
AT_ONCE = 250_000
#: Sources whose pairs are put in order together, and the cells (sources by targets) or pairs that are held for it.
SOURCES_TOGETHER, CELLS = 256, 6_000_000
#: Sources whose last hop is looked at together: it goes over all edges that they reach, if walks from one are this part of these edges or more.
GROUP, DENSE = 2048, 1 / 8


class Local:
    """A graph in numpy: targets are numbered, and lists of targets lie one after the other."""

    def __init__(self, nodes: np.ndarray, lens: np.ndarray, flats: list[np.ndarray]):
        self.names, self.index = _numbered(flats)
        n, starts = len(self.names), np.cumsum(lens) - lens
        nodes, first = np.unique(nodes, return_index=True)
        self.starts, self.first = starts, first
        self.nodes, self.own_start, self.own_len = nodes, starts[first], lens[first]
        self.at = np.minimum(np.searchsorted(nodes, self.names), max(len(nodes) - 1, 0))
        self.there = nodes[self.at] == self.names if len(nodes) else np.zeros(n, bool)
        self.start, self.len = np.where(self.there, self.own_start[self.at], 0), np.where(self.there, self.own_len[self.at], 0)

    def spread(self, start: np.ndarray, length: np.ndarray) -> np.ndarray:
        """The targets of lists, one after the other."""
        total = int(length.sum())
        return self.index[np.repeat(start - (np.cumsum(length) - length), length) + np.arange(total)]

    def walks(self, rows: np.ndarray, k: int, cap: int | None, counts: bool) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray | None]]:
        """For each hop from 1 to k (row, target, walks), by row and target; rows are sources by their place in rows."""
        n, length = len(self.names), self.own_len[rows]
        row, target, c = np.repeat(np.arange(len(rows)), length), self.spread(self.own_start[rows], length), None
        for hop in range(1, k + 1):
            if hop > 1:
                length = self.len[target]
                key = np.repeat(row * n, length) + self.spread(self.start[target], length)
                weight = np.repeat(c, length) if counts and c is not None else None
                cells = len(rows) * n
                if cells <= 16 * len(key) + 1000:
                    if counts:
                        all_c = np.bincount(key, weight, cells)
                        key = np.flatnonzero(all_c)
                        c = all_c[key]
                    else:
                        mark = np.zeros(cells, bool)
                        mark[key] = True
                        key = np.flatnonzero(mark)
                elif counts:
                    key, where = np.unique(key, return_inverse=True)
                    c = np.bincount(where, weight, len(key))
                else:
                    key.sort()
                    key = key[np.append(True, key[1:] != key[:-1])[: len(key)]]
                if counts:
                    if cap is not None:
                        c = np.minimum(c, cap)
                    elif len(c) and c.max() >= 2**53:
                        raise OverflowError("more walks between two nodes than can be counted exactly")
                row, target = np.divmod(key, n) if n else (key, key)
            yield row, target, np.ones(len(row)) if counts and c is None else c

    def sizes(self, rows: np.ndarray, k: int) -> Iterator[np.ndarray]:
        """For each hop from 1 to k the number of different targets of each row. Those of the last hop are marked or sorted a row at a time."""
        if k == 1:
            yield self.own_len[rows]
            return
        for row, target, _ in self.walks(rows, k - 1, None, False):
            yield np.bincount(row, minlength=len(rows))
        length = self.len[target]
        ends = np.cumsum(np.bincount(row, length, len(rows))).astype("i8")
        to = self.spread(self.start[target], length)
        mark, out = np.zeros(len(self.names), bool), np.zeros(len(rows), "i8")
        for i, (a, b) in enumerate(zip([0, *ends[:-1]], ends)):
            mine = to[a:b]
            if len(mark) <= 20 * len(mine):
                mine = mine.astype("i8")
                mark[mine] = True
                out[i] = np.count_nonzero(mark)
                mark[mine] = False
            elif len(mine):
                mine.sort()
                out[i] = 1 + np.count_nonzero(mine[1:] != mine[:-1])
        yield out

    def sums(self, weight: np.ndarray) -> np.ndarray:
        """The sum of the weights of the targets of each list, some lists at a time, in the order in which they lie."""
        out, ends = np.zeros(len(self.starts)), np.append(self.starts[1:], len(self.index))
        cuts = np.flatnonzero(np.diff(self.starts // 1_000_000)) + 1
        for i, j in zip([0, *cuts], [*cuts, len(out)]):
            if i < j:
                out[i:j] = np.add.reduceat(weight[self.index[self.starts[i] : ends[j - 1]]], self.starts[i:j] - self.starts[i])
        return np.minimum(out, len(self.index))[self.first]

    def expected(self, rows: np.ndarray, k: int) -> np.ndarray:
        """Walks of k hops from each row, more than there are edges not told apart."""
        reach = np.ones(len(self.names))
        for _ in range(k - 1):
            reach = np.where(self.there, self.sums(reach)[self.at], 0)
        return self.sums(reach)[rows]

    def batches(self, sources: np.ndarray, k: int, at_once: int) -> Iterator[np.ndarray]:
        """The places of the sources among the nodes, in parts of about so many walks in the last hop."""
        rows = np.searchsorted(self.nodes, sources)
        part = np.cumsum(self.expected(rows, k)) // at_once
        yield from np.split(rows, np.flatnonzero(np.diff(part)) + 1) if len(rows) else []

    def ends(self, sources: np.ndarray, k: int, cap: int | None, classes: Callable, at_once: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """(x, y, walks) of k hops from all sources, each pair once. classes: masks of numbers of walks; a part has the pairs of one of them, by target."""
        all_rows = np.searchsorted(self.nodes, sources)
        for at in range(0, len(all_rows), GROUP):
            rows = all_rows[at : at + GROUP]
            last = self.before_last(rows, k, self.expected(rows, k).mean() / DENSE) if k > 1 else None
            if last is not None:
                yield from self._dense_ends(rows, last, k, cap, classes, at_once)
                continue
            held, n, pairs = [], 0, 0
            for some in self.batches(self.nodes[rows], k, at_once):
                for row, target, c in self.walks(some, k, cap, True):
                    pass
                if held and (n + len(some) > SOURCES_TOGETHER or pairs + len(row) > CELLS):
                    yield from self._by_target(held, n, classes)
                    held, n, pairs = [], 0, 0
                held.append((some, row + n, target, c))
                n, pairs = n + len(some), pairs + len(row)
            if held:
                yield from self._by_target(held, n, classes)

    def before_last(self, rows: np.ndarray, k: int, most: float) -> np.ndarray | None:
        """The nodes with lists that walks of k - 1 hops end at, unless a hop goes over more edges than most."""
        length, start = self.own_len[rows], self.own_start[rows]
        for _ in range(k - 1):
            if length.sum() > max(most, GROUP * 64):
                return None
            there = np.zeros(len(self.names), bool)
            for a, b in zip(np.array_split(start, 1 + len(start) // 50_000), np.array_split(length, 1 + len(start) // 50_000)):
                there[self.spread(a, b)] = True
            at = np.flatnonzero(there & self.there)
            start, length = self.start[at], self.len[at]
        return at if 0 < length.sum() <= most else None

    def _by_target(self, held: list, n: int, classes: Callable) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        some, row, target, c = map(np.concatenate, zip(*held))
        x = self.nodes[some]
        if n * len(self.names) <= min(8 * len(row), CELLS):
            cells = np.zeros((len(self.names), n), np.min_scalar_type(int(c.max())))
            cells[target, row] = c
            yield from _cells(cells, x, self.names, classes)
            return
        order = np.argsort(target * n + row)
        row, target, c = row[order], target[order], c[order]
        for mine in classes(c):
            yield x[row[mine]], self.names[target[mine]], c[mine]

    def _dense_ends(self, rows: np.ndarray, last: np.ndarray, k: int, cap: int | None, classes: Callable, at_once: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """The last hop as sums of lines, each with the walks of all sources of a batch to one node; small whole numbers where the cap keeps them so."""
        place = np.full(len(self.names), -1, "i4")
        place[last] = np.arange(len(last))
        source, target = np.repeat(np.arange(len(last), dtype="i4"), self.len[last]), self.spread(self.start[last], self.len[last])
        order = np.argsort(target, kind="stable")
        source, target = source[order], target[order]
        first = np.flatnonzero(np.append(True, target[1:] != target[:-1]))
        degree = np.diff(np.append(first, len(target)))
        by = np.argsort(-degree, kind="stable")
        names, first, degree = self.names[target[first[by]]], first[by], degree[by]
        most = int(degree[0])
        least = np.searchsorted(-degree, -np.arange(most), "left")  # so many targets have a j-th edge
        steps = int(np.count_nonzero(least >= 32))
        layers = [source[first[: least[j]] + j] for j in range(steps)]
        hubs = int(least[steps]) if steps < most else 0
        kind = "f8" if cap is None or cap * most >= 2**32 else "u2" if cap * most < 2**16 else "u4"
        together = max(8, min(64, CELLS // max(len(last), len(names))))
        walks = self.expected(rows, k - 1)
        for at in range(0, len(rows), together):
            some = rows[at : at + together]
            before, after = np.zeros((len(last), len(some)), kind), np.zeros((len(names), len(some)), kind)
            cuts = np.flatnonzero(np.diff(np.cumsum(walks[at : at + together]) // at_once)) + 1
            for i, j in zip([0, *cuts], [*cuts, len(some)]):
                for row, end, c in self.walks(some[i:j], k - 1, cap, True):
                    pass
                goes_on = place[end] >= 0
                before[place[end[goes_on]], row[goes_on] + i] = c[goes_on]
            taken = np.empty((len(names), len(some)), kind)
            for layer in layers:
                np.take(before, layer, 0, taken[: len(layer)], "clip")
                after[: len(layer)] += taken[: len(layer)]
            for hub in range(hubs):
                for begin in range(steps, int(degree[hub]), 100_000):
                    end = min(begin + 100_000, int(degree[hub]))
                    after[hub] += before[source[first[hub] + begin : first[hub] + end]].sum(0, dtype=kind)
            if cap is not None:
                np.minimum(after, cap, after)
            elif after.max() >= 2**53:
                raise OverflowError("more walks between two nodes than can be counted exactly")
            yield from _cells(after, self.nodes[some], names, classes)


def _cells(c: np.ndarray, x: np.ndarray, y: np.ndarray, classes: Callable) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    for mine in classes(c):
        at = np.flatnonzero(mine)
        line = at // len(x)
        yield x[at - line * len(x)], y[line], c.ravel()[at]


def _numbered(flats: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """The different values of all arrays, in order, and the place of each value among them. Without a sort, where the values lie close."""
    total = sum(map(len, flats))
    low, high = (min(int(a.min()) for a in flats if len(a)), max(int(a.max()) for a in flats if len(a))) if total else (0, -1)
    if high - low >= 4 * total + 1000:
        names, index = np.unique(np.concatenate(flats), return_inverse=True)
        return names, index.astype("i4")
    there = np.zeros(high - low + 1, bool)
    for a in flats:
        there[a.astype("i8") - low] = True
    place, index, at = (np.cumsum(there) - 1).astype("i4"), np.empty(total, "i4"), 0
    for a in flats:
        index[at : at + len(a)] = place[a.astype("i8") - low]
        at += len(a)
    return np.flatnonzero(there) + low, index


def by_stripe(edges: DataFrame, k: int, schema: str, emit: Callable) -> DataFrame:
    """emit(graph, sources, at_once) gives arrays again and again, for about at_once walks at a time; edges are a set of bigint pairs, without nulls.

    The graph of a stripe, which is the part in k - 1 hops of its sources, has to fit a worker's memory. Where stripes reach so
    much that it is less to send the whole graph to each core, there is a stripe for each core, and that is sent.
    """
    spark = edges.sparkSession
    ship_package(spark)
    at_once = AT_ONCE
    stripes = int(spark.conf.get("spark.sql.shuffle.partitions"))
    lists = edges.groupBy("src").agg(F.collect_list("dst").alias("out"))
    lists = cut_lineage(lists.repartitionByRange(stripes, "src").select(F.col("src").alias("node"), "out", F.spark_partition_id().alias("stripe")), alone=True)
    home = lists.select("stripe", "node", F.lit(True).alias("home"))
    need = new = home.select("stripe", "node")
    cores, found = spark.sparkContext.defaultParallelism, []
    for _ in range(1, k):
        reached = new.join(lists.select("node", "out"), "node").select("stripe", F.explode("out").alias("node")).distinct()
        new = cut_in_parts([reached.join(need, ["stripe", "node"], "left_anti")])
        found.append(new)
        need = need.unionByName(new)
        if stripes > cores and need.count() > cores * lists.count():
            for df in found:
                discard(df)
            own = F.floor(F.col("stripe") * cores / stripes).cast("int")
            parts = lists.select(F.explode(F.sequence(F.lit(0), F.lit(cores - 1))).alias("to"), "node", own.alias("own"), "out").select(F.col("to").alias("stripe"), "node", (F.col("to") == F.col("own")).alias("home"), "out")
            stripes = cores
            break
    else:
        parts = need.join(home, ["stripe", "node"], "left").join(lists.select("node", "out"), "node").select("stripe", "node", "home", "out")

    def packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            stripe, out = b.column("stripe").to_numpy(zero_copy_only=False), b.column("out")
            rows = []
            for s in np.unique(stripe):
                of = pa.array(np.flatnonzero(stripe == s))
                mine = out.take(of)
                rows.append((int(s), *map(pack, (b.column("node").take(of).to_numpy(zero_copy_only=False), b.column("home").fill_null(False).take(of).to_numpy(zero_copy_only=False), np.diff(mine.offsets.to_numpy()), mine.flatten().to_numpy(zero_copy_only=False)))))
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, kind) for c, kind in zip(zip(*rows), (pa.int32(), *[pa.binary()] * 4))], names=["stripe", "node", "home", "lens", "flat"])

    def step(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        nodes, homes, lens, flats = [], [], [], []
        for b in batches:
            for to, c in ((nodes, "node"), (homes, "home"), (lens, "lens"), (flats, "flat")):
                to += [_small(unpack(v.as_buffer())) for v in b.column(c)]
        if not nodes:
            return
        node, is_home = np.concatenate(nodes).astype("i8"), np.concatenate(homes) > 0
        graph = Local(node, np.concatenate(lens).astype("i8"), flats)
        nodes = lens = flats = None
        names = [c.split()[0] for c in schema.split(", ")]
        for arrays in emit(graph, np.unique(node[is_home]), at_once):
            for i in range(0, len(arrays[0]), 100_000):
                yield pa.RecordBatch.from_arrays([a[i : i + 100_000] if isinstance(a, pa.Array) else pa.array(a[i : i + 100_000]) for a in arrays], names=names)

    return parts.mapInArrow(packed, "stripe int, node binary, home binary, lens binary, flat binary").repartitionById(stripes, F.col("stripe")).mapInArrow(step, schema)


def _small(a: np.ndarray) -> np.ndarray:
    return a.astype("i4") if len(a) and -(2**31) <= a.min() and a.max() < 2**31 else a


def walk_counts(edges: DataFrame, k: int, lo: int = 1, hi: int | None = None) -> DataFrame:
    """(x, y, walks): all pairs with lo to hi walks of k hops, and their number; with an upper bound that is exact too.

    Pairs with one walk come first in a part, then those with two, so that their numbers are runs too.
    """
    cap, fits = hi + 1 if hi is not None else None, _fits(lo, hi)

    def emit(graph, sources, at_once):
        for x, y, c in graph.ends(sources, k, cap, lambda c: [mine & fits(c) for mine in (c == 1, c == 2, c > 2)], at_once):
            yield from _lists(x, y, c.astype("i8"))

    return by_stripe(edges, k, "xs array<bigint>, y bigint, walks bigint", emit).select(F.explode("xs").alias("x"), "y", "walks")


def walk_pairs(edges: DataFrame, k: int, lo: int, hi: int | None = None) -> DataFrame:
    """(x, y): pairs with lo to hi walks of k hops. Numbers of walks are capped at every hop at the bound that decides."""
    cap, fits = lo if hi is None else hi + 1, _fits(lo, hi)

    def emit(graph, sources, at_once):
        for x, y, _ in graph.ends(sources, k, cap, lambda c: [fits(c)], at_once):
            yield from _lists(x, y)

    return by_stripe(edges, k, "xs array<bigint>, y bigint", emit).select(F.explode("xs").alias("x"), "y")


def _lists(x: np.ndarray, *rest: np.ndarray) -> Iterator[tuple]:
    """x as a list for each run of the others, which Spark spreads out again: a row of Arrow costs it more than a row of a list."""
    new = np.ones(len(x), bool)
    new[1:] = np.logical_or.reduce([c[1:] != c[:-1] for c in rest])
    first = np.flatnonzero(new)
    for i in range(0, len(first), 2_000):
        ends = np.append(first[i : i + 2_000], first[i + 2_000] if i + 2_000 < len(first) else len(x))
        yield pa.ListArray.from_arrays(pa.array((ends - ends[0]).astype("i4")), pa.array(x[ends[0] : ends[-1]])), *(c[ends[:-1]] for c in rest)


def _fits(lo: int, hi: int | None) -> Callable:
    return lambda c: (c >= max(lo, 1)) if hi is None else (c >= max(lo, 1)) & (c <= hi)


def pair_counts(edges: DataFrame, k: int) -> DataFrame:
    """(x, hop, n): for each hop from 1 to k the number of all the different targets of x, if there are any."""

    def emit(graph, sources, at_once):
        for rows in graph.batches(sources, k, at_once):
            for hop, n in enumerate(graph.sizes(rows, k), 1):
                some = np.flatnonzero(n)
                yield graph.nodes[rows][some], np.full(len(some), hop, "i4"), n[some].astype("i8")

    return by_stripe(edges, k, "x bigint, hop int, n bigint", emit)
