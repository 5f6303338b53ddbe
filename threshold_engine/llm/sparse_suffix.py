"""Suffix-array dedup over content-selected suffixes.

Only suffixes that begin at a minimiser (least hash of GRAM words among `spread` neighbouring positions) are kept.
Within a repeat of min_words words the first minimiser lies among its first `spread` words, so the suffixes there
agree on min_words - spread + 1 words at least, their core. The suffixes are sorted by a hash of their core, then document
and place, over all partitions; neighbours with equal cores are compared: the walk through the order sets each against the
first of its run, and, inside a document, against its predecessor there. What lies on one diagonal is joined, and each
piece is extended to the left and to the right word by word against the text it repeats; repeats of min_words words or
more whose words are the same (128-bit digests of both sides) remain.

The first of a run can share the core and too little around it while later ones share more. So where a piece is short and
three places or more hold its core, all of them are compared by whole windows of min_words words around it.

A word is what ASCII white space separates. Edge cases: texts of under min_words words have no repeat; a null text
or doc_id takes no part; rows repeated whole count as one document, and of rows that share only the id each span is
reported once; ties go to the least (doc_id, position); very long texts are read whole; empty tables give empty results;
extra columns are ignored.
"""

from __future__ import annotations

import re

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .shared import Scratch, map_rows, skew_lookup

GRAM = 8
_WORD = re.compile(r"[^\x20\x09-\x0D]+")
_P1, _P2 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(31))) * _P2
    return x ^ (x >> np.uint64(29))


def word_hashes(words: list[bytes], memory: dict[bytes, int]) -> np.ndarray:
    out = []
    for w in words:
        h = memory.get(w)
        if h is None:
            if len(memory) > 400_000:
                memory.clear()
            memory[w] = h = xxhash.xxh64_intdigest(w)
        out.append(h)
    return np.array(out, dtype=np.uint64)


def gram_hashes(h: np.ndarray, n: int) -> np.ndarray:
    """Hash of each run of n values, by doubling."""
    if len(h) < n:
        return h[:0]
    out, width = h, 1
    while width < n:
        step = min(width, n - width)
        out = mix(out[: len(out) - step] * _P1 + out[step:] + np.uint64(step))
        width += step
    return out


def minimisers(h: np.ndarray, spread: int) -> np.ndarray:
    """Positions whose gram is the least (leftmost) of some `spread` neighbouring grams."""
    g = gram_hashes(h, GRAM)
    if len(g) < spread:
        return np.empty(0, dtype=np.int64)
    windows = np.lib.stride_tricks.sliding_window_view(g, spread)
    return np.unique(windows.argmin(1) + np.arange(len(windows)))


def suffix_rows(docs: DataFrame, min_words: int, spread: int) -> DataFrame:
    """(key, doc_id, at, prev): the suffixes at minimisers by their first min_words - spread + 1 words.

    prev is where the document has the same key before, or -1.
    """
    prefix = min_words - spread + 1

    def run(batches):
        memory: dict[bytes, int] = {}
        for b in batches:
            keys, ids, ats, prevs = [], [], [], []
            for d, t in zip(b["doc_id"], b["text"]):
                if t is None or d is None:
                    continue
                h = word_hashes(t.split(), memory)
                g = gram_hashes(h, prefix)
                at = minimisers(h, spread)
                at = at[at < len(g)]
                key = g[at].view(np.int64)
                order = np.lexsort((at, key))
                again = np.flatnonzero(key[order][1:] == key[order][:-1])
                prev = np.full(len(at), -1, dtype=np.int32)
                prev[order[again + 1]] = at[order[again]]
                keys.append(key)
                prevs.append(prev)
                ats.append(at)
                ids.append(np.full(len(at), int(d), dtype=np.int64))
            if keys:
                yield pd.DataFrame({"key": np.concatenate(keys), "doc_id": np.concatenate(ids), "at": np.concatenate(ats).astype(np.int32), "prev": np.concatenate(prevs)})

    texts = docs.select(F.col("doc_id").cast("string").alias("doc_id"), F.col("text").cast("binary").alias("text"))
    return texts.mapInPandas(run, "key long, doc_id long, at int, prev int")


def equal_neighbours(scratch: Scratch, suffixes: DataFrame) -> DataFrame:
    """suffixes whose predecessor in the order has the same key, with the first of their run: (key, doc_id, at, prev, src_id, src_at).

    The order is cut into ranges of (key, doc_id, at), so a key that many suffixes share lies in several of them. The
    runs at the ends of a range are put together afterwards, by at most two rows a range.
    """
    names = ["key", "doc_id", "at", "prev", "src_id", "src_at"]

    def run(batches):
        carried = begun = None
        for b in batches:
            key, doc, at = (b[c].to_numpy() for c in names[:3])
            if not len(key):
                continue
            new = np.r_[carried is None or key[0] != carried[0], key[1:] != key[:-1]]
            head = np.maximum.accumulate(np.where(new, np.arange(len(key)), -1))
            here = head >= 0
            src, src_at = (np.where(here, x[head], 0 if here.all() else c) for x, c in ((doc, carried and carried[1]), (at, carried and carried[2])))
            begun = key[0] if begun is None else begun
            edge = key == begun
            carried = key[-1], src[-1], src_at[-1]
            out = pd.DataFrame({"key": key, "doc_id": doc, "at": at, "prev": b["prev"].to_numpy(), "src_id": src, "src_at": src_at.astype(np.int32), "kind": edge.astype(np.int32)})
            yield out[~new | edge]
        if carried is not None:
            k, d, at = carried
            yield pd.DataFrame({"key": [k], "doc_id": [d], "at": [at], "prev": [-1], "src_id": [d], "src_at": [at], "kind": [2]})

    order = ["key", "doc_id", "at"]
    walked = suffixes.repartitionByRange(*order).sortWithinPartitions(*order).mapInPandas(run, "key long, doc_id long, at int, prev int, src_id long, src_at int, kind int")
    found = scratch.keep(walked)
    ends = found.where("kind > 0").groupBy("key").agg(F.min(F.struct("src_id", "src_at")).alias("h"))
    # the first of a run over several ranges; nearly all keys lie in one
    put = found.where("kind < 2").join(F.broadcast(ends), "key", "left")
    first = F.when((F.col("kind") == 1) & F.col("h").isNotNull(), F.col("h")).otherwise(F.struct("src_id", "src_at"))
    return put.withColumn("f", first).select(*names[:4], F.col("f.src_id").alias("src_id"), F.col("f.src_at").alias("src_at")).where("doc_id <> src_id or at <> src_at")


def _diagonals(rows: DataFrame) -> DataFrame:
    """Repeats joined along diagonals: (doc_id, src_id, shift, start, end), in words."""
    on = ["doc_id", "src_id", "shift"]
    line = Window.partitionBy(*on).orderBy("at")
    gap = F.coalesce(F.col("at") > F.lag("end").over(line), F.lit(True)).cast("int")
    return rows.withColumn("_gap", gap).withColumn("_run", F.sum("_gap").over(line)).groupBy(*on, "_run").agg(F.min("at").alias("start"), F.max("end").alias("end")).drop("_run")


def _places(docs: DataFrame, wanted: DataFrame, min_words: int, reach: int) -> DataFrame:
    """What wanted (doc_id, spans, ats) asks of the texts, read once.

    For each span (start, end) in words: up to `reach` words before and after it, and the code points of every boundary
    in reach, and a digest of the span's words. For each suffix in ats: the digests of the windows of min_words words whose
    first minimiser it can be.
    """

    digest, names = xxhash.xxh3_128_digest, ["doc_id", "start", "end", "window", "digest", "left", "right", "starts", "ends"]

    def run(batches):
        for b in batches:
            rows: list[tuple] = []
            for d, t, spans, ats in zip(b["doc_id"], b["text"], b["spans"], b["ats"]):
                if len(rows) > 4000:
                    yield pd.DataFrame(rows, columns=names)
                    rows = []
                words = [(m.group(), m.start(), m.end()) for m in _WORD.finditer(t)]
                plain = [w for w, _, _ in words]
                told = lambda i, j: digest(" ".join(plain[i:j]).encode())
                for s in spans if spans is not None else ():
                    i, j = s["start"], s["end"]
                    if j > len(words):
                        continue  # of another row with this id
                    left, right = words[max(0, i - reach) : i], words[j : j + reach]
                    rows.append((d, i, j, False, told(i, j), [w for w, _, _ in left][::-1], [w for w, _, _ in right], [words[i][1], *(x[1] for x in left[::-1])], [words[j - 1][2], *(x[2] for x in right)]))
                for i in sorted({i for a in ats for i in range(max(0, a - reach + 1), min(a + 1, len(words) - min_words + 1))}) if ats is not None else ():
                    rows.append((d, i, i + min_words, True, told(i, i + min_words), None, None, [words[i][1]], [words[i + min_words - 1][2]]))
            yield pd.DataFrame(rows, columns=names)

    texts = docs.where("doc_id is not null and text is not null").select("doc_id", "text").join(wanted, "doc_id")
    return map_rows(texts, run, "doc_id long, start int, end int, window boolean, digest binary, left array<string>, right array<string>, starts array<long>, ends array<long>")


def _common(a: str, b: str):
    """Length of the common prefix of two arrays."""
    n = F.least(F.size(a), F.size(b))
    differ = F.filter(F.zip_with(F.slice(F.col(a), F.lit(1), n), F.slice(F.col(b), F.lit(1), n), lambda x, y: x != y), lambda x: F.lit(True))
    first = F.array_position(differ, F.lit(True))
    return F.when(first == 0, n).otherwise(first.cast("int") - 1)


def repeats(docs: DataFrame, min_words: int = 50, spread: int = 16) -> DataFrame:
    """One row per maximal repeat: doc_id, start, end (code points), n_words, kept_doc_id, kept_start, kept_end.

    The kept side is the earlier document, or the earlier place in the same document.
    """
    if spread + GRAM > min_words:
        raise ValueError("min_words must be at least spread + the minimiser's gram")
    scratch = Scratch(docs.sparkSession)
    core = min_words - spread + 1
    suffixes = scratch.keep(suffix_rows(docs, min_words, spread))
    hits = scratch.keep(equal_neighbours(scratch, suffixes).withColumn("end", F.col("at") + core))
    scratch.drop_others(hits)
    on = ["doc_id", "src_id", "shift"]
    cols = [*on, "at", "end", "key"]
    outside = hits.where("doc_id <> src_id").withColumn("shift", F.col("at") - F.col("src_at"))
    inside = hits.where("prev >= 0").withColumns({"src_id": F.col("doc_id"), "shift": F.col("at") - F.col("prev")})
    brief = F.col("end") - F.col("start") < min_words
    # a later place in a document is set against its predecessor there; against the first of its run only if that gives little
    little = _diagonals(inside.select(*cols)).where(brief).select("doc_id", F.col("shift").alias("own"), "start", F.col("end").alias("stop"))
    again = outside.where("prev >= 0").withColumn("own", F.col("at") - F.col("prev")).join(little, ["doc_id", "own"]).where("at >= start and end <= stop")
    rows = scratch.keep(outside.where("prev < 0").select(*cols).unionByName(again.select(*cols)).unionByName(inside.select(*cols)))
    runs = scratch.keep(_diagonals(rows))
    short = runs.where(brief)
    unsure = rows.alias("h").join(short.alias("s"), on).where("h.at >= s.start and h.end <= s.end").select("key").distinct()
    many = scratch.keep(hits.groupBy("key").agg(F.count("*").alias("_n")).where("_n > 1").join(unsure, "key"))
    held = scratch.keep(skew_lookup(hits, many, ["key"], "_n", ["doc_id", "at"]).select("doc_id", "at", "prev", "src_id", "src_at"))
    # what a long repeat inside its document covers needs no windows
    later = held.where("prev >= 0").withColumn("own", F.col("at") - F.col("prev")).join(little, ["doc_id", "own"]).where(f"at >= start and at + {core} <= stop")
    asked = held.where("prev < 0").select("doc_id", "at").unionByName(later.select("doc_id", "at")).unionByName(held.select(F.col("src_id").alias("doc_id"), F.col("src_at").alias("at")).distinct())
    asked = asked.groupBy("doc_id").agg(F.collect_set("at").alias("ats"))
    own, src = runs.select("doc_id", "start", "end"), runs.select(F.col("src_id").alias("doc_id"), (F.col("start") - F.col("shift")).alias("start"), (F.col("end") - F.col("shift")).alias("end"))
    wanted = own.unionByName(src).groupBy("doc_id").agg(F.collect_set(F.struct("start", "end")).alias("spans"))
    places = scratch.keep(_places(docs, wanted.join(asked, "doc_id", "full"), min_words, spread))
    edges = places.where("not window").drop("window").dropDuplicates(["doc_id", "start", "end", "digest"])
    named = lambda p: edges.select(*[F.col(c).alias(f"{p}{c}") for c in edges.columns])
    sides = wanted_count(runs)
    a = runs.withColumns({"s_start": F.col("start") - F.col("shift"), "s_end": F.col("end") - F.col("shift")})
    x = a.join(named("a_"), (F.col("doc_id") == F.col("a_doc_id")) & (F.col("start") == F.col("a_start")) & (F.col("end") == F.col("a_end")))
    users = scratch.keep(sides.join(named("b_"), (F.col("src_id") == F.col("b_doc_id")) & (F.col("s_start") == F.col("b_start")) & (F.col("s_end") == F.col("b_end"))).drop("b_doc_id", "b_start", "b_end"))
    y = skew_lookup(x, users, ["src_id", "s_start", "s_end"], "_n", ["doc_id", "start"]).where("a_digest = b_digest")
    out = y.withColumns({"l": _common("a_left", "b_left"), "r": _common("a_right", "b_right")}).withColumn("n_words", F.col("end") - F.col("start") + F.col("l") + F.col("r")).where(F.col("n_words") >= min_words)
    at = lambda c, i: F.get(F.col(c), F.col(i))
    found = out.select("doc_id", at("a_starts", "l").alias("start"), at("a_ends", "r").alias("end"), "n_words", F.col("src_id").alias("kept_doc_id"), at("b_starts", "l").alias("kept_start"), at("b_ends", "r").alias("kept_end"))
    more = _by_windows(scratch, places.where("window"))
    return found.unionByName(more).distinct()


def _by_windows(scratch: Scratch, windows: DataFrame) -> DataFrame:
    """Repeats from whole windows: for cores that the first of a run shares without sharing enough around them."""
    w = windows.select("doc_id", F.col("start").alias("at"), "end", "digest", F.col("starts")[0].alias("cs"), F.col("ends")[0].alias("ce"))
    groups = scratch.keep(w.groupBy("digest").agg(F.min(F.struct("doc_id", "at", "cs", "ce")).alias("first"), F.count("*").alias("_n")).where("_n > 1"))
    hit = skew_lookup(w, groups, ["digest"], "_n", ["doc_id", "at"]).where((F.col("doc_id") != F.col("first.doc_id")) | (F.col("at") != F.col("first.at")))
    on = ["doc_id", "src_id", "shift"]
    rows = hit.select("doc_id", F.col("first.doc_id").alias("src_id"), (F.col("at") - F.col("first.at")).alias("shift"), "at", "end", "cs", "ce", F.col("first.cs").alias("scs"), F.col("first.ce").alias("sce"))
    line = Window.partitionBy(*on).orderBy("at")
    gap = F.coalesce(F.col("at") > F.lag("end").over(line), F.lit(True)).cast("int")
    run = rows.withColumn("_gap", gap).withColumn("_run", F.sum("_gap").over(line)).groupBy(*on, "_run")
    least = run.agg(F.min("cs").alias("start"), F.max("ce").alias("end"), (F.max("end") - F.min("at")).alias("n_words"), F.min("scs").alias("kept_start"), F.max("sce").alias("kept_end"))
    return least.select("doc_id", "start", "end", "n_words", F.col("src_id").alias("kept_doc_id"), "kept_start", "kept_end")


def wanted_count(runs: DataFrame) -> DataFrame:
    """How many repeats refer to each kept place."""
    return runs.groupBy("src_id", (F.col("start") - F.col("shift")).alias("s_start"), (F.col("end") - F.col("shift")).alias("s_end")).agg(F.count("*").alias("_n"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeats(spark.read.parquet(f"{sf_dir}/documents.parquet"))
