"""SimHash near-duplicates with a pigeonring index.

A fingerprint is cut into SEGMENTS segments on a ring. If two fingerprints differ in at most `limit` bits, some
segment starts a chain whose first l segments differ in at most floor(l * limit / SEGMENTS) bits, for every l. The
first two links of that chain form the join key (the first equal, the second equal or one bit apart), the third
prunes what the key lets through, and the last link is the full Hamming check.

`keep_one` keeps one row of each component, either of fingerprints within `limit` bits or, given a similarity, of sets of
shingles (simhash_sets: there the ring prunes, for the limits that such a similarity needs are too wide to be indexed).

Edge cases: a null or wordless text has fingerprint 0 and is linked like any other; a null doc_id keeps its row,
never names a component unless all of its component's ids are null (then component_id is null); rows with one id and
several texts are judged each by its text; repeated rows are returned as often as they come, and `keep_one` keeps one of
them; an empty table gives an empty result; further columns are ignored, and passed through by `keep_one`.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import simhash_sets
from .shared import Scratch, components, map_rows, skew_lookup, skew_pairs

BITS, SEGMENTS, SEED = 64, 4, 42
WIDTH = BITS // SEGMENTS


def fingerprint(text: bytes | None, shingle: int = 3) -> int:
    """SimHash of lower-cased (A-Z) word shingles; words are split at ASCII white space."""
    words = (text or b"").lower().split()
    if not words:
        return 0
    n = len(words)
    if n <= shingle:
        parts = [b" ".join(words)]
    else:
        parts = map(b" ".join, zip(*(words[i : n - shingle + 1 + i] for i in range(shingle))))
    digest = xxhash.xxh64_intdigest
    h = np.array([digest(p, SEED) for p in parts], dtype=np.uint64)
    votes = np.zeros(BITS, dtype=np.int64)
    for i in range(0, len(h), 65536):
        votes += np.unpackbits(h[i : i + 65536].view(np.uint8), bitorder="little").reshape(-1, BITS).sum(0, dtype=np.uint32)
    return int(np.packbits(votes * 2 > len(h), bitorder="little").view(np.int64)[0])


def fingerprints(docs: DataFrame, shingle: int = 3) -> DataFrame:
    """(doc_id, text_hash, fp) for every row."""

    def run(batches):
        for b in batches:
            yield pd.DataFrame({"doc_id": b["doc_id"], "text_hash": b["text_hash"], "fp": pd.Series([fingerprint(t, shingle) for t in b["text"]], dtype="int64")})

    return map_rows(docs.select("doc_id", F.xxhash64("text").alias("text_hash"), F.col("text").cast("binary").alias("text")), run, "doc_id long, text_hash long, fp long")


def _segment(fp, i: int):
    return F.shiftrightunsigned(fp, WIDTH * (i % SEGMENTS)).bitwiseAND(F.lit((1 << WIDTH) - 1))


def _heads(start: int, head, seconds):
    return F.transform(seconds, lambda s: F.struct(F.lit(start).alias("start"), head.bitwiseOR(s).alias("key")))


def ring_keys(fps: DataFrame) -> DataFrame:
    """(start, key, fp): each fingerprint under its own chain heads, and under those that a 0 bit set to 1 in the second link gives."""
    fp = F.col("fp")
    heads = []
    for i in range(SEGMENTS):
        head, nxt = F.shiftleft(_segment(fp, i), WIDTH), _segment(fp, i + 1)
        flips = F.filter(F.array(*[F.when(nxt.bitwiseAND(F.lit(1 << b)) == 0, nxt.bitwiseOR(F.lit(1 << b))) for b in range(WIDTH)]), lambda x: x.isNotNull())
        heads.append(_heads(i, head, F.concat(F.array(nxt), flips)))
    return fps.select("fp", F.explode_outer(F.concat(*heads)).alias("k")).select("k.start", "k.key", "fp")


def _differs(x: str, y: str):
    return F.bit_count(F.col(x).bitwiseXOR(F.col(y)))


def _chain_holds(x: str, y: str, limit: int):
    """The chain of three segments from `start` is within its budget."""
    both = F.col(x).bitwiseXOR(F.col(y))
    per = [F.bit_count(_segment(both, i)) for i in range(SEGMENTS)]
    budget = (3 * limit) // SEGMENTS
    out = F.lit(False)
    for i in range(SEGMENTS):
        out = F.when(F.col("start") == i, per[i] + per[(i + 1) % SEGMENTS] + per[(i + 2) % SEGMENTS] <= budget).otherwise(out)
    return out


def link_fingerprints(scratch: Scratch, fps: DataFrame, limit: int = 3) -> DataFrame:
    """(node, label) for the distinct fingerprints that have a partner within `limit` bits: connected components.

    Members of a ring bucket are first linked to the bucket's least member, which folds dense groups in time
    proportional to their size. What is then still apart is compared exactly: in each bucket, members outside its
    most frequent label against all members of other labels.
    """
    if limit // SEGMENTS != 0 or (2 * limit) // SEGMENTS > 1:
        raise ValueError(f"the ring of {SEGMENTS} segments indexes limits up to {SEGMENTS - 1} bits")
    rows = ring_keys(fps)
    on = ["start", "key"]
    buckets = scratch.keep(rows.groupBy(on).agg(F.count("*").alias("_n"), F.min("fp").alias("head")).where("_n > 1"))
    member = scratch.keep(skew_lookup(rows, buckets, on, "_n", ["fp"]))
    near = lambda x, y: _chain_holds(x, y, limit) & (_differs(x, y) <= limit)
    first = member.where((F.col("fp") != F.col("head")) & near("fp", "head")).select(F.col("fp").alias("u"), F.col("head").alias("v"))
    folded = scratch.keep(components(scratch, first))
    labelled = scratch.keep(member.select(*on, "_n", "fp").join(folded.withColumnRenamed("node", "fp"), "fp", "left").withColumn("label", F.coalesce("label", "fp")))
    by_label = labelled.groupBy(*on, "label").agg(F.count("*").alias("c"), F.first("_n").alias("_n"))
    mixed = scratch.keep(by_label.groupBy(on).agg(F.max_by("label", F.struct("c", "label")).alias("top"), F.count("*").alias("labels"), F.sum("c").alias("_n")).where("labels > 1"))
    there = scratch.keep(skew_lookup(labelled.drop("_n"), mixed, on, "_n", ["fp"]))
    few = there.where("label <> top").select(*on, F.col("fp").alias("x"), F.col("label").alias("lx"))
    rest = skew_pairs(few, there.select(*on, F.col("fp").alias("y"), F.col("label").alias("ly")), mixed, on, "_n", ["y"]).where((F.col("lx") != F.col("ly")) & near("x", "y"))
    second = rest.select(F.col("lx").alias("u"), F.col("ly").alias("v")).distinct()
    merged = scratch.keep(components(scratch, second))
    out = folded.unionByName(merged.join(folded, merged["node"] == folded["node"], "left_anti").select("node", "label"))
    return out.join(merged.select(F.col("node").alias("label"), F.col("label").alias("_to")), "label", "left").select("node", F.coalesce("_to", "label").alias("label"))


def near_duplicates(docs: DataFrame, limit: int = 3, shingle: int = 3) -> DataFrame:
    """(doc_id, text_hash, fp, component_id) for every row of docs (doc_id, text)."""
    scratch = Scratch(docs.sparkSession)
    rows = scratch.keep(fingerprints(docs, shingle))
    fps = scratch.keep(rows.groupBy("fp").agg(F.min("doc_id").alias("least"), F.count("*").alias("n")))
    labels = scratch.keep(link_fingerprints(scratch, fps, limit))
    own = scratch.keep(fps.join(labels.withColumnRenamed("node", "fp"), "fp", "left").withColumn("label", F.coalesce("label", "fp")))
    least = scratch.keep(own.groupBy("label").agg(F.min("least").alias("component_id"), F.count("*").alias("_n")))
    named = scratch.keep(skew_lookup(own, least, ["label"], "_n", ["fp"]).select("fp", "n", "component_id", "label"))
    scratch.drop_others(rows, named)
    return skew_lookup(rows, named, ["fp"], "n", ["doc_id", "text_hash"]).select("doc_id", "text_hash", "fp", "component_id", "label")


def keep_one(docs: DataFrame, limit: int = 3, shingle: int = 3, similarity: float | None = None) -> DataFrame:
    """docs with one row of each component: that of its least (doc_id, text hash), rows without an id last."""
    if similarity is not None:
        return simhash_sets.keep_one(docs, shingle, similarity)
    scratch = Scratch(docs.sparkSession)
    found = scratch.keep(near_duplicates(docs, limit, shingle))
    ranked = F.struct(F.col("doc_id").isNull().alias("last"), "doc_id", "text_hash")
    stay = scratch.keep(found.groupBy("label").agg(F.min(ranked).alias("r")).select("r.doc_id", "r.text_hash"))
    out = simhash_sets.rows_of(docs, stay)
    return out if found.groupBy("doc_id", "text_hash").count().where("count > 1").isEmpty() else simhash_sets.one_each(out)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return near_duplicates(docs).select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")
