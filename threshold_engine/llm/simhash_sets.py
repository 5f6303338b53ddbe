"""SimHash near-dedup at a Jaccard similarity: the form of the operator for sets of word shingles.

At a similarity of 0.8 two fingerprints of 64 bits differ in about 10 bits, and a ring of exact segments indexes limits
of a few bits only. So candidates come from bands here (ROWS minima of seeded hashes over the set, BANDS times), and the
ring does the pruning: fingerprints of 256 bits lie on a ring of four segments, and a pair goes on only if some segment
starts a chain whose cumulative differences stay within budgets in proportion to WIDE_LIMIT. What is left is compared
exactly, by the sets themselves.

A pair of similarity 0.8 shares no band with a chance of (1 - 0.8^ROWS)^BANDS, 6 in 10^6, and less above; that its wide
fingerprints differ in more than WIDE_LIMIT bits is five standard deviations away. Sets under SMALL_SET, whose bits are
coarse, are not pruned.

Edge cases: a text of fewer words than a shingle has one shingle, all its words; null and wordless texts have the
empty set and are one group; of a component the row with the least id stays, rows without an id last, and of rows with
equal ids the one with the least text hash; repeated rows are one document; an empty table gives an empty result; extra
columns pass through, whatever they are called.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import Scratch, components, map_rows, skew_lookup
from .sparse_suffix import gram_hashes, mix, word_hashes

SHINGLE, LEAST, BANDS, ROWS = 5, 0.8, 40, 6
SEGMENTS, WIDE_LIMIT, SMALL_SET = 4, 70, 40
#: Ids and hashes of the documents whose sets are compared are broadcast up to so many rows (of 24 bytes); beyond, that join shuffles.
MOST_BROADCAST = 500_000
#: Members of a bucket from which on it is compared in blocks, and of a block.
MOST_PAIRED, BLOCK = 32, 256
_CHUNK = 2048
_FACTORS, _MASKS = np.random.default_rng(42).integers(0, 1 << 64, (2, BANDS * ROWS, 1), dtype=np.uint64)
_FACTORS |= np.uint64(1)
_WIDE = [f"w{i}" for i in range(SEGMENTS)]


def shingle_set(text: bytes | None, shingle: int, memory: dict[bytes, int]) -> np.ndarray:
    """Sorted hashes of the distinct lower-cased (A-Z) shingles; words are split at ASCII white space."""
    h = word_hashes((text or b"").lower().split(), memory)
    return np.unique(gram_hashes(h, min(shingle, len(h)))) if len(h) else h


def node_of(s: np.ndarray) -> int:
    """Signed hash of a set: its name."""
    return int(np.uint64(xxhash.xxh64_intdigest(s.tobytes())).view(np.int64)) if len(s) else 0


def band_keys(s: np.ndarray) -> np.ndarray:
    if not len(s):
        return np.empty(0, dtype=np.int64)
    least = np.min([((s[i : i + _CHUNK] ^ _MASKS) * _FACTORS).min(1) for i in range(0, len(s), _CHUNK)], axis=0)
    tied = np.c_[np.arange(BANDS, dtype=np.uint64), least.reshape(BANDS, ROWS)]
    return np.array([xxhash.xxh64_intdigest(x.tobytes()) for x in tied], dtype=np.uint64).view(np.int64)


def wide_fingerprint(s: np.ndarray) -> np.ndarray:
    """SEGMENTS longs: a bit is 1 if it is set in over half of the hashes."""
    votes = np.zeros(64 * SEGMENTS, dtype=np.int64)
    for i in range(0, len(s), _CHUNK):
        part = s[i : i + _CHUNK]
        h = np.stack([mix(mix(part ^ _MASKS[k]) * _FACTORS[k]) for k in range(SEGMENTS)], 1)
        votes += np.unpackbits(h.view(np.uint8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return np.packbits(votes * 2 > len(s), bitorder="little").view(np.int64)


def _texts(docs: DataFrame) -> DataFrame:
    return docs.select("doc_id", F.xxhash64("text").alias("text_hash"), F.col("text").cast("binary").alias("text"))


def profiles(docs: DataFrame, shingle: int) -> DataFrame:
    """(doc_id, text_hash, node, n, keys, w0..) for every row: the set's name, its size, its bands and its wide fingerprint."""

    def run(batches):
        memory: dict[bytes, int] = {}
        for b in batches:
            for at in range(0, len(b), 1024):
                part = b.iloc[at : at + 1024]
                rows = [(node_of(s), len(s), band_keys(s), *wide_fingerprint(s).tolist()) for t in part["text"] for s in [shingle_set(t, shingle, memory)]]
                yield pd.concat([part[["doc_id", "text_hash"]].reset_index(drop=True), pd.DataFrame(rows, columns=["node", "n", "keys", *_WIDE])], axis=1)

    return map_rows(_texts(docs), run, "doc_id long, text_hash long, node long, n int, keys array<long>, " + ", ".join(f"{w} long" for w in _WIDE))


def sets_of(texts: DataFrame, shingle: int) -> DataFrame:
    """(node, items) for every row of texts (node, text)."""

    def run(batches):
        memory: dict[bytes, int] = {}
        for b in batches:
            for at in range(0, len(b), 256):
                part = b.iloc[at : at + 256]
                yield pd.DataFrame({"node": part["node"].to_numpy(), "items": [shingle_set(t, shingle, memory).view(np.int64) for t in part["text"]]})

    return texts.select("node", "text").mapInPandas(run, "node long, items array<long>")


def ring_holds(x: str, y: str, limit: int = WIDE_LIMIT):
    """Some chain of segments of the columns x.w0.. and y.w0.. is within its budgets, link by link."""
    per = [F.bit_count(F.col(f"{x}.{w}").bitwiseXOR(F.col(f"{y}.{w}"))) for w in _WIDE]
    out = F.lit(False)
    for i in range(SEGMENTS):
        chain, total = F.lit(True), F.lit(0)
        for k in range(SEGMENTS):
            total = total + per[(i + k) % SEGMENTS]
            chain = chain & (total <= (k + 1) * limit // SEGMENTS)
        out = out | chain
    return out


def worth_it(x: str, y: str, least: float):
    """Sizes and rings allow a similarity of `least`."""
    nx, ny = F.col(f"{x}.n"), F.col(f"{y}.n")
    return (F.least(nx, ny) >= least * F.greatest(nx, ny) - 1e-6) & ((F.least(nx, ny) < SMALL_SET) | ring_holds(x, y))


def similar(scratch: Scratch, pairs: DataFrame, sets: DataFrame, least: float) -> DataFrame:
    """The pairs (x, y) of nodes whose sets have a similarity of `least` or more. y may stand in many pairs."""
    users = scratch.keep(pairs.groupBy(F.col("y").alias("node")).agg(F.count("*").alias("_n")).join(sets, "node").select(F.col("node").alias("y"), "_n", F.col("items").alias("iy")))
    ours = pairs.join(sets.select(F.col("node").alias("x"), F.col("items").alias("ix")), "x")
    both = skew_lookup(ours, users, ["y"], "_n", ["x"]).withColumn("c", F.size(F.array_intersect("ix", "iy")))
    return both.where(F.col("c") / (F.size("ix") + F.size("iy") - F.col("c")) >= least - 1e-12).select("x", "y")


def _merge(scratch: Scratch, labels: DataFrame, pairs: DataFrame) -> DataFrame:
    """labels (node, label) after further links (x, y) between nodes."""
    name = lambda c: labels.select(F.col("node").alias(c), F.col("label").alias(f"l{c}"))
    links = pairs.join(name("x"), "x", "left").join(name("y"), "y", "left").select(F.coalesce("lx", "x").alias("u"), F.coalesce("ly", "y").alias("v")).where("u <> v").distinct()
    merged = scratch.keep(components(scratch, links))
    all_ = labels.unionByName(merged.join(labels, "node", "left_anti"))
    return scratch.keep(all_.join(merged.select(F.col("node").alias("label"), F.col("label").alias("_to")), "label", "left").select("node", F.coalesce("_to", "label").alias("label")))


def link_nodes(scratch: Scratch, docs: DataFrame, nodes: DataFrame, shingle: int, least: float, most_broadcast: int = MOST_BROADCAST, most_paired: int = MOST_PAIRED) -> DataFrame:
    """(node, label) for the nodes (node, rank, n, keys, w0..) that have a partner: connected components.

    The head of a bucket is its most popular member, that whose buckets hold most members: of copies with edits of
    their own it is the one nearest to what they were made from. Each node is set against the head that it meets most
    often, then against its other heads unless it is linked to them by now. Buckets whose members still have several
    labels are compared in full: members outside the most frequent label against all members of other labels, in pairs
    that the ring lets through, or, from most_paired members on, in blocks of sets.
    """
    rows = nodes.select(F.explode("keys").alias("key"), "node")
    counts = scratch.keep(rows.groupBy("key").agg(F.count("*").alias("_n")).where("_n > 1"))
    member = scratch.keep(skew_lookup(rows, counts, ["key"], "_n", ["node"]))
    popular = scratch.keep(member.groupBy("node").agg(F.sum("_n").alias("p")))
    heads = scratch.keep(member.join(popular, "node").groupBy("key").agg(F.max(F.struct("p", "node")).alias("h"), F.count("*").alias("_n")).select("key", F.col("h.node").alias("head"), "_n"))
    slim = scratch.keep(nodes.select("node", "n", *_WIDE, "rank").join(popular, "node", "left_semi"))
    asked = slim.select("node", F.col("rank.doc_id").alias("_d"), F.col("rank.text_hash").alias("_h"))
    side = F.broadcast(asked) if asked.count() <= most_broadcast else asked
    texts = _texts(docs).alias("t").join(side.alias("a"), F.col("t.doc_id").eqNullSafe(F.col("a._d")) & (F.col("t.text_hash") == F.col("a._h")))
    sets = scratch.keep(sets_of(texts, shingle).dropDuplicates(["node"]))
    of = lambda c: F.struct("n", *_WIDE).alias(f"{c}_")
    side_of = lambda c: slim.select(F.col("node").alias(c), of(c))
    met = skew_lookup(member.drop("_n"), heads, ["key"], "_n", ["node"]).where("node <> head").groupBy(F.col("node").alias("x"), F.col("head").alias("y")).agg(F.count("*").alias("bands"))
    met = scratch.keep(met.join(side_of("x"), "x").join(side_of("y"), "y").where(worth_it("x_", "y_", least)).select("x", "y", "bands"))
    first = met.groupBy("x").agg(F.max_by("y", F.struct("bands", "y")).alias("y"))
    labels = scratch.keep(components(scratch, similar(scratch, first, sets, least).toDF("u", "v")))
    name = lambda c: labels.select(F.col("node").alias(c), F.col("label").alias(f"l{c}"))
    apart = met.join(first, ["x", "y"], "left_anti").join(name("x"), "x", "left").join(name("y"), "y", "left").where("coalesce(lx, x) <> coalesce(ly, y)").select("x", "y")
    labels = _merge(scratch, labels, similar(scratch, scratch.keep(apart), sets, least))
    labelled = scratch.keep(member.select("key", "node").join(labels, "node", "left").withColumn("label", F.coalesce("label", "node")))
    by_label = labelled.groupBy("key", "label").agg(F.count("*").alias("c"))
    mixed = scratch.keep(by_label.groupBy("key").agg(F.max_by("label", F.struct("c", "label")).alias("top"), F.count("*").alias("labels"), F.sum("c").alias("_n"), (F.sum("c") - F.max("c")).alias("others")).where("labels > 1"))
    there = scratch.keep(skew_lookup(labelled, mixed.select("key", "top", "_n", "others"), ["key"], "_n", ["node"]))
    large = in_blocks(there.where(F.col("_n") > most_paired), sets, least)
    little = there.where(F.col("_n") <= most_paired).join(slim.select("node", of("s")), "node")
    few = little.where("label <> top").select("key", F.col("node").alias("x"), F.col("label").alias("lx"), F.col("s_").alias("x_"))
    rest = few.join(little.select("key", F.col("node").alias("y"), F.col("label").alias("ly"), F.col("s_").alias("y_")), (few["key"] == little["key"]) & (F.col("lx") != F.col("ly")) & worth_it("x_", "y_", least))
    rest = rest.select(F.least("x", "y").alias("x"), F.greatest("x", "y").alias("y")).distinct()
    return _merge(scratch, labels, similar(scratch, scratch.keep(rest), sets, least).unionByName(large))


def in_blocks(members: DataFrame, sets: DataFrame, least: float) -> DataFrame:
    """Links (x, y) between members (key, node, label, top, _n, others) of large buckets: every pair of labels that is similar gets joined.

    The members of a bucket, and again those outside its most frequent label, are dealt into blocks of BLOCK members on
    average. A block of the latter against one of all members is a group: the sets travel, not the pairs, and a group
    gives fewer links than it has members.
    """
    count = lambda n: F.ceil(F.col(n) / BLOCK).cast("int")
    part = lambda n, salt: F.pmod(F.xxhash64("node", "key", F.lit(salt)), count(n).cast("long")).cast("int")
    every = lambda n: F.explode(F.sequence(F.lit(0), count(n) - 1))
    few = members.where("label <> top").select("key", "node", "label", part("others", 1).alias("fb"), every("_n").alias("b"), F.lit(True).alias("asks"))
    rows = few.unionByName(members.select("key", "node", "label", every("others").alias("fb"), part("_n", 2).alias("b"), F.lit(False).alias("asks"))).join(sets, "node")

    def links(group: pd.DataFrame) -> pd.DataFrame:
        asks, items = group["asks"].to_numpy().astype(bool), group["items"].tolist()
        ours, theirs = np.flatnonzero(asks), np.flatnonzero(~asks)
        size = np.array([len(x) for x in items])
        row = np.repeat(np.arange(len(items)), size)
        _, token, times = np.unique(np.concatenate([*items, np.empty(0, np.int64)]), return_inverse=True, return_counts=True)
        often = np.flatnonzero(times > 1)
        place = np.full(len(times), -1)
        place[often] = np.arange(len(often))
        col = place[token]
        row, col = row[col >= 0], col[col >= 0]
        order = np.argsort(col, kind="stable")
        row, col = row[order], col[order]
        both = np.zeros((len(ours), len(theirs)), dtype=np.float32)
        for at in range(0, len(often), 4096):
            here = slice(*np.searchsorted(col, [at, at + 4096]))
            held = np.zeros((len(items), 4096), dtype=np.float32)
            held[row[here], col[here] - at] = 1
            both += held[ours] @ held[theirs].T
        alike = both >= least * (size[ours][:, None] + size[theirs][None, :] - both) - 1e-6
        label, node = group["label"].to_numpy(), group["node"].to_numpy()
        root = {x: x for x in label.tolist()}

        def find(x):
            while root[x] != x:
                root[x] = x = root[root[x]]
            return x

        out = []
        for i, j in zip(*np.nonzero(alike & (label[ours][:, None] != label[theirs][None, :]))):
            u, v = find(int(label[ours[i]])), find(int(label[theirs[j]]))
            if u != v:
                root[u] = v
                out.append((node[ours[i]], node[theirs[j]]))
        return pd.DataFrame(out, columns=["x", "y"], dtype="int64")

    return rows.groupBy("key", "fb", "b").applyInPandas(links, "x long, y long")


def keep_one(docs: DataFrame, shingle: int = SHINGLE, least: float = LEAST, **limits) -> DataFrame:
    """docs with one row of each component. limits are those of link_nodes, which change plans only."""
    scratch = Scratch(docs.sparkSession)
    rows = scratch.keep(profiles(docs, shingle))
    rank = F.struct(F.col("doc_id").isNull().alias("last"), "doc_id", "text_hash")
    nodes = scratch.keep(rows.groupBy("node").agg(F.min(rank).alias("rank"), F.first("n").alias("n"), F.first("keys").alias("keys"), *[F.first(w).alias(w) for w in _WIDE]))
    labels = link_nodes(scratch, docs, nodes, shingle, least, **limits)
    own = nodes.select("node", "rank").join(labels, "node", "left").withColumn("label", F.coalesce("label", "node"))
    stay = scratch.keep(own.groupBy("label").agg(F.min("rank").alias("r")).select("r.doc_id", "r.text_hash"))
    out = rows_of(docs, stay)
    twice = rows.groupBy("doc_id", "text_hash").count().where("count > 1").join(stay.select(F.col("doc_id").alias("_d"), F.col("text_hash").alias("_h")), F.col("doc_id").eqNullSafe(F.col("_d")) & (F.col("text_hash") == F.col("_h")), "left_semi")
    if not twice.isEmpty():
        out = one_each(out)
    scratch.drop_others(stay)
    return out


def rows_of(docs: DataFrame, stay: DataFrame) -> DataFrame:
    """The rows of docs whose id and text hash are in stay (doc_id, text_hash)."""
    s = stay.select(F.col("doc_id").alias("_d"), F.col("text_hash").alias("_h"))
    return docs.join(s, docs["doc_id"].eqNullSafe(s["_d"]) & (F.xxhash64(docs["text"]) == s["_h"]), "left_semi")


def one_each(docs: DataFrame) -> DataFrame:
    """One row of each id and text."""
    return docs.dropDuplicates(["doc_id", "text"])
