"""Quality rules: word statistics of each document, and how many documents of a host share its lines.

Lines are normalised (lower case, white space to one space, digits to 0) and hashed. For each host the distinct
texts that hold a line are counted, so exact copies count once, and set against a limit that grows with the host;
beside that the distinct documents are counted, and set against a fixed number. A line over either limit is boilerplate
and is removed from every document but the earliest that has it; a document that loses too many of its words is rejected.

Edge cases: null text counts as empty; null source is a host of its own; lines without a word are never counted;
rows repeated whole get the same verdict and count once; an empty table gives an empty result; extra columns pass
through `clean` untouched. The earliest document is the one with the least (doc_id, text hash), null ids first.
"""

from __future__ import annotations

import re

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import Scratch, free_name, map_rows, skew_lookup

_WORD = re.compile(r"[^\x20\x09-\x0D]+")
_SYMBOL = re.compile(r"[#*$%&|<>]")
_DIGIT = re.compile(r"[0-9]")
MIN_WORDS, MAX_REPEAT_PERCENT = 50, 50
#: A line may stand in so many documents of a host, however large the host is.
MAX_DOCS = 1000


def repeated_words(words: list[str], window: int = 3) -> int:
    """Words inside windows that occur twice or more, first occurrences included."""
    n = len(words)
    if n <= window:
        return 0
    codes, _ = pd.factorize(np.array(words, dtype=object))
    key = codes.astype(np.int64)
    for i in range(1, window):
        _, key = np.unique(key[:-1] * n + codes[i:], return_inverse=True)
        key = key.astype(np.int64)
    again = np.bincount(key)[key] > 1
    hit = np.zeros(n + 1, dtype=np.int64)
    starts = np.flatnonzero(again)
    np.add.at(hit, starts, 1)
    np.add.at(hit, starts + window, -1)
    return int((np.cumsum(hit) > 0).sum())


def line_key(line: str) -> tuple[int, int]:
    """Signed digest of the normalised line, and its words; (0, 0) without a word."""
    words = line.split()
    if not words:
        return 0, 0
    h = xxhash.xxh64_intdigest(_DIGIT.sub("0", " ".join(words).lower()).encode(), 42)
    return h - (1 << 64) if h >> 63 else h, len(words)


def profile(text: str | None) -> tuple:
    """(n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, digests, words per line)."""
    text = text or ""
    words = _WORD.findall(text)
    seen, dup, digests, sizes = set(), 0, [], []
    for line in text.split("\n"):
        if _WORD.search(line) is None:
            continue
        if line in seen:
            dup += 1
        seen.add(line)
        digest, size = line_key(line)
        if size:
            digests.append(digest)
            sizes.append(size)
    return len(words), sum(map(len, words)), len(_SYMBOL.findall(text)), dup, repeated_words(words), digests, sizes


_SHAPE = "doc_id long, source string, text_hash long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, digests array<long>, sizes array<int>"


def profiles(docs: DataFrame) -> DataFrame:
    def run(batches):
        for b in batches:
            rows = [profile(t) for t in b["text"]]
            head = b[["doc_id", "source", "text_hash"]].reset_index(drop=True)
            yield pd.concat([head, pd.DataFrame(rows, columns=["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "digests", "sizes"])], axis=1)

    return map_rows(docs.select("doc_id", "source", F.xxhash64("text").alias("text_hash"), "text"), run, _SHAPE)


def judge(docs: DataFrame, min_docs: int = 10, share: float = 0.02, least_left: float = 0.3, max_docs: int = MAX_DOCS) -> DataFrame:
    """One row per row of docs (doc_id, source, text): the base measures, base_failed, kept and `removed`, the digests of its lines to remove.

    A line is removed where more than max(min_docs, share * distinct texts of the host) distinct texts or more than
    max_docs distinct documents have it; rows without an id count as one document a text. A document is depleted if under least_left of its line words are left.
    """
    scratch = Scratch(docs.sparkSession)
    stats = scratch.keep(profiles(docs))
    lines = stats.select("doc_id", "source", "text_hash", F.explode(F.arrays_zip("digests", "sizes")).alias("l")).select("doc_id", F.col("source").alias("host"), "text_hash", F.col("l.digests").alias("digest"), F.col("l.sizes").alias("size"))
    rank = F.struct("doc_id", "text_hash")
    one = stats.select(F.col("source").alias("host"), "text_hash").distinct().groupBy("host").agg(F.count("*").alias("texts"))
    limits = one.select("host", F.greatest(F.lit(min_docs), F.floor(F.col("texts") * share)).alias("limit"))
    per_doc = lines.groupBy("host", "digest", "text_hash", "doc_id").agg(F.count("*").alias("c"))
    per_text = per_doc.groupBy("host", "digest", "text_hash").agg(F.min(rank).alias("first"), F.count("*").alias("docs"), F.sum("c").alias("c"))
    per_line = per_text.groupBy("host", "digest").agg(F.count("*").alias("texts"), F.sum("docs").alias("docs"), F.min("first").alias("first"), F.sum("c").alias("_n")).where((F.col("texts") > min_docs) | (F.col("docs") > max_docs))
    frequent = scratch.keep(per_line.join(limits, per_line["host"].eqNullSafe(limits["host"])).where((F.col("texts") > F.col("limit")) | (F.col("docs") > max_docs)).select(per_line["host"], "digest", "first", "_n").withColumn("host", F.coalesce(F.concat(F.lit("="), per_line["host"]), F.lit(""))))
    keyed = lines.withColumn("host", F.coalesce(F.concat(F.lit("="), F.col("host")), F.lit("")))
    hit = skew_lookup(keyed, frequent, ["host", "digest"], "_n", ["doc_id", "text_hash"]).where(~rank.eqNullSafe(F.col("first")))
    lost = hit.groupBy("doc_id", "text_hash", "host", "digest").agg(F.max("size").alias("size"))
    lost = lost.groupBy("doc_id", "text_hash", "host").agg(F.collect_set("digest").alias("removed"))
    s = stats.withColumn("host", F.coalesce(F.concat(F.lit("="), F.col("source")), F.lit("")))
    joined = s.join(lost.select(F.col("doc_id").alias("_d"), F.col("text_hash").alias("_t"), F.col("host").alias("_h"), "removed"), F.col("doc_id").eqNullSafe(F.col("_d")) & (F.col("text_hash") == F.col("_t")) & (F.col("host") == F.col("_h")), "left")
    total = F.aggregate("sizes", F.lit(0), lambda a, x: a + x)
    left = F.aggregate(F.filter(F.arrays_zip("digests", "sizes"), lambda x: ~F.array_contains("removed", x["digests"])), F.lit(0), lambda a, x: a + x["sizes"])
    failed = (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > MAX_REPEAT_PERCENT * F.col("n_words"))
    depleted = F.col("removed").isNotNull() & (left < total * least_left)
    return joined.withColumn("words_left", F.when(F.col("removed").isNull(), total).otherwise(left)).select(
        "doc_id", "source", "text_hash", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", failed.alias("base_failed"), (~failed & ~depleted).alias("kept"), "words_left", "removed"
    )


def clean(docs: DataFrame, **limits) -> DataFrame:
    """docs without rejected documents and without the removed lines; n_chars follows the text if docs has it."""
    scratch = Scratch(docs.sparkSession)
    verdict = scratch.keep(judge(docs, **limits).select("doc_id", "source", "text_hash", "kept", "removed").distinct())
    gone = verdict.where("not kept").select("doc_id", "source", "text_hash")
    cut = verdict.where("kept and removed is not null").select("doc_id", "source", "text_hash", "removed")
    todo = gone.withColumn("removed", F.lit(None).cast("array<long>")).unionByName(cut)
    own = [free_name(docs, f"q{i}") for i in range(5)]
    todo = scratch.keep(todo.select("doc_id", "text_hash", "source", "removed", F.lit(True)).toDF(*own))
    rid, rhash, rsource, rlines, rhit = own
    same = docs["doc_id"].eqNullSafe(todo[rid]) & (F.xxhash64(docs["text"]) == todo[rhash]) & docs["source"].eqNullSafe(todo[rsource])
    # always the shuffled form: what has to be cut grows with the documents, and so does the plan's cost, at every size
    left = docs.join(todo.hint("merge"), same, "left").where(todo[rhit].isNull() | todo[rlines].isNotNull()).drop(rid, rhash, rsource, rhit)

    @F.pandas_udf("string")
    def without(text: pd.Series, removed: pd.Series) -> pd.Series:
        out = []
        for t, r in zip(text, removed):
            gone = () if r is None else set(r)
            out.append(None if r is None else "\n".join(x for x in (t or "").split("\n") if (k := line_key(x))[1] == 0 or k[0] not in gone))
        return pd.Series(out, dtype=object)

    cut_here = F.col(rlines).isNotNull()  # only these texts travel to Python
    out = left.withColumn(rid, without(F.when(cut_here, F.col("text")), rlines)).withColumn("text", F.when(cut_here, F.col(rid)).otherwise(F.col("text")))
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.when(cut_here, F.length("text").cast(dict(docs.dtypes)["n_chars"])).otherwise(F.col("n_chars")))
    scratch.drop_others(todo)
    return out.drop(rid, rlines)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return judge(docs).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "words_left")
