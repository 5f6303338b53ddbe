"""Secret scans: fixed patterns, and zstandard novelty of strings in sensitive contexts.

A candidate is a run of secret-like characters close after a sensitive word, or what follows such a word in the run. Its marginal size is what a
dictionary-primed zstandard frame needs for it; the dictionary holds the surrounding text and common identifiers,
so known names and copies of the context cost next to nothing. Copies of the candidate itself and of its long varied
pieces are taken out of the context first, since a secret written twice is still one. A candidate whose marginal bits a
character reach `min_bits` is reported: nothing around it explains it. For candidates of few kinds of characters
`min_bits` shrinks with the bits that such characters can hold.

Edge cases: a null text has no spans and n_* of 0; spans are code points, end exclusive; whole texts are read, in time
that grows with their length; no two novel spans overlap; equal rows give equal results; a null doc_id keeps its row; an empty table gives an empty result; extra columns are ignored by the query and
kept by `mask`.
"""

from __future__ import annotations

import math
import re

import pandas as pd
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import map_rows, ship_package

KINDS = ("assign", "access", "hex", "novel")
# The base patterns.
_ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
_ACCESS = re.compile(r"AKIA[A-Z0-9]+")
_HEX = re.compile(r"[0-9a-f]{24,}")
# Sensitive words that open a context, and what a candidate is made of.
_CONTEXT = re.compile(r"(?:secret|token|passw(?:or)?d|passphrase|credential|api[_-]?key|access[_-]?key|private[_-]?key|auth(?:orization)?|bearer|client[_-]?id|signature|session[_-]?id|webhook|connection[_-]?string)", re.I | re.A)
_CANDIDATE = re.compile(r"[A-Za-z0-9+/_=.~-]{16,}")
_VARIED = (re.compile(r"[0-9]"), re.compile(r"[A-Za-z]"))
REACH, AROUND, MIN_BITS = 64, 512, 4.5
PIECE = 16  # the least candidate
_JOINTS = "_=.-~/+"  # between a word in the run and what it names
_ALPHABETS = ((re.compile(r"[0-9a-f]+|[0-9A-F]+"), 16), (re.compile(r"[0-9a-z]+|[0-9A-Z]+"), 36))
FULL_BITS = 6  # of base 64

#: Common identifiers, for the dictionary.
IDENTIFIERS = (
    "abcdefghijklmnopqrstuvwxyz ABCDEFGHIJKLMNOPQRSTUVWXYZ 0123456789 0000000000000000 1111111111111111 xxxxxxxxxxxxxxxx "
    "example placeholder changeme your-api-key-here your_secret_here REPLACE_ME_WITH_TOKEN undefined null none true false "
    "password username access_key_id secret_access_key client_secret authorization bearer token session request response "
    "getElementById addEventListener configuration environment application production development localhost 127.0.0.1 "
    "https://www.example.com/index.html?id= import from return function class public private static void string integer"
).encode()


class Novelty:
    """Marginal compressed bits a character under a dictionary of the context and the identifiers."""

    def __init__(self, level: int = 3):
        self.params = zstandard.ZstdCompressionParameters.from_level(level, write_checksum=0, write_content_size=0, write_dict_id=0, format=zstandard.FORMAT_ZSTD1_MAGICLESS)

    def bits(self, candidate: bytes, context: bytes) -> float:
        primed = zstandard.ZstdCompressionDict(IDENTIFIERS + b"\n" + context, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
        size = lambda x: len(zstandard.ZstdCompressor(dict_data=primed, compression_params=self.params).compress(x))
        return 8 * (size(candidate) - size(b"")) / len(candidate)


def without_copies(around: str, candidate: str) -> str:
    """The context without what it shares with the candidate over PIECE characters or more, if that has digits and letters."""
    own = {candidate[i : i + PIECE] for i in range(len(candidate) - PIECE + 1)}
    out, at, i = [], 0, 0
    while i <= len(around) - PIECE:
        if around[i : i + PIECE] not in own:
            i += 1
            continue
        j = i
        while around[j : j + PIECE] in own:
            j += 1
        j += PIECE - 1
        if all(p.search(around, i, j) for p in _VARIED):
            out += [around[at:i], "\n"]
            at = j
        i = j
    return "".join(out) + around[at:]


def least_bits(candidate: str, min_bits: float) -> float:
    for alphabet, n in _ALPHABETS:
        if alphabet.fullmatch(candidate):
            return min_bits * math.log2(n) / FULL_BITS
    return min_bits


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind, end), sorted."""
    out = [(m.start(), 0, m.end()) for m in _ASSIGN.finditer(text) if m.end(2) - m.start(2) >= 6]
    if "AKIA" in text:
        out += [(m.start(), 1, m.end()) for m in _ACCESS.finditer(text) if m.end() - m.start() >= 20]
    out += [(m.start(), 2, m.end()) for m in _HEX.finditer(text)]
    return sorted(out)


def candidates(text: str) -> list[tuple[int, int]]:
    """One (start, end) for each run of secret-like characters that a sensitive word precedes or opens.

    The candidate is the whole run if a word ends at most REACH code points before it; if words stand inside the run, it
    is what follows the last of them that leaves PIECE characters. Runs and words are both met once, from left to right.
    """
    words = [m.end() for m in _CONTEXT.finditer(text)]
    out, i = [], 0
    for m in _CANDIDATE.finditer(text) if words else ():
        s, e = m.span()
        while i < len(words) and words[i] <= s:
            i += 1
        start = s if i and words[i - 1] >= s - REACH else -1
        while i < len(words) and words[i] <= e:
            if words[i] <= e - PIECE:
                start = words[i]
            i += 1
        if start >= 0:
            while start < e and text[start] in _JOINTS:
                start += 1
            if e - start >= PIECE and all(p.search(text, start, e) for p in _VARIED):
                out.append((start, e))
    return out


def novel_spans(text: str, base: list[tuple[int, int, int]], novelty: Novelty, min_bits: float = MIN_BITS) -> list[tuple[int, int, int]]:
    """Incompressible candidates that overlap no base span, in order."""
    out, i, reach = [], 0, -1
    for s, e in candidates(text):
        while i < len(base) and base[i][0] < e:
            reach = max(reach, base[i][2])
            i += 1
        if reach > s:
            continue
        around = without_copies(text[max(0, s - AROUND) : s] + "\n" + text[e : e + AROUND], text[s:e])
        if novelty.bits(text[s:e].encode(), around.encode()) >= least_bits(text[s:e], min_bits):
            out.append((s, 3, e))
    return out


def all_spans(text: str | None, novelty: Novelty, min_bits: float = MIN_BITS) -> tuple[list, list]:
    """(base spans, all spans), each as sorted (start, kind, end)."""
    text = text or ""
    base = base_spans(text)
    return base, sorted(base + novel_spans(text, base, novelty, min_bits))


def scan(docs: DataFrame, min_bits: float = MIN_BITS) -> DataFrame:
    """doc_id, base and spans as arrays of (kind, start, end), for every row of docs (doc_id, text)."""

    def run(batches):
        novelty = Novelty()
        put = lambda spans: [{"kind": KINDS[k], "start": s, "end": e} for s, k, e in spans]
        for b in batches:
            found = [all_spans(t, novelty, min_bits) for t in b["text"]]
            yield pd.DataFrame({"doc_id": b["doc_id"], "base": [put(x) for x, _ in found], "spans": [put(y) for _, y in found]})

    span = "array<struct<kind: string, start: long, end: long>>"
    return map_rows(docs.select("doc_id", "text"), run, f"doc_id long, base {span}, spans {span}")


def mask(docs: DataFrame, min_bits: float = MIN_BITS) -> DataFrame:
    """docs with every span replaced by <kind>; overlapping spans become one. n_chars follows the text if docs has it."""

    @F.pandas_udf("string")
    def masked(text: pd.Series) -> pd.Series:
        novelty, out = Novelty(), []
        for t in text:
            at, parts = 0, []
            for s, k, e in all_spans(t, novelty, min_bits)[1]:
                if s >= at:
                    parts += [t[at:s], f"<{KINDS[k]}>"]
                at = max(at, e)
            out.append(t if not parts else "".join(parts) + t[at:])
        return pd.Series(out, dtype=object)

    ship_package(docs.sparkSession)
    out = docs.withColumn("text", masked("text"))
    return out.withColumn("n_chars", F.length("text").cast(dict(docs.dtypes)["n_chars"])) if "n_chars" in docs.columns else out


def digest_spans(spans: list) -> str:
    return ",".join(f"{x['kind']}:{x['start']}:{x['end']}" for x in spans)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = scan(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    joined = lambda c: F.array_join(F.transform(c, lambda x: F.concat_ws(":", x["kind"], x["start"], x["end"])), ",")
    count = lambda kind: F.size(F.filter("base", lambda x: x["kind"] == kind)).cast("long").alias(f"n_{kind}")
    return found.select("doc_id", count("assign"), count("access"), count("hex"), F.sha2(joined("base"), 256).alias("base_sha256"), joined("spans").alias("spans"))
