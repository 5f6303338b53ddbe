"""Substring dedup by digests of lines, paragraphs or runs of sentences.

Units are normalised (lower case, white space to one space), given a 128-bit digest and grouped over all documents.
The earliest occurrence by (doc_id, start) stays, the others are to be removed; their offsets are code points of the
original text.

A unit is a line, a paragraph (between empty lines), or a run: whole sentences from where one begins, as many as it takes
to reach min_words. Every sentence begins a run, so runs overlap, and those of a passage are the same wherever it stands;
lines and paragraphs miss a passage that doesn't begin and end with them. A sentence ends at a line break, or at white
space after a full stop, exclamation or question mark.

Edge cases: null text has no unit; a null doc_id ranks before all others; units with under min_words words, and what is
left of a text after the last run of min_words, are left alone; occurrences repeated within a document count like any
other; rows repeated whole are the same occurrence (doc_id, start), so they keep or lose it together and are reported
once; very long texts are read whole; empty tables give empty results; extra columns are ignored by `repeated_units` and
kept by `without_repeats`, whose rows without an id stay as they are.
"""

from __future__ import annotations

import re

import pandas as pd
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import Scratch, free_name, map_rows, skew_lookup

# ASCII white space, and what ends a unit.
_WS = " \t\n\v\f\r"
_WORD = re.compile(r"[^\x20\x09-\x0D]+")
_BREAK = {"line": re.compile(r"\n"), "paragraph": re.compile(r"\n[\x20\x09\x0B-\x0D]*\n[\x20\x09-\x0D]*"), "run": re.compile(r"(?<=[.!?])[\x20\x09\x0B-\x0D]|\n")}
#: Words of a run: lower, boilerplate lines of ordinary documents count as repeats; higher, short passages have no run of their own.
RUN_WORDS = 20


def _pieces(text: str, unit: str) -> list[tuple[int, int, int, str]]:
    """(start, end, words, normalised) of what lies between breaks, trimmed of outer white space, never empty."""
    out, at = [], 0
    for stop in [*_BREAK[unit].finditer(text), None]:
        end = stop.start() if stop else len(text)
        raw = text[at:end]
        if words := _WORD.findall(raw):
            out.append((at + len(raw) - len(raw.lstrip(_WS)), at + len(raw.rstrip(_WS)), len(words), " ".join(words).lower()))
        at = stop.end() if stop else end
    return out


def units(text: str | None, unit: str = "line", min_words: int = 1) -> list[tuple[int, int, int, bytes]]:
    """(start, end, words, digest) of each unit with min_words words or more."""
    pieces = _pieces(text or "", unit)
    digest = xxhash.xxh3_128_digest
    if unit != "run":
        return [(s, e, n, digest(norm.encode())) for s, e, n, norm in pieces if n >= min_words]
    out, total, last = [], 0, 0
    for first, (start, _, n, _) in enumerate(pieces):
        while total < min_words and last < len(pieces):
            total += pieces[last][2]
            last += 1
        if total < min_words:
            break
        out.append((start, pieces[last - 1][1], total, digest(" ".join([p[3] for p in pieces[first:last]]).encode())))
        total -= n
    return out


def unit_rows(docs: DataFrame, unit: str, min_words: int) -> DataFrame:
    def run(batches):
        for b in batches:
            for at in range(0, len(b), 512):
                ids, rows = [], []
                for d, t in zip(b["doc_id"].iloc[at : at + 512], b["text"].iloc[at : at + 512]):
                    got = units(t, unit, min_words)
                    ids += [d] * len(got)
                    rows += got
                x = pd.DataFrame(rows, columns=["start", "end", "n_words", "digest"])
                x.insert(0, "doc_id", pd.Series(ids, dtype=object))
                yield x

    return map_rows(docs.select("doc_id", "text"), run, "doc_id long, start long, end long, n_words int, digest binary")


def repeated_units(docs: DataFrame, unit: str = "line", min_words: int = 8) -> DataFrame:
    """One row per occurrence to remove: doc_id, start, end, n_words, kept_doc_id, kept_start, occurrences (rows that hold it)."""
    scratch = Scratch(docs.sparkSession)
    rows = scratch.keep(unit_rows(docs, unit, min_words))
    groups = scratch.keep(rows.groupBy("digest").agg(F.min(F.struct("doc_id", "start")).alias("first"), F.count("*").alias("occurrences")).where("occurrences > 1"))
    hit = skew_lookup(rows, groups, ["digest"], "occurrences", ["doc_id", "start"])
    return hit.where(~F.struct("doc_id", "start").eqNullSafe(F.col("first"))).select("doc_id", "start", "end", "n_words", F.col("first.doc_id").alias("kept_doc_id"), F.col("first.start").alias("kept_start"), "occurrences").distinct()


def without_repeats(docs: DataFrame, unit: str = "line", min_words: int = 8) -> DataFrame:
    """docs with text cut and `removed`, the spans taken out of the original text (joined where they meet or overlap)."""
    rid, spans = free_name(docs, "r0"), free_name(docs, "removed")
    found = repeated_units(docs, unit, min_words).where("doc_id is not null").groupBy(F.col("doc_id").alias(rid)).agg(F.sort_array(F.collect_set(F.struct("start", "end"))).alias(spans))
    span = "array<struct<start: long, end: long>>"

    @F.pandas_udf(span)
    def joined(removed: pd.Series) -> pd.Series:
        out = []
        for r in removed:
            parts: list[list[int]] = []
            for s in r if r is not None else ():
                if parts and s["start"] <= parts[-1][1]:
                    parts[-1][1] = max(parts[-1][1], s["end"])
                else:
                    parts.append([s["start"], s["end"]])
            out.append([{"start": a, "end": b} for a, b in parts] if parts else None)
        return pd.Series(out, dtype=object)

    @F.pandas_udf("string")
    def cut(text: pd.Series, removed: pd.Series) -> pd.Series:
        out = []
        for t, r in zip(text, removed):
            at, parts = 0, []
            for s in r if r is not None and t is not None else ():
                parts.append(t[at : s["start"]])
                at = s["end"]
            out.append(t if t is None else "".join(parts) + t[at:])
        return pd.Series(out, dtype=object)

    both = docs.join(found, docs["doc_id"] == found[rid], "left").drop(rid).withColumn(spans, joined(spans))
    return both.withColumn("text", cut("text", spans)).select(*docs.columns, spans)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeated_units(spark.read.parquet(f"{sf_dir}/documents.parquet"), "run", RUN_WORDS)


def every_line(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The query by lines, without a floor: every repeated line with a word."""
    return repeated_units(spark.read.parquet(f"{sf_dir}/documents.parquet"), "line", 1)


_PLACED = r"""
with pieces as (
  select doc_id, unnest(string_split({text}, chr(10))) as piece, unnest(range(len(string_split({text}, chr(10))))) as i from documents),
placed as (
  select doc_id, i, piece, coalesce(sum(length(piece) + 1) over (partition by doc_id order by i rows between unbounded preceding and 1 preceding), 0) as base from pieces),
whole as (
  select doc_id, i, base + length(piece) - length(ltrim(piece, ' ' || chr(9) || chr(11) || chr(12) || chr(13))) as start,
         base + length(rtrim(piece, ' ' || chr(9) || chr(11) || chr(12) || chr(13))) as "end",
         lower(trim(regexp_replace(piece, '[ \t\v\f\r]+', ' ', 'g'))) as norm from placed),
sized as (select *, len(string_split(norm, ' ')) as n_words from whole where norm <> '')"""

_RANKED = """,
ranked as (
  select *, count(*) over (partition by norm) as occurrences,
         first_value(doc_id) over (partition by norm order by doc_id, start) as kept_doc_id,
         first_value(start) over (partition by norm order by doc_id, start) as kept_start from {units})
select distinct doc_id, cast(start as bigint) as start, cast("end" as bigint) as "end", cast(n_words as int) as n_words, kept_doc_id,
       cast(kept_start as bigint) as kept_start, occurrences
from ranked where not (doc_id = kept_doc_id and start = kept_start)
"""

#: The same rows in DuckDB. Digests there are the normalised units themselves.
ORACLE_EVERY_LINE = _PLACED.format(text="text") + _RANKED.format(units="sized")

#: As above, for runs: those of a document are slices of its list of sentences.
ORACLE = (
    _PLACED.format(text=r"regexp_replace(text, '([.!?])[ \t\v\f\r]', '\1' || chr(10), 'g')")
    + f""",
summed as (select *, sum(n_words) over (partition by doc_id order by i) as upto, row_number() over (partition by doc_id order by i) as k from sized),
listed as (select doc_id, list(norm order by i) as norms from sized group by doc_id),
run as (
  select a.doc_id, a.start, b."end", b.upto - a.upto + a.n_words as n_words, array_to_string(l.norms[a.k:b.k], ' ') as norm
  from summed a asof join summed b on a.doc_id = b.doc_id and a.upto - a.n_words + {RUN_WORDS} <= b.upto join listed l on l.doc_id = a.doc_id)"""
    + _RANKED.format(units="run")
)
