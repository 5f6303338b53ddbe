"""Benchmark decontamination by canonical templates, in DataFrame functions only.

Text becomes a row of tokens in which numbers, names and units are typed placeholders. Windows of WINDOW template
tokens are hashed; windows of documents are joined to those of the benchmark on the hash. Matched windows of a
document and an item on one diagonal make an alignment. An alignment counts if it covers enough of the item and its
slots are consistent: each value in the item's placeholders always meets the same value in the document, and the
other way round. So verbatim passages and re-parameterised questions are both caught.

Every capitalised word (a capital before a small letter) is a name, wherever it stands: at the beginning of a text or
sentence and after a quote, bracket, dash or colon too. Neighbouring names, with one space or line break between, are
one name. A currency sign before its number takes its place after it, as a unit.

Edge cases: null or wordless texts match nothing; items with fewer tokens than a window or fewer literal tokens than
MIN_LITERALS in every window can't be found (their windows would fit anything); a repeat in which an item's number, unit
or literal words take other places is aligned in pieces, each of which has to cover enough; a null doc_id is reported
as null, and so is a null item_id; an item_id that stands for several texts is reported if any of them matches, by its
best; rows repeated whole are reported once; an empty table on either side gives an empty result; extra columns are
ignored by `matches` and kept by `decontaminate`.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import Scratch

WINDOW, MIN_LITERALS = 8, 4
#: Benchmark windows, and the ids and hashes of matched documents, are broadcast up to so many rows (of 24 bytes); beyond, joins
#: shuffle, and the benchmark's side is copied to SALTS parts so that a window that many documents hold is dealt out.
MOST_BROADCAST, SALTS = 500_000, 16
# Units, and the marks around a name.
UNITS = (
    "kg|g|mg|lb|lbs|oz|km|m|cm|mm|mi|ft|in|yd|l|ml|s|ms|h|min|mph|kmh|w|kw|kwh|v|hz|usd|eur|gbp|dollars?|euros?|pounds?|cents?|"
    "miles?|met(?:er|re)s?|kilomet(?:er|re)s?|inch(?:es)?|feet|foot|grams?|kilograms?|lit(?:er|re)s?|seconds?|minutes?|hours?|days?|weeks?|months?|years?|degrees?|percent|%|\\$|€|£"
)
_MARK, _TIE, _END = "\u0001", "\u0002", "\u0004"


def marked_text(text: Column) -> Column:
    """Lower-case tokens without punctuation, one space between them; names are marked, a run of names is one token."""
    t = F.coalesce(text, F.lit(""))
    digits = F.regexp_replace(F.regexp_replace(t, "(?<=[0-9])[.,](?=[0-9])", ""), f"(?i)([0-9])(?=(?:{UNITS})(?![\\p{{L}}\\p{{N}}]))", "$1 ")
    money = F.regexp_replace(digits, "([$€£]) ?([0-9]+)", "$2 $1 ")
    t = F.when(t.rlike("[0-9]"), money).otherwise(t)
    named = F.regexp_replace(t, "\\p{Lu}(?<![\\p{L}\\p{N}].)\\p{Ll}[\\p{L}\\p{N}]*+", f"{_MARK}$0{_END}")
    tied = F.replace(F.replace(named, F.lit(f"{_END} {_MARK}"), F.lit(_TIE)), F.lit(f"{_END}\n{_MARK}"), F.lit(_TIE))
    return F.trim(F.lower(F.regexp_replace(tied, f"[^\\p{{L}}\\p{{N}}{_MARK}{_TIE}%$€£]++", " ")))


def template_text(marked: Column) -> Column:
    """The template of a marked text, token by token."""
    named = F.when(marked.contains(_MARK), F.regexp_replace(marked, f"{_MARK}[^ ]++", "<name>")).otherwise(marked)
    numbers = F.regexp_replace(F.regexp_replace(named, "(?<![^ ])[0-9]++(?![^ ])", "<num>"), f"(?<=<num> )(?:{UNITS})(?![^ ])", "<unit>")
    return F.when(marked.rlike("[0-9]"), numbers).otherwise(named)


def with_windows(df: DataFrame) -> DataFrame:
    """df with tpl, the tokens of the template of `raw` (a marked text), and windows, the hashes of WINDOW tokens each; shorter texts have none.

    Hashes of twice the width come from pairs of hashes. Each step is a column of its own, since an expression that
    a higher-order function uses twice is also computed twice.
    """
    out, width = df.withColumn("tpl", F.split(template_text(F.col("raw")), " ")), 1
    out = out.withColumn("windows", F.transform("tpl", lambda x: F.xxhash64(x)))
    while width < WINDOW:
        step = min(width, WINDOW - width)
        later = F.slice("windows", F.lit(step + 1), F.greatest(F.size("windows"), F.lit(1)))
        out = out.withColumn("windows", F.zip_with("windows", later, lambda a, b: F.xxhash64(a, b)))
        width += step
    return out.withColumn("windows", F.slice("windows", F.lit(1), F.greatest(F.size("windows") - (WINDOW - 1), F.lit(0))))


def benchmark_windows(items: DataFrame) -> DataFrame:
    """For the distinct items (item, text): item, raw, tpl, item_at and window of each window that can match."""
    b = with_windows(items.select("item", marked_text(F.col("text")).alias("raw")))
    w = b.select("item", "raw", "tpl", F.posexplode_outer("windows").alias("item_at", "window")).where("window is not null")
    literal = F.size(F.filter(F.slice("tpl", F.col("item_at") + 1, WINDOW), lambda x: ~x.startswith("<")))
    return w.where(literal >= MIN_LITERALS)


def _with_key(docs: DataFrame) -> DataFrame:
    return docs.select("doc_id", "text", F.xxhash64("text").alias("text_hash"))


def matches(docs: DataFrame, benchmark: DataFrame, least_cover: float = 0.5, least_windows: int = 6, most_broadcast: int = MOST_BROADCAST) -> DataFrame:
    """One row per document and item whose alignment counts: doc_id, text_hash, item_id, windows, item_windows, doc_at, tokens, verbatim.

    An alignment needs least_cover of the item's windows, or least_windows windows if that is fewer.
    """
    scratch = Scratch(docs.sparkSession)
    named = benchmark.where("text is not null").select("item_id", F.xxhash64("text").alias("item"), "text").distinct()
    bench = scratch.keep(benchmark_windows(named.select("item", "text").dropDuplicates(["item"])))
    keys = bench.select("item", "item_at", "window")
    small = bench.count() <= most_broadcast
    # outer: from a plain explode the optimizer infers a filter on the array's size, which would compute all of this once more
    windows = with_windows(docs.select("doc_id", F.xxhash64("text").alias("text_hash"), marked_text(F.col("text")).alias("raw"))).select("doc_id", "text_hash", F.posexplode_outer("windows").alias("at", "window"))
    if small:
        met = windows.join(F.broadcast(keys), "window")
    else:
        salted = keys.withColumn("part", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        met = windows.where("window is not null").withColumn("part", F.pmod(F.xxhash64("text_hash", "at"), F.lit(SALTS)).cast("int")).join(salted, ["window", "part"])
    hits = met.groupBy("doc_id", "text_hash", "item", (F.col("at") - F.col("item_at")).alias("shift")).agg(F.countDistinct("item_at").alias("windows"), F.min("item_at").alias("lo"), F.max("item_at").alias("hi"))
    items = bench.groupBy("item").agg(F.count("*").alias("item_windows"), F.first("raw").alias("item_raw"), F.first("tpl").alias("item_tpl"))
    aligned = scratch.keep(hits.join(items.select("item", "item_windows"), "item").where(F.col("windows") >= F.least(F.lit(least_windows), F.ceil(F.col("item_windows") * least_cover))))
    held = scratch.keep(aligned.select("doc_id", "text_hash").distinct())
    same = lambda a, b: F.col(f"{a}.doc_id").eqNullSafe(F.col(f"{b}.doc_id")) & (F.col(f"{a}.text_hash") == F.col(f"{b}.text_hash"))
    side = F.broadcast(held) if held.count() <= most_broadcast else held
    texts = _with_key(docs).alias("t").join(side.alias("h"), same("t", "h"), "left_semi").select("doc_id", "text_hash", F.split(marked_text(F.col("text")), " ").alias("raw")).dropDuplicates(["doc_id", "text_hash"])
    length = F.col("hi") - F.col("lo") + WINDOW
    spans = aligned.alias("a").join(texts.alias("x"), same("a", "x")).select("a.*", F.slice("raw", F.col("lo") + F.col("shift") + 1, length).alias("a"))
    held_items = items.withColumn("item_raw", F.split("item_raw", " ")).drop("item_windows")
    both = spans.join(F.broadcast(held_items) if small else held_items, "item").select(
        "doc_id", "text_hash", "item", "windows", "item_windows", (F.col("lo") + F.col("shift")).alias("doc_at"), length.alias("tokens"),
        "a", F.slice("item_raw", F.col("lo") + 1, length).alias("b"), F.slice("item_tpl", F.col("lo") + 1, length).alias("tpl"))
    slots = F.array_distinct(F.filter(F.arrays_zip("a", "b", "tpl"), lambda x: x["tpl"].startswith("<")))
    seen = both.withColumn("pairs", F.array_distinct(F.transform(slots, lambda x: F.struct(x["a"].alias("a"), x["b"].alias("b")))))
    size = F.size("pairs")
    consistent = (F.size(F.array_distinct(F.transform("pairs", lambda x: x["a"]))) == size) & (F.size(F.array_distinct(F.transform("pairs", lambda x: x["b"]))) == size)
    best = F.max_by(F.struct("windows", "item_windows", "doc_at", "tokens", "verbatim"), F.struct("windows", -F.col("doc_at"), F.xxhash64("item"))).alias("m")
    found = seen.where(consistent).withColumn("verbatim", F.col("a") == F.col("b")).join(F.broadcast(named.select("item_id", "item")) if small else named.select("item_id", "item"), "item")
    return found.groupBy("doc_id", "text_hash", "item_id").agg(best).select("doc_id", "text_hash", "item_id", "m.*")


def decontaminate(docs: DataFrame, benchmark: DataFrame, **limits) -> DataFrame:
    """docs without those whose text holds a benchmark item; a row goes by its own id and text, whatever else has that id."""
    scratch = Scratch(docs.sparkSession)
    found = scratch.keep(matches(docs, benchmark, **limits).select(F.col("doc_id").alias("_d"), F.col("text_hash").alias("_h")).distinct())
    return docs.join(found, docs["doc_id"].eqNullSafe(found["_d"]) & (F.xxhash64(docs["text"]) == found["_h"]), "left_anti")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = matches(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    return found.drop("text_hash").distinct()
