"""Cases that every operator has to bear: exact ids beside nulls, ids that stand for several texts, clashing columns, empty tables, odd long texts."""

import json
import random
import time

import duckdb
import pytest
from pyspark.sql import functions as F
from test_operators import brute_repeats, classes, frame, words

from threshold_engine.llm import bpe, chat_format, html_blocks, line_dedup, line_quality, ordinal_toxicity, secret_scan, shared, simhash, simhash_sets, sparse_suffix, template_decontamination
from threshold_engine.llm.shared import Scratch, components, skew_lookup, skew_pairs

BIG = 2**60 + 1
NAMES = ["removed", "removed_", "_t", "_d", "_h", "_n", "_cut", "_fp", "q0", "q1", "q4", "r0", "text_hash", "label", "node", "rank", "key", "window", "text_", "item", "raw", "tpl", "host", "kept", "spans"]


def model():
    return ordinal_toxicity.fit([ordinal_toxicity.features(t, {}) for t in ("a b", "vile awful", "c d", "vile x")] * 4, [0, 1, 0, 2] * 4)


def bench(spark, rows=((1, "one two three four five six seven eight nine ten eleven twelve thirteen"),)):
    return spark.createDataFrame(list(rows), "item_id long, text string")


TEXT = "one two three four five six seven eight nine ten eleven twelve thirteen " + " ".join(f"w{i}" for i in range(80))
#: Each operator's result for documents (doc_id, text), with the ids that it has to give back.
PER_ROW = {
    "simhash": lambda s, d: simhash.near_duplicates(d),
    "quality": lambda s, d: line_quality.judge(d),
    "toxicity": lambda s, d: ordinal_toxicity.score(d, model()),
    "decontamination": lambda s, d: template_decontamination.matches(d, bench(s)).select("doc_id"),
    "secrets": lambda s, d: secret_scan.scan(d),
    "bpe": lambda s, d: bpe.encode(d),
    "bpe round trip": lambda s, d: bpe.round_trip(d),
    "bpe decode": lambda s, d: bpe.decode(bpe.encode(d)),
    "html": lambda s, d: html_blocks.extract(d.select(F.col("doc_id").alias("page_id"), F.lit("u").alias("url"), F.col("text").alias("html"))).withColumnRenamed("page_id", "doc_id"),
    "chat": lambda s, d: chat_format.read_back(chat_format.format_records(chat_format.records_of_rows(d.select(F.col("doc_id").alias("conv_id"), F.lit(0).alias("turn"), F.lit("user").alias("role"), "text")))).withColumnRenamed("conv_id", "doc_id"),
}
#: Operators that give documents back.
PER_TABLE = {
    "keep one": simhash.keep_one,
    "keep one by sets": lambda d: simhash.keep_one(d, shingle=5, similarity=0.8),
    "clean": line_quality.clean,
    "without repeats": line_dedup.without_repeats,
    "decontaminate": lambda d: template_decontamination.decontaminate(d, bench(d.sparkSession)),
    "mask": secret_scan.mask,
}


@pytest.mark.parametrize("name", PER_ROW)
def test_ids_are_exact_beside_a_null(spark, name):
    docs = frame(spark, [TEXT, TEXT, TEXT + " end"], [BIG, None, BIG + 1])
    got = [r["doc_id"] for r in PER_ROW[name](spark, docs).collect()]
    assert sorted(map(str, got)) == sorted(["None", str(BIG), str(BIG + 1)])
    assert PER_ROW[name](spark, docs.limit(0)).count() == 0


def test_repeats_are_found_beside_a_null_id(spark):
    text = words(random.Random(1), 80)
    docs = frame(spark, [text, text, text], [BIG, None, BIG + 1])
    got = sparse_suffix.repeats(docs).collect()
    assert [(r["doc_id"], r["kept_doc_id"], r["n_words"]) for r in got] == [(BIG + 1, BIG, 80)]
    got = line_dedup.repeated_units(docs).collect()
    assert sorted((r["doc_id"], r["kept_doc_id"]) for r in got) == [(BIG, None), (BIG + 1, None)]


@pytest.mark.parametrize("name", PER_TABLE)
def test_clashing_columns_pass_through(spark, name):
    rnd = random.Random(2)
    boiler = words(rnd, 10)
    texts = [f"{words(rnd, 60)}\n{boiler}" for _ in range(14)]
    docs = frame(spark, [*texts, texts[0], None, ""], [*range(14), 20, 21, None])
    wide = docs.withColumns({n: F.lit(7) for n in NAMES if n not in docs.columns})
    out = PER_TABLE[name](wide)
    plain = {(r["doc_id"], r["text"]) for r in PER_TABLE[name](docs).collect()}
    got = out.collect()
    assert {(r["doc_id"], r["text"]) for r in got} == plain and len(plain) > 3
    assert out.columns[: len(wide.columns)] == wide.columns and all(r[c] == 7 for r in got for c in NAMES if c not in docs.columns)
    assert PER_TABLE[name](wide.limit(0)).count() == 0


def test_one_id_with_several_texts(spark):
    rnd = random.Random(3)
    a, b = words(rnd, 80), words(rnd, 80)
    for similarity in (None, 0.8):
        kept = simhash.keep_one(frame(spark, [b, a, b, b], [3, 5, 5, 3]), shingle=5, similarity=similarity)
        assert sorted((r["doc_id"], r["text"]) for r in kept.collect()) == [(3, b), (5, a)]
        loose = simhash.keep_one(frame(spark, [a, a, b, None], [None, None, None, None]), shingle=5, similarity=similarity)
        assert sorted(str(r["text"]) for r in loose.collect()) == sorted(["None", a, b])
    docs = frame(spark, [TEXT, a, TEXT, b], [None, None, 4, 4])
    left = template_decontamination.decontaminate(docs, bench(spark))
    assert sorted((str(r["doc_id"]), r["text"]) for r in left.collect()) == sorted([("None", a), ("4", b)])
    item = TEXT.split(" w0")[0]
    other = words(rnd, 30)
    got = template_decontamination.matches(frame(spark, [item, other], [1, 2]), bench(spark, [(1, item), (1, other), (None, item)])).collect()
    assert {(r["doc_id"], r["item_id"], r["verbatim"]) for r in got} == {(1, 1, True), (1, None, True), (2, 1, True)}


def test_decontamination_gives_the_same_without_broadcasts(spark):
    rnd = random.Random(4)
    items = [words(rnd, 30, 5) for _ in range(12)]
    texts = [f"{words(rnd, 20)} {rnd.choice(items)} {words(rnd, 20)}" for _ in range(30)] + [words(rnd, 60) for _ in range(10)]
    rows = lambda n: sorted(tuple(r) for r in template_decontamination.matches(frame(spark, texts), bench(spark, enumerate(items)), most_broadcast=n).collect())
    assert rows(0) == rows(500_000) and len(rows(0)) >= 30


def test_money_and_names_at_the_start(spark):
    item = "Maria pays $5 for each pen and 20 cents for each card so what does Maria pay for 7 pens and 3 cards in the shop today"
    text = words(random.Random(5), 12) + ". " + item.replace("Maria", "Jo Ann").replace("$5", "9 dollars").replace("7", "1,100")
    got = template_decontamination.matches(frame(spark, [text, item.upper()]), bench(spark, [(1, item)])).collect()
    assert sorted(r["doc_id"] for r in got) == [0, 1]


def test_hot_groups_are_dealt_out(spark):
    scratch = Scratch(spark)
    rows = spark.range(4000).select(F.when(F.col("id") % 3 == 0, 0).otherwise(F.col("id") % 900).alias("k"), F.col("id").alias("x"))
    groups = scratch.keep(rows.groupBy("k").agg(F.count("*").alias("n")))
    for floor in (50, 10**9):
        out = skew_lookup(rows, groups, ["k"], "n", ["x"], hot_floor=floor, hot_share=10**9)
        assert out.count() == out.select("x").distinct().count() == 4000
        few = rows.where("x % 500 = 0").select("k", F.col("x").alias("f"))
        got = skew_pairs(few, rows, groups, ["k"], "n", ["x"], hot_floor=floor, hot_share=10**9)
        assert {tuple(r) for r in got.select("f", "x").collect()} == {tuple(r) for r in few.join(rows, "k").select("f", "x").collect()}


def test_scratch_tables_can_be_dropped(spark):
    scratch = Scratch(spark)
    a, b = scratch.keep(spark.range(3)), scratch.keep(spark.range(4))
    scratch.drop_others(b)
    assert b.count() == 4
    with pytest.raises(Exception, match="(?i)path|file"):
        a.count()
    assert shared.clear_scratch(spark) > 0


def test_components_of_a_star_and_a_chain(spark):
    edges = [(0, i) for i in range(1, 400)] + [(i, i + 1) for i in range(1000, 1200)]
    got = {r["node"]: r["label"] for r in components(Scratch(spark), spark.createDataFrame(edges, "u long, v long")).collect()}
    assert got == {**dict.fromkeys(range(400), 0), **dict.fromkeys(range(1000, 1201), 1000)}


def test_wide_fingerprints_do_not_lose_similar_sets():
    """Sets of a similarity of 0.8 stay within the ring's budgets, and nearly all of 0.3 do not."""
    import numpy as np

    rnd = np.random.default_rng(6)

    def holds(a, b):
        per = [bin((int(x) ^ int(y)) % (1 << 64)).count("1") for x, y in zip(simhash_sets.wide_fingerprint(a), simhash_sets.wide_fingerprint(b))]
        chains = [[sum(per[(i + k) % 4] for k in range(n + 1)) <= (n + 1) * simhash_sets.WIDE_LIMIT // 4 for n in range(4)] for i in range(4)]
        return any(map(all, chains))

    for share, want in ((0.8, 1.0), (0.3, 0.1)):
        held = []
        for _ in range(300):
            n = int(rnd.integers(simhash_sets.SMALL_SET, 600))
            both = int(round(2 * n * share / (1 + share)))
            x = rnd.integers(0, 1 << 64, 2 * n - both, dtype=np.uint64)
            held.append(holds(np.sort(x[:n]), np.sort(x[n - both :])))
        assert np.mean(held) >= want if want == 1 else np.mean(held) <= want


def test_pigeonring_finds_pairs_up_to_its_limit_over_a_skewed_bucket(spark):
    rnd = random.Random(7)
    low = rnd.getrandbits(32)
    fps = sorted({(rnd.getrandbits(32) << 32 | low) for _ in range(500)} | {low})
    fps += [f ^ (1 << 40) ^ (1 << 50) ^ (1 << 3) for f in fps[:60]]
    signed = sorted({x - (1 << 64) if x >> 63 else x for x in fps})
    want = classes(len(signed), lambda i, j: bin((signed[i] ^ signed[j]) % (1 << 64)).count("1") <= 3)
    scratch = Scratch(spark)
    df = scratch.keep(spark.createDataFrame([(x,) for x in signed], "fp long"))
    got = {r["node"]: r["label"] for r in simhash.link_fingerprints(scratch, df).collect()}
    assert [got.get(x, x) for x in signed] == [signed[i] for i in want]


def test_line_counts_across_documents_against_brute_force(spark):
    rnd = random.Random(8)
    pool = [words(rnd, rnd.randint(1, 6)) for _ in range(30)]
    rows = []
    for i in range(120):
        host = rnd.choice(["a", "a", "a", "b", None])
        rows.append((rnd.choice([i, i, i, None]), host, "\n".join(rnd.choice(pool) if rnd.random() < 0.5 else words(rnd, 12) for _ in range(9))))
    rows += [(500 + i, "a", rows[0][2]) for i in range(9)] + [rows[3]]
    docs = spark.createDataFrame(rows, "doc_id long, source string, text string")
    holders, texts, first, docs_of = {}, {}, {}, {}
    for d, h, t in rows:
        texts.setdefault(h, set()).add(t)
        for line in t.split("\n"):
            k = h, line_quality.line_key(line)[0]
            holders.setdefault(k, set()).add(t)
            docs_of.setdefault(k, set()).add((d, t))
    text_hash = {r["text"]: r["h"] for r in docs.select("text", F.xxhash64("text").alias("h")).collect()}
    over = {k for k, ts in holders.items() if len(ts) > max(4, int(0.1 * len(texts[k[0]]))) or len(docs_of[k]) > 8}
    for k in over:
        first[k] = min(((d is not None, d or 0, text_hash[t]) for d, t in docs_of[k]))
    got = line_quality.judge(docs, min_docs=4, share=0.1, max_docs=8).collect()
    assert len(got) == len(rows)
    seen = {(r["doc_id"], r["source"], r["text_hash"]): r for r in got}
    cut = 0
    for d, h, t in rows:
        r = seen[d, h, text_hash[t]]
        lines = [line_quality.line_key(x) for x in t.split("\n")]
        want = {x for x, _ in lines if (h, x) in over and first[h, x] != (d is not None, d or 0, text_hash[t])}
        cut += bool(want)
        assert set(r["removed"] or ()) == want
        assert r["words_left"] == sum(n for x, n in lines if x not in want)
        assert r["kept"] == (not r["base_failed"] and not (want and r["words_left"] < 0.3 * sum(n for _, n in lines)))
    assert cut > 20


def test_runs_are_found_wherever_a_passage_stands(spark):
    rnd = random.Random(9)
    sentence = lambda: words(rnd, rnd.randint(3, 14)).capitalize() + rnd.choice(".!?")
    passage = " ".join(sentence() for _ in range(9))
    texts = [f"{words(rnd, 30)} {passage}  {words(rnd, 30)}", f"{words(rnd, 5)}\n{passage}", " ".join(sentence() for _ in range(12)), f"{words(rnd, 9)} {passage.upper()} {words(rnd, 3)}.", f"{sentence()} {passage}"]
    got = {}
    for r in line_dedup.repeated_units(frame(spark, texts), "run", 20).collect():
        t, k = texts[r["doc_id"]][r["start"] : r["end"]], texts[r["kept_doc_id"]][r["kept_start"] :]
        assert t.lower().split() == k.lower().split()[: r["n_words"]] and r["n_words"] >= 20 and r["kept_doc_id"] <= r["doc_id"]
        got.setdefault(r["doc_id"], []).append(r)
    assert set(got) == {1, 3, 4}
    out = {r["doc_id"]: r for r in line_dedup.without_repeats(frame(spark, texts), "run", 20).collect()}
    assert out[0]["text"] == texts[0] and len(out[1]["removed"]) == 1 and len(out[1]["text"].split()) < 25


def test_quote_then_whole(spark):
    """A document quotes part of a passage before it holds all of it; and the same inside one document."""
    rnd = random.Random(10)
    texts = []
    for n, q in ((50, 49), (52, 45), (60, 40), (50, 36), (55, 49)):
        p = words(rnd, n).split()
        texts += [f"{words(rnd, 10)} {' '.join(p)} {words(rnd, 10)}", f"{words(rnd, 7)} {' '.join(p[:q])} {words(rnd, 20)} {' '.join(p)} {words(rnd, 5)}"]
        p = words(rnd, n).split()
        texts.append(f"{' '.join(p)} {words(rnd, 20)} {' '.join(p[:q])} {words(rnd, 20)} {' '.join(p)} {words(rnd, 5)}")
    want = {d: h for d, h in brute_repeats(enumerate(texts), 50).items() if h}
    got: dict[int, set] = {}
    for r in sparse_suffix.repeats(frame(spark, texts)).collect():
        t = texts[r["doc_id"]]
        assert t[r["start"] : r["end"]].split() == texts[r["kept_doc_id"]][r["kept_start"] : r["kept_end"]].split()
        first = len(t[: r["start"]].split())
        got.setdefault(r["doc_id"], set()).update(range(first, first + r["n_words"]))
    assert set(got) == set(want) and all(want[d] <= got[d] for d in want)


def test_a_core_over_many_ranges(spark):
    """One core that most suffixes share: its run lies in several ranges of the order."""
    rnd = random.Random(11)
    passage = words(rnd, 70)
    texts = [f"{words(rnd, 5)} {passage} {words(rnd, 5)}" for _ in range(300)]
    got = sparse_suffix.repeats(frame(spark, texts).repartition(8)).collect()
    assert {(r["doc_id"], r["kept_doc_id"]) for r in got} >= {(i, 0) for i in range(1, 300)}


LONG = 5_000_000
ODD_PAGES = ['<a "', "<div>x", '<a href="', "<p>word ", "<!--", "<", "&amp;"]


@pytest.mark.parametrize("piece", ODD_PAGES)
def test_long_odd_pages(piece):
    page = piece * (LONG // len(piece) // 5)
    at = time.time()
    html_blocks.blocks(page)
    assert time.time() - at < 10


def test_a_long_page_is_labelled_whole():
    page = "<html><body><article>" + "<p>some words of the article stand here." * 20_000 + "</article></body></html>"
    at = time.time()
    text = html_blocks.main_text([page], html_blocks.trained())[0]
    assert text.count("some words") > 19_000 and time.time() - at < 40


@pytest.mark.parametrize("piece", ["secret_", "token", "aB3dE5gH", "password=abc ", "api_key: ", "AKIA", "0123456789abcdef", "bearer x1 "])
def test_long_odd_texts_for_secrets(piece):
    at = time.time()
    secret_scan.all_spans("token " + piece * (LONG // len(piece)), secret_scan.Novelty())
    assert time.time() - at < 10


def test_novel_spans_do_not_overlap():
    rnd = random.Random(12)
    bits = ["authorization_token_", "secret-", "bearer ", "Zk9vQ3xT7mWp2LrB8sYd4HnF6gJa1UeX", " ", "=", "\n", "api_key", "q7Wn", "AKIA", "deadbeef0123"]
    novelty = secret_scan.Novelty()
    for _ in range(300):
        t = "".join(rnd.choice(bits) for _ in range(rnd.randint(1, 25)))
        base, spans = secret_scan.all_spans(t, novelty)
        novel = [s for s in spans if s[1] == 3]
        assert all(a[2] <= b[0] for a, b in zip(novel, novel[1:]))
        assert set(base) <= set(spans) and not any(b[0] < n[2] and n[0] < b[2] for b in base for n in novel)
    assert [(s, e) for s, _, e in secret_scan.all_spans("authorization_token_Zk9vQ3xT7mWp2LrB8sYd4HnF6gJa1UeX", novelty)[1]] == [(20, 52)]


def brute_base(text):
    """The base spans by hand: no regular expression."""
    word = set("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_.=-")
    keys = ("password", "passwd", "secret", "token", "api_key", "apikey")
    low, out, i = "".join(c.lower() if c.isascii() else c for c in text), [], 0
    while i < len(text):
        k = next((k for k in keys if low.startswith(k, i)), None)
        j = i + len(k or "")
        if k:
            j += text[j : j + 1] in ("'", '"') and text[j : j + 1] != ""
            while text[j : j + 1] == " ":
                j += 1
            if text[j : j + 1] in (":", "="):
                j += 1
                while text[j : j + 1] == " ":
                    j += 1
                j += text[j : j + 1] in ("'", '"') and text[j : j + 1] != ""
                e = j
                while e < len(text) and text[e] in word:
                    e += 1
                if e > j:
                    if e - j >= 6:
                        out.append((i, 0, e))
                    i = e
                    continue
        i += 1
    for kind, first, alphabet, least in ((1, "AKIA", set("ABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789"), 20), (2, "", set("0123456789abcdef"), 24)):
        i = 0
        while i < len(text):
            e = i + len(first)
            if text.startswith(first, i):
                while e < len(text) and text[e] in alphabet:
                    e += 1
                if e > i + len(first):
                    if e - i >= least:
                        out.append((i, kind, e))
                    i = e
                    continue
            i += 1
    return sorted(out)


def test_base_spans_against_brute_force():
    rnd = random.Random(13)
    bits = ["password", "PassWd", "secret", "Token", "api_key", "APIKEY", "'", '"', " ", ":", "=", "abcdef12", "x", "AKIA", "Q7Z8X9W0Q7Z8X9W0", "0123456789abcdef", "é", "\n", "K"]
    for _ in range(4000):
        t = "".join(rnd.choice(bits) for _ in range(rnd.randint(0, 14)))
        assert secret_scan.base_spans(t) == brute_base(t), t


def test_odd_records():
    registry = chat_format.Registry()
    both = {"prompt": "p", "response": "r", "input": "unrelated"}
    layout = registry.layout(both)[1]
    assert layout.name == "prompt-response" and layout.turns(both) == [("user", "p"), ("assistant", "r")]
    assert registry.layout([1])[1] is None and registry.layout({"prompt": "p"})[1] is None
    odd = {"messages": "not a list"}
    assert registry.layout(odd)[1].turns(odd) == []


def test_odd_json_records(spark):
    rows = [(1, "{broken"), (2, "[]"), (3, json.dumps({"messages": [1, {"role": "user", "content": "x" * 500_000}]})), (None, None)]
    got = {r["conv_id"]: r for r in chat_format.format_records(spark.createDataFrame(rows, "conv_id long, record string")).collect()}
    assert [got[i]["layout"] for i in (1, 2, None)] == [None] * 3 and len(got[3]["formatted"]) > 500_000


def test_toxic_cut_is_chosen_without_the_documents_it_is_measured_on(spark):
    import numpy as np

    p, y = np.array([0.9, 0.8, 0.7, 0.2, 0.1]), np.array([True, True, False, False, False])
    assert ordinal_toxicity.best_cut(p, y) == pytest.approx(0.75)
    assert ordinal_toxicity.best_cut(p, ~y & False) == 0.5
    docs = frame(spark, ["vile vile", "calm", "vile", None, "calm sea"], [1, 2, 1, 3, 4])
    labels = spark.createDataFrame([(1, 0, 1), (1, 1, 1), (2, 1, 0), (3, None, 1), (4, 0, 0), (None, 1, 1), (5, 1, None)], "doc_id long, quality int, toxic int")
    m = ordinal_toxicity.fit_on(docs, labels)
    assert len(ordinal_toxicity.score(docs, m).collect()) == 5 and ordinal_toxicity.fit_on(docs.limit(0), labels).cut == 0.5


def test_oracle_of_runs_with_odd_texts(spark):
    texts = ["A b c. D e f! " * 5 + "end", "x\n\n  A  B c.\tD e f! a b c. d e f!\n a b c. d e f! a b c. d e f! A b c. D e f!  ok", None, "", ". . . .", "é" * 30, "no stop " * 30 + ".", "NO  stop " * 30 + ". more"]
    docs = frame(spark, texts)
    con = duckdb.connect()
    con.register("documents", docs.select("doc_id", "text").toPandas())
    want = sorted(con.sql(line_dedup.ORACLE).fetchall())
    got = sorted(tuple(r) for r in line_dedup.repeated_units(docs, "run", line_dedup.RUN_WORDS).collect())
    assert got == want and want
