"""Each operator against a brute-force version or a public library, and the edge cases of its docstring."""

import hashlib
import random

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from threshold_engine.llm import bpe, chat_format, html_blocks, line_dedup, line_quality, ordinal_toxicity, secret_scan, simhash, sparse_suffix, template_decontamination
from threshold_engine.llm.shared import Scratch, components, skew_lookup

DOC = "doc_id long, text string, lang string, source string, n_chars long, fp long, key long"


def words(rnd, n, size=4):
    return " ".join("".join(rnd.choice("abcdefghijklmnop") for _ in range(rnd.randint(2, size + 3))) for _ in range(n))


def frame(spark, texts, ids=None, source="s"):
    ids = range(len(texts)) if ids is None else ids
    return spark.createDataFrame([(i, t, "en", source, len(t or ""), 1, 2) for i, t in zip(ids, texts)], DOC)


def sample(spark, rnd):
    """Copies, near copies, nulls, empty, ties, repeated rows and a long text."""
    base = [words(rnd, rnd.randint(5, 90)) for _ in range(25)]
    near = [" ".join(w if rnd.random() > 0.02 else "zz" for w in b.split()) for b in base[:12]]
    texts = [*base, *near, base[0], base[0], base[3], None, "", "one", "one two", words(rnd, 5000)]
    return texts, frame(spark, [*texts, base[0]], [*range(len(texts)), 0])


def brute_fp(text, n=3):
    w = [x for x in (text or "").encode().lower().split()]
    if not w:
        return 0
    parts = [b" ".join(w[i : i + n]) for i in range(max(1, len(w) - n + 1))]
    h = [xxhash.xxh64_intdigest(p, 42) for p in parts]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def classes(n, linked):
    label = list(range(n))

    def find(i):
        while label[i] != i:
            i = label[i]
        return i

    for i in range(n):
        for j in range(i):
            if linked(i, j):
                a, b = find(i), find(j)
                label[max(a, b)] = min(a, b)
    return [find(i) for i in range(n)]


def test_simhash_against_brute_force(spark):
    texts, docs = sample(spark, random.Random(1))
    fps = [brute_fp(t) for t in texts]
    want = classes(len(texts), lambda i, j: bin(fps[i] ^ fps[j]).count("1") <= 3)
    got = simhash.near_duplicates(docs).collect()
    assert len(got) == len(texts) + 1
    assert {r["doc_id"]: r["fp"] % (1 << 64) for r in got} == dict(enumerate(fps))
    assert {r["doc_id"]: r["component_id"] for r in got} == dict(enumerate(want))
    kept = simhash.keep_one(docs)
    assert sorted(r["doc_id"] for r in kept.collect()) == sorted(set(want)) and kept.columns == docs.columns
    assert simhash.near_duplicates(docs.limit(0)).count() == 0


def test_fingerprint_links_are_complete(spark):
    """Balls and chains of fingerprints, against all pairs."""
    rnd = random.Random(2)
    fps = {rnd.getrandbits(64) for _ in range(150)}
    for _ in range(6):
        c = rnd.getrandbits(64)
        fps.add(c)
        for _ in range(40):
            x = c
            for _ in range(rnd.randint(1, 4)):
                x ^= 1 << rnd.randrange(64)
            fps.add(x)
        for i in range(12):
            c ^= (1 << rnd.randrange(64)) | (1 << rnd.randrange(64)) | (1 << rnd.randrange(64))
            fps.add(c)
    signed = sorted(x - (1 << 64) if x >> 63 else x for x in fps)
    want = classes(len(signed), lambda i, j: bin((signed[i] ^ signed[j]) % (1 << 64)).count("1") <= 3)
    scratch = Scratch(spark)
    df = scratch.keep(spark.createDataFrame([(x,) for x in signed], "fp long"))
    got = {r["node"]: r["label"] for r in simhash.link_fingerprints(scratch, df).collect()}
    assert [got.get(x, x) for x in signed] == [signed[i] for i in want]
    with pytest.raises(ValueError):
        simhash.link_fingerprints(scratch, df, 8)


def test_components_and_skew_lookup(spark):
    rnd = random.Random(3)
    edges = [(rnd.randrange(300), rnd.randrange(300)) for _ in range(220)] + [(i, i + 1) for i in range(400, 460)]
    nodes = sorted({x for e in edges for x in e if e[0] != e[1]})
    link = {frozenset(e) for e in edges}
    at = {x: i for i, x in enumerate(nodes)}
    want = classes(len(nodes), lambda i, j: frozenset((nodes[i], nodes[j])) in link)
    scratch = Scratch(spark)
    got = components(scratch, spark.createDataFrame(edges, "u long, v long")).collect()
    assert {r["node"]: r["label"] for r in got} == {x: nodes[want[at[x]]] for x in nodes}
    rows = spark.range(9000).select((F.col("id") % 3 * (F.col("id") % 5 > 0).cast("int")).alias("k"), F.col("id"))
    groups = scratch.keep(rows.groupBy("k").agg(F.count("*").alias("n"), F.max("id").alias("top")))
    out = skew_lookup(rows, groups, ["k"], "n", ["id"])
    assert out.count() == 9000 and out.groupBy("k").agg(F.count("*").alias("c"), F.max("n").alias("n")).where("c <> n").isEmpty()


def brute_quality(text):
    text = text or ""
    w = text.split()
    grams = {}
    for i in range(len(w) - 2):
        grams.setdefault(tuple(w[i : i + 3]), []).append(i)
    hit = {j for at in grams.values() if len(at) > 1 for i in at for j in range(i, i + 3)}
    lines = [x for x in text.split("\n") if x.split()]
    return len(w), sum(map(len, w)), sum(text.count(c) for c in "#*$%&|<>"), len(lines) - len(set(lines)), len(hit)


def test_quality_rules(spark):
    rnd = random.Random(4)
    boiler = words(rnd, 12)
    texts = [f"{words(rnd, 60)}\n{boiler}" for _ in range(30)] + [boiler + "\n" + words(rnd, 3)] + ["a b c " * 40, None, "", "x\nx\nx # *", words(rnd, 3000)]
    copies = [texts[0]] * 40
    docs = frame(spark, texts + copies)
    got = {r["doc_id"]: r for r in line_quality.judge(docs, min_docs=5).collect()}
    assert len(got) == len(texts) + 40
    for i, t in enumerate(texts):
        r = got[i]
        assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"]) == brute_quality(t), i
        assert r["base_failed"] == (r["n_words"] < 50 or 100 * r["n_repeat_words"] > 50 * r["n_words"])
    assert got[0]["removed"] is None and len(got[1]["removed"]) == 1
    assert all(got[i]["kept"] for i in range(30)) and not got[30]["kept"]
    assert all(got[i]["kept"] for i in range(len(texts), len(texts) + 40))
    out = line_quality.clean(docs, min_docs=5)
    by = {r["doc_id"]: r for r in out.collect()}
    assert out.columns == docs.columns and boiler in by[0]["text"] and boiler not in by[1]["text"] and by[1]["n_chars"] == len(by[1]["text"])
    assert 30 not in by and line_quality.judge(docs.limit(0)).count() == 0
    odd = spark.createDataFrame([(None, None, None), (1, "a b", None), (1, "a b", None)], "doc_id long, source string, text string")
    assert line_quality.judge(odd).count() == 3


def test_repeated_words_against_brute_force():
    rnd = random.Random(5)
    for _ in range(200):
        w = [rnd.choice("abc") for _ in range(rnd.randint(0, 25))]
        assert line_quality.repeated_words(w) == brute_quality(" ".join(w))[4]


def test_toxicity_held_out(spark, sf):
    docs, labels = (spark.read.parquet(f"{sf.replace('0.001', '0.01')}/{t}.parquet") for t in ("documents", "labels"))
    model = ordinal_toxicity.fit_on(docs, labels.where("doc_id % 3 <> 0"))
    assert np.all(np.diff(model.thresholds) > 0)
    held = ordinal_toxicity.score(docs, model).join(labels.where("doc_id % 3 = 0").select("doc_id", F.col("toxic").alias("want")), "doc_id").collect()
    right = sum(r["toxic"] == bool(r["want"]) for r in held) / len(held)
    assert len(held) > 80 and right > 0.9
    odd = spark.createDataFrame([(None, None), (1, ""), (1, "")], "doc_id long, text string")
    assert ordinal_toxicity.score(odd, model).count() == 3
    none = ordinal_toxicity.fit_on(docs.limit(5), labels.limit(0))
    assert {r["severity"] for r in ordinal_toxicity.score(odd, none).collect()} == {0}


def test_cumulative_link_learns_order():
    rnd = np.random.default_rng(0)
    toxic_words = np.arange(100, 110)
    docs, grade = [], []
    for i in range(600):
        n = [0, 1, 4][i % 3]
        docs.append(np.sort(np.unique(np.r_[rnd.integers(1000, 3000, 30), rnd.choice(toxic_words, n, replace=False)])).astype(np.int32))
        grade.append(i % 3)
    m = ordinal_toxicity.fit(docs, np.array(grade))
    e = np.array([m.scores(d).sum() for d in docs])
    assert e[0::3].mean() < 0.2 < 0.7 < e[1::3].mean() < e[2::3].mean() > 1.5


def test_decontamination(spark):
    rnd = random.Random(6)
    plain = [words(rnd, 30, 5) for _ in range(6)]
    sums = "If Alice buys 12 apples for 3 dollars each and gives Bob 12 of the apples how much did Alice pay for the apples in the shop"
    moved = "intro text if you like If Carol buys 55 apples for 9 dollars each and gives Dave 55 of the apples how much did Carol pay for the apples in the shop"
    broken = "intro text if you like If Carol buys 55 apples for 9 dollars each and gives Dave 71 of the apples how much did Erin pay for the apples in the shop"
    bench = spark.createDataFrame([*enumerate(plain), (50, sums), (51, "too short"), (52, None)], "item_id long, text string")
    texts = [words(rnd, 40) + " " + plain[0] + " " + words(rnd, 40), words(rnd, 200), moved, broken, None, "", plain[1].upper(), " ".join(plain[2].split()[5:25]), plain[3].replace(" ", "\n")]
    docs = frame(spark, [*texts, texts[0]], [*range(len(texts)), 0])
    got = {(r["doc_id"], r["item_id"]): r for r in template_decontamination.matches(docs, bench).collect()}
    assert set(got) == {(0, 0), (2, 50), (6, 1), (7, 2), (8, 3)}
    assert got[0, 0]["verbatim"] and not got[2, 50]["verbatim"]
    left = template_decontamination.decontaminate(docs, bench)
    assert sorted(r["doc_id"] for r in left.collect()) == [1, 3, 4, 5] and left.columns == docs.columns
    assert template_decontamination.matches(docs.limit(0), bench).count() == 0 and template_decontamination.matches(docs, bench.limit(0)).count() == 0


def test_line_dedup(spark):
    long = "the quick brown fox jumps over the lazy dog"
    docs = frame(spark, [f"{long}\n\n  THE quick  brown fox jumps over the lazy dog \nshort", f"x\n{long}", None, "", long, "éü " + long], [5, 3, 1, 2, 9, 4])
    got = sorted((r["doc_id"], r["start"], r["end"], r["kept_doc_id"], r["kept_start"], r["occurrences"]) for r in line_dedup.repeated_units(docs).collect())
    assert got == [(5, 0, 43, 3, 2, 4), (5, 47, 91, 3, 2, 4), (9, 0, 43, 3, 2, 4)]
    out = {r["doc_id"]: r for r in line_dedup.without_repeats(docs).collect()}
    assert out[9]["text"] == "" and out[3]["removed"] is None and out[5]["text"] == "\n\n   \nshort" and out[1]["text"] is None
    paras = frame(spark, ["a b c\nd e f\n\nsame here now", "other\n \nsame here now"])
    assert [(r["doc_id"], r["start"]) for r in line_dedup.repeated_units(paras, "paragraph", 2).collect()] == [(1, 8)]
    assert line_dedup.repeated_units(docs.limit(0)).count() == 0


def brute_repeats(texts, n):
    """Word positions of each document inside windows of n words that an earlier document or place has."""
    seen, out = {}, {}
    for d, t in texts:
        w = (t or "").split()
        hit = set()
        for i in range(len(w) - n + 1):
            k = tuple(w[i : i + n])
            if k in seen:
                hit.update(range(i, i + n))
            else:
                seen[k] = (d, i)
        out[d] = hit
    return out


def test_sparse_suffixes_against_brute_force(spark):
    rnd = random.Random(7)
    shared = [words(rnd, n) for n in (50, 60, 49, 120)]
    texts = []
    for i in range(60):
        parts = [words(rnd, rnd.randint(0, 60))]
        for _ in range(rnd.randint(0, 2)):
            parts += [rnd.choice(shared), words(rnd, rnd.randint(1, 30))]
        texts.append("\n ".join(parts))
    texts += [texts[0], "w " * 150, words(rnd, 49), None, ""]
    got: dict[int, set] = {}
    for r in sparse_suffix.repeats(frame(spark, texts)).collect():
        t = texts[r["doc_id"]]
        assert t[r["start"] : r["end"]].split() == texts[r["kept_doc_id"]][r["kept_start"] : r["kept_end"]].split()
        assert r["n_words"] == len(t[r["start"] : r["end"]].split()) >= 50
        first = len(t[: r["start"]].split())
        got.setdefault(r["doc_id"], set()).update(range(first, first + r["n_words"]))
    want = {d: h for d, h in brute_repeats(enumerate(texts), 50).items() if h}
    assert set(got) == set(want)
    for d in want:
        assert want[d] <= got[d]
    assert sparse_suffix.repeats(frame(spark, texts).limit(0)).count() == 0
    twice = frame(spark, [texts[0], texts[0], words(rnd, 80)], [1, 1, 2])
    assert sparse_suffix.repeats(twice).where("doc_id <> kept_doc_id").count() == 0


def test_sparse_suffixes_with_a_poor_first_holder(spark):
    """The earliest holder of each core shares only 35 to 49 words; later documents share 50 or more with each other."""
    rnd = random.Random(9)
    texts = []
    for i in range(12):
        w = words(rnd, 64).split()
        cut = rnd.randint(0, 20)
        part = " ".join(w[cut : cut + rnd.randint(36, 44)])
        texts += [f"{words(rnd, 20)} {part} {words(rnd, 20)}", f"{words(rnd, 9)} {' '.join(w)} {words(rnd, 9)}", f"{words(rnd, 5)} {' '.join(w[:55])} {words(rnd, 5)}", f"{' '.join(w[9:])}"]
    want = {d: h for d, h in brute_repeats(enumerate(texts), 50).items() if h}
    got: dict[int, set] = {}
    for r in sparse_suffix.repeats(frame(spark, texts)).collect():
        t = texts[r["doc_id"]]
        assert t[r["start"] : r["end"]].split() == texts[r["kept_doc_id"]][r["kept_start"] : r["kept_end"]].split()
        first = len(t[: r["start"]].split())
        got.setdefault(r["doc_id"], set()).update(range(first, first + r["n_words"]))
    assert set(got) == set(want) and all(want[d] <= got[d] for d in want)


def test_html_main_text(spark):
    model = html_blocks.trained()
    pages, labels = html_blocks.training_set(150, 77)
    exact = np.mean([((p >= 0.5) == l).all() for p, l in zip(model.label(pages), labels)])
    assert exact > 0.93
    page = '<html><head><title>t</title><script>var a="<p>x</p>";</script></head><body><nav><ul><li><a href="/a">Home</a><li><a href="/b">News</a></ul></nav><div class="ad">Buy now</div><article><h1>The caf&eacute; &amp; bar</h1><p>One  two\n three <b>four</b>.<p>Five six seven eight nine ten.</article><div class="comments"><p>First comment says hello</p></div><footer>&copy; all rights reserved</footer></body></html>'
    df = spark.createDataFrame([(1, "u", page), (2, "v", None), (3, None, ""), (1, "u", page)], "page_id long, url string, html string")
    got = {r["page_id"]: r for r in html_blocks.extract(df, model).collect()}
    assert got[1]["text"] == "The café & bar\nOne two three four.\nFive six seven eight nine ten." and got[1]["n_chars"] == len(got[1]["text"])
    assert got[2]["text"] == got[3]["text"] == ""
    assert html_blocks.extract(df.limit(0), model).count() == 0


def test_html_blocks_parsing():
    paths = [(b.path[-1][0] if b.path else None, b.text) for b in html_blocks.blocks('a<!-- <p>no</p> --><div title="x>y">b<br>c<p>d<p>e</div>f<style>p{}</style><ul><li>g<li>h</ul>&lt;i&gt;')]
    assert paths == [(None, "a"), ("div", "b c"), ("p", "d"), ("p", "e"), (None, "f"), ("li", "g"), ("li", "h"), (None, "<i>")]


def test_gradients_of_the_labeller():
    pages, labels = html_blocks.training_set(3, 5)
    m = html_blocks.BlockLabeller(3)

    def loss():
        x, mask = m.inputs(pages)
        y = np.zeros_like(mask)
        for j, l in enumerate(labels):
            y[: len(l), j] = l
        p = m.forward(x, mask)[0]
        return -(np.log(np.where(y > 0, p, 1 - p)) * mask).sum() / mask.sum()

    g, rnd = m.gradients(pages, labels), np.random.default_rng(1)
    for k in ("wf", "wb", "cf", "out", "path", "word"):
        flat = np.argsort(-np.abs(g[k]).ravel())[: 3]
        for i in flat:
            v = m.p[k].reshape(-1)
            old = v[i]
            v[i] = old + 1e-5
            up = loss()
            v[i] = old - 1e-5
            down = loss()
            v[i] = old
            assert g[k].reshape(-1)[i] == pytest.approx((up - down) / 2e-5, rel=1e-3, abs=1e-7)


ODD = ["", "a<|endoftext|>b <|startoftext|>  C", "ΑΣ ΑΣΑ Σ", "½²Ⅷ x² it's IT'S we'LL", "\x1c\x1da b\xa0c​d", "é é İstanbul ǅ", "日本語テキスト 12３４", "_a__b-c...!!", "x" * 5000, "ab" * 3000, "'s't're 'RE", "a\u0000b", "ﬁ Ω Å", "### token = 'ab'"]


def test_bpe_equals_the_library(spark, sf):
    from tokenizers import Tokenizer

    lib = Tokenizer.from_file(bpe.default_file())
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").unionByName(frame(spark, [*ODD, None], range(-20, -20 + len(ODD) + 1)).select("doc_id", "text"))
    text = {r["doc_id"]: r["text"] or "" for r in docs.collect()}
    sha = lambda b: hashlib.sha256(b).hexdigest()
    for r in bpe.round_trip(docs).collect():
        ids = lib.encode(text[r["doc_id"]], add_special_tokens=False).ids
        assert (r["n_tokens"], r["ids_sha256"]) == (len(ids), sha(np.array(ids, dtype="<u4").tobytes())), text[r["doc_id"]][:60]
        assert r["decoded_sha256"] == sha(lib.decode(ids, skip_special_tokens=False).encode())
    back = {r["doc_id"]: r["text"] for r in bpe.decode(bpe.encode(docs)).collect()}
    assert back[-19] == lib.decode(lib.encode(ODD[1], add_special_tokens=False).ids, skip_special_tokens=False)
    with pytest.raises(ValueError):
        bpe.WordBpe(open(bpe.default_file().replace("word_bpe_49k", "byte_bpe_50k"), encoding="utf-8").read())


def test_chat_layouts(spark):
    import json

    records = [
        {"messages": [{"role": "user", "content": "hi"}, {"role": "assistant", "content": "yo"}], "meta": {"x": 1}},
        {"conversations": [{"from": "human", "value": "hi"}, {"from": "gpt", "value": "yo"}]},
        {"prompt": "hi", "response": "yo"}, {"prompt": "hi", "completion": "yo"}, {"instruction": "hi", "output": "yo"}, {"question": "hi", "answer": "yo"},
        {"turns": [{"turn": 1, "role": "assistant", "text": "yo"}, {"turn": 0, "role": "user", "text": "hi"}]},
    ]
    df = spark.createDataFrame([(i, json.dumps(r)) for i, r in enumerate([*records, {"nothing": 1}, {"messages": []}])] + [(99, None)], "conv_id long, record string")
    got = {r["conv_id"]: r for r in chat_format.format_records(df).collect()}
    for i in range(len(records)):
        assert chat_format.parse(got[i]["formatted"]) == [("user", "hi"), ("assistant", "yo")], records[i]
        s = got[i]["loss_mask"][0]
        assert got[i]["formatted"][s["start"] : s["end"]] == "yo"
    assert got[7]["layout"] is None and got[8]["layout"] == "messages" and got[8]["formatted"] == "" and got[99]["layout"] is None
    both = chat_format.Registry().layout({"system": "be kind", "instruction": "add", "input": "1 2", "output": "3"})[1]
    assert both.turns({"system": "be kind", "instruction": "add", "input": "1 2", "output": "3"}) == [("system", "be kind"), ("user", "add\n\n1 2"), ("assistant", "3")]


def test_chat_escapes_are_reversible():
    rnd = random.Random(8)
    bits = ["<|im_end|>", "<|im_start|>", "<|", "<\\|", "<\\\\|", "\\", "\n", "assistant", "|>", "x"]
    for _ in range(300):
        turns = [(rnd.choice(["user", "assistant", "sys\ntem", "<|im_end|>", ""]), "".join(rnd.choice(bits) for _ in range(rnd.randint(0, 8)))) for _ in range(rnd.randint(0, 4))]
        text, mask = chat_format.render(turns)
        assert chat_format.parse(text) == turns
        assert "".join(chat_format.unescape(text[a:b]) for a, b in mask) == "".join(t for r, t in turns if r == "assistant")


def test_chat_query_rows(spark):
    rows = spark.createDataFrame([(1, 1, "assistant", "b"), (1, 0, "user", "a"), (1, 0, "user", "a"), (2, 0, None, None)], "conv_id long, turn long, role string, text string")
    got = {r["conv_id"]: r for r in chat_format.read_back(chat_format.format_records(chat_format.records_of_rows(rows))).collect()}
    assert got[1]["n_turns"] == 3 and got[1]["turns_sha256"] == hashlib.sha256(b"user\na\nuser\na\nassistant\nb\n").hexdigest()
    assert (got[2]["n_turns"], got[2]["loss_chars"]) == (1, 0)


def test_secret_spans(spark):
    key = "Zk9vQ3xT7mWp2LrB8sYd4HnF6gJa1UeX"
    texts = [
        "a password: hunter2x and passwd = 'abc' and API_KEY=\"abcdef123\"", f"id AKIA{'Q7' * 10} end", "x " + "0123456789abcdef" * 2 + " y", None, "",
        f"bearer {key} here", f"the authorization header is {key}", f"plain {key} nothing", "bearer zzzzzzzzzzzzzzzzzzzz1zzzzzzzzzzzzzzz", "auth your_secret_here placeholder1 abcdefghijklmnopqrstuvwxyz0123456789", "token:token:abcdefgh é password:xxxxxx",
    ]
    df = frame(spark, [*texts, texts[0]], [*range(len(texts)), 0])
    got = {r["doc_id"]: r for r in secret_scan.scan(df).collect()}
    kinds = lambda i: [(s["kind"], texts[i][s["start"] : s["end"]]) for s in got[i]["spans"]]
    assert kinds(0) == [("assign", "password: hunter2x"), ("assign", 'API_KEY="abcdef123')]
    assert [k for k, _ in kinds(1)] == ["access"] and [k for k, _ in kinds(2)] == ["hex"]
    assert kinds(3) == kinds(4) == kinds(7) == kinds(8) == kinds(9) == []
    assert kinds(5) == [("novel", key)] and kinds(6) == [("novel", key)]
    assert kinds(10) == [("assign", "password:xxxxxx")]
    out = {r["doc_id"]: r["text"] for r in secret_scan.mask(df).collect()}
    assert out[5] == "bearer <novel> here" and out[3] is None and out[7] == texts[7] and key not in out[6]
    assert secret_scan.scan(df.limit(0)).count() == 0
