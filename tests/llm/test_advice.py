"""Cases that earlier forms of the operators lost."""

import hashlib
import random

from test_operators import frame, words

from threshold_engine.llm import chat_format, line_quality, queries, secret_scan, template_decontamination


def test_short_lines_are_repeats_too(spark, tmp_path):
    frame(spark, ["one two three\nrest of it", "x\nOne  two three", "share"], [1, 2, 3]).write.parquet(f"{tmp_path}/documents.parquet")
    got = queries.QUERIES["op5_line_dedup_every_line"](spark, str(tmp_path)).collect()
    assert [(r["doc_id"], r["start"], r["end"], r["n_words"], r["kept_doc_id"]) for r in got] == [(2, 2, 16, 3, 1)]


def test_turns_without_a_number(spark):
    rows = spark.createDataFrame([(1, None, "user", "a"), (1, None, "assistant", "b")], "conv_id long, turn long, role string, text string")
    got = chat_format.read_back(chat_format.format_records(chat_format.records_of_rows(rows))).first()
    assert (got["n_turns"], got["loss_chars"]) == (2, 1)
    assert got["turns_sha256"] == hashlib.sha256(b"assistant\nb\nuser\na\n").hexdigest()


def test_hot_hosts_and_copies_have_a_fixed_limit(spark):
    rnd = random.Random(12)
    line = words(rnd, 9)
    copy = words(rnd, 60)
    texts = [f"{words(rnd, 60)}\n{line if i < 8 else words(rnd, 9)}" for i in range(40)] + [copy] * 8
    got = {r["doc_id"]: r for r in line_quality.judge(frame(spark, texts), min_docs=10, share=0.5, max_docs=6).collect()}
    assert [i for i in range(40) if got[i]["removed"]] == list(range(1, 8))
    assert [i for i in range(40, 48) if got[i]["kept"]] == [40]
    got = line_quality.judge(frame(spark, texts), min_docs=10, share=0.5, max_docs=8).where("removed is not null")
    assert got.count() == 0


def test_repeated_keys_and_small_alphabets_are_secrets():
    rnd, novelty = random.Random(13), secret_scan.Novelty()
    key = "".join(rnd.choice("ABCDEFGHIJKLMNOPabcdefghijklmnop0123456789") for _ in range(39)) + "7"
    text = f"bearer {key} in the config,\nbearer {key} in the example"
    at = text.index(key, 20)
    assert secret_scan.all_spans(text, novelty)[1] == [(7, 3, 47), (at, 3, at + 40)]
    hexes = "bearer " + "".join(rnd.choice("0123456789ABCDEF") for _ in range(512))
    assert secret_scan.all_spans(hexes, novelty)[1] == [(7, 3, 519)]
    assert secret_scan.without_copies("my prod_database_host_ and", "prod_database_host_12") == "my prod_database_host_ and"


def test_renamed_questions(spark):
    first = "Maria buys 5 red pens at noon. Maria gives 2 pens to a friend. Maria then sells 3 more pens. How many pens are left over now"
    away = "they walk from the old station in Paris to the river and then take a slow boat back to the hotel near Paris again"
    bench = spark.createDataFrame([(1, first), (2, away)], "item_id long, text string")
    texts = [first.replace("Maria", "Jonas").replace("5", "8"), away.replace("Paris", "New York"), first.replace("Maria then", "Otto then").replace("Maria", "Jonas"), words(random.Random(14), 80)]
    got = {(r["doc_id"], r["item_id"]) for r in template_decontamination.matches(frame(spark, texts), bench).collect()}
    assert got == {(0, 1), (1, 2)}
