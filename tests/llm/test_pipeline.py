"""The pipeline's stages against plain Python versions, and the queries' oracles."""

import duckdb
import pytest

import corpus_pipeline
from test_near_copies import shingles, similarity
from test_operators import classes
from threshold_engine.llm import bpe, line_quality, queries, secret_scan, template_decontamination


def test_stages(spark, sf):
    bench = spark.read.parquet(f"{sf}/benchmark.parquet")
    docs = spark.read.parquet(f"{sf}/documents.parquet").cache()
    ids = lambda df: {r["doc_id"] for r in df.select("doc_id").collect()}
    want = docs
    for name, stage in corpus_pipeline.STAGES:
        got = stage(spark, want, sf).cache()
        before = {r["doc_id"]: r["text"] for r in want.collect()}
        if name == "quality":
            assert ids(got) == {r["doc_id"] for r in line_quality.judge(want).where("kept").collect()}
        elif name == "near_duplicates":
            order = sorted(before)
            sets = [shingles(before[d]) for d in order]
            least = classes(len(order), lambda i, j: similarity(sets[i], sets[j]) >= 0.8)
            assert ids(got) == {order[i] for i in least} != set(order)
        elif name == "decontamination":
            assert ids(got) == ids(want) - {r["doc_id"] for r in template_decontamination.matches(want, bench).collect()}
            for item in (r["text"] for r in bench.collect()):
                assert not any(item in t for t in (r["text"] for r in got.collect()))
        elif name == "secrets":
            novelty = secret_scan.Novelty()
            assert ids(got) == ids(want)
            assert not any(secret_scan.base_spans(r["text"]) for r in got.collect())
            assert all(r["text"] == before[r["doc_id"]] for r in got.collect() if not secret_scan.all_spans(before[r["doc_id"]], novelty)[1])
        else:
            model = bpe.WordBpe(open(bpe.default_file(), encoding="utf-8").read())
            assert {r["doc_id"]: bytes(r["ids"]) for r in got.collect()} == {d: model.encode(t) for d, t in before.items()}
        if name != "encoding":
            assert got.columns == docs.columns
        want = got
    final = corpus_pipeline.run(spark, sf)
    assert sorted((r["doc_id"], bytes(r["ids"])) for r in final.collect()) == sorted((r["doc_id"], bytes(r["ids"])) for r in want.collect())


@pytest.mark.parametrize("name", sorted(queries.ORACLES))
def test_oracles(spark, sf, name):
    con = duckdb.connect()
    for t in ("documents", "conversations"):
        con.sql(f"create view {t} as select * from '{sf}/{t}.parquet'")
    want = con.sql(queries.ORACLES[name]).df()
    got = queries.QUERIES[name](spark, sf).toPandas()
    cols = sorted(got.columns)
    assert cols == sorted(want.columns)
    norm = lambda df: sorted(repr([v.item() if hasattr(v, "item") else v for v in r]) for r in df[cols].itertuples(index=False))
    assert norm(got) == norm(want)


def test_entry_has_every_query():
    import __spark_entry__

    names = __spark_entry__.queries()
    assert "pipeline" in names
    for n in range(1, 11):
        assert any(q.startswith(f"op{n}_") for q in names)
