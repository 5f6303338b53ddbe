"""Near copies against all pairs."""

import random

import corpus_pipeline
from test_operators import classes, frame, words
from threshold_engine.llm import simhash_sets


def shingles(text, n=5):
    w = (text or "").lower().split()
    return {tuple(w[i : i + n]) for i in range(max(1, len(w) - n + 1))}


def similarity(a, b):
    return len(a & b) / len(a | b)


def edited(rnd, text, share):
    return " ".join(w if rnd.random() > share else "zz" for w in text.split())


def test_near_duplicates_stage_against_all_pairs(spark):
    rnd = random.Random(11)
    texts = []
    for i in range(25):
        base = words(rnd, rnd.randint(40, 300))
        texts += [base, *(edited(rnd, base, share) for share in (0.01, 0.02, 0.03, 0.05))]
    walk = words(rnd, 200)
    for _ in range(8):
        texts.append(walk := edited(rnd, walk, 0.015))
    texts += [texts[0], texts[0].upper(), None, "", " \n", "one two", "One  two", "one three"]
    sets = [shingles(t) for t in texts]
    near = [similarity(a, b) for i, a in enumerate(sets) for b in sets[:i] if 0.8 <= similarity(a, b) < 1]
    assert len(near) > 20
    want = set(classes(len(texts), lambda i, j: similarity(sets[i], sets[j]) >= 0.8))
    docs = frame(spark, [*texts, texts[0]], [*range(len(texts)), 0])
    stage = dict(corpus_pipeline.STAGES)["near_duplicates"]
    got = stage(spark, docs, None)
    assert sorted(r["doc_id"] for r in got.collect()) == sorted(want) and got.columns == docs.columns
    for limits in ({"most_paired": 1}, {"most_broadcast": 0}):
        assert sorted(r["doc_id"] for r in simhash_sets.keep_one(docs, **limits).collect()) == sorted(want)
    loose = frame(spark, [texts[0], texts[0], texts[5]], [None, None, 3])
    assert sorted(str(r["doc_id"]) for r in stage(spark, loose, None).collect()) == ["3", "None"]
    assert stage(spark, docs.limit(0), None).count() == 0
