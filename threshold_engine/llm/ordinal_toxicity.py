"""Toxicity by cumulative-link ordinal regression over sparse text features.

P(grade >= k) = sigmoid(w . x - t_k): one weight vector for all ordered thresholds t_1 < t_2 < ...; the output is the
expected severity, the sum of these probabilities. Features are the distinct hashed words of a text and their leading
and trailing letters. Grades come from the labels alone: 0 is not toxic, 1 is toxic, 2 is toxic and of low quality
(quality 0). From which P(grade >= 1) on a text counts as toxic is chosen on a fifth of the training documents that a
first fit doesn't see.

The model is fitted on at most MAX_FIT labelled documents, those with the least hash of doc_id.

Edge cases: a null or wordless text has the bare thresholds' probabilities; a null doc_id keeps its row; label rows
without doc_id or toxic are left out, repeated ones count once with the worst grade, a null quality is no low one;
without both classes among the labels severity is 0 everywhere; without grade 2 its threshold is out of reach; whole
texts are read; empty tables give empty results; extra columns are ignored.
"""

from __future__ import annotations

import re
import zlib
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import Scratch, map_rows

BUCKETS, MAX_FIT, GRADES = 1 << 18, 6000, 3
#: What each threshold counts in the fit: the higher one splits the toxic documents by a label that says little about their words.
LINK_SHARES = np.array([1.0, 0.05])
_WORD = re.compile(r"[^\W\d_]+")


def features(text: str | None, memory: dict[str, tuple[int, ...]]) -> np.ndarray:
    """Sorted distinct buckets of the whole text."""
    got: set[int] = set()
    for w in set(_WORD.findall((text or "").lower())):
        f = memory.get(w)
        if f is None:
            if len(memory) > 300_000:
                memory.clear()
            names = [f"w:{w}", *(f"{k}:{w[:k]}" for k in (4, 5, 6) if len(w) > k), *(f"-{k}:{w[-k:]}" for k in (5,) if len(w) > k)]
            memory[w] = f = tuple(zlib.crc32(n.encode()) % BUCKETS for n in names)
        got.update(f)
    return np.fromiter(sorted(got), dtype=np.int32, count=len(got))


def _sigmoid(x):
    return 1 / (1 + np.exp(-np.clip(x, -40, 40)))


@dataclass
class CumulativeLink:
    """weights over BUCKETS, shared by the ordered thresholds."""

    buckets: np.ndarray  # sorted, those with a weight
    weights: np.ndarray
    thresholds: np.ndarray
    cut: float = 0.5  # P(grade >= 1) from which on a text is toxic

    def scores(self, x: np.ndarray) -> np.ndarray:
        """P(grade >= k) for k = 1.. of one document's buckets."""
        i = np.searchsorted(self.buckets, x)
        i[i == len(self.buckets)] = 0
        z = self.weights[i][self.buckets[i] == x].sum() if len(self.buckets) else 0.0
        return _sigmoid(z - self.thresholds)


def pick_buckets(docs: list[np.ndarray], toxic: np.ndarray, least_docs: int = 3, most: int = 4096) -> np.ndarray:
    """Buckets by how far their rates in toxic and other documents lie apart (z score)."""
    n1, n0 = int(toxic.sum()), int((~toxic).sum())
    c1 = np.bincount(np.concatenate([d for d, t in zip(docs, toxic) if t]), minlength=BUCKETS)
    c0 = np.bincount(np.concatenate([d for d, t in zip(docs, toxic) if not t] or [np.empty(0, np.int32)]), minlength=BUCKETS)
    both = (c1 + c0) / (n1 + n0)
    z = (c1 / n1 - c0 / n0) / np.sqrt(np.maximum(both * (1 - both), 1e-9) * (1 / n1 + 1 / n0))
    z[c1 + c0 < least_docs] = 0
    chosen = np.sort(np.argsort(-np.abs(z), kind="stable")[:most])
    return chosen[np.abs(z[chosen]) > 3].astype(np.int32)


def fit(docs: list[np.ndarray], grade: np.ndarray, rounds: int = 300, rate: float = 0.1, ridge: float = 1e-4) -> CumulativeLink:
    """Proportional-odds fit by Adam on all rows at once: the thresholds' log likelihoods summed by LINK_SHARES."""
    grade = np.asarray(grade).astype(int)
    toxic = grade > 0
    if not toxic.any() or toxic.all():
        return CumulativeLink(np.empty(0, np.int32), np.empty(0), np.full(GRADES - 1, 40.0))
    buckets = pick_buckets(docs, toxic)
    cols = [np.searchsorted(buckets, d[np.isin(d, buckets)]) for d in docs]
    row = np.repeat(np.arange(len(cols)), [len(c) for c in cols])
    col = np.concatenate(cols) if cols else np.empty(0, int)
    w, n = np.zeros(len(buckets)), len(docs)
    share = [max(1e-4, (grade >= k).mean()) for k in range(1, GRADES)]
    t0 = -np.log(share[0] / (1 - share[0]))
    theta = np.concatenate([w, [t0], np.log(np.maximum(np.diff([-np.log(s / (1 - s)) for s in share]), 0.1))])
    m, v = np.zeros_like(theta), np.zeros_like(theta)
    y = np.stack([grade >= k for k in range(1, GRADES)], 1).astype(float)
    for step in range(1, rounds + 1):
        w, cuts = theta[: len(w)], theta[len(w)] + np.concatenate([[0], np.cumsum(np.exp(theta[len(w) + 1 :]))])
        z = np.bincount(row, weights=w[col], minlength=n)
        p = _sigmoid(z[:, None] - cuts)  # P(grade >= k)
        dz_k = LINK_SHARES * (y - p)
        dz = dz_k.sum(1)
        g_w = np.bincount(col, weights=dz[row], minlength=len(w)) / n - ridge * w
        g_cut = -dz_k.sum(0) / n
        g = np.concatenate([g_w, [g_cut.sum()], [g_cut[i + 1 :].sum() * np.exp(theta[len(w) + 1 + i]) for i in range(GRADES - 2)]])
        m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
        theta = theta + rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8)
    cuts = theta[len(w)] + np.concatenate([[0], np.cumsum(np.exp(theta[len(w) + 1 :]))])
    return CumulativeLink(buckets, theta[: len(w)], cuts)


def best_cut(p: np.ndarray, toxic: np.ndarray) -> float:
    """The cut with the best F1, in the middle of the gap it falls into; 0.5 without a toxic document."""
    if not toxic.any():
        return 0.5
    order = np.argsort(-p, kind="stable")
    hit = np.cumsum(toxic[order])
    f1 = 2 * hit / (np.arange(1, len(p) + 1) + toxic.sum())
    f1[:-1][p[order][:-1] == p[order][1:]] = 0  # a cut lies between different values only
    i = int(np.argmax(f1))
    below = p[order][i + 1] if i + 1 < len(p) else 0.0
    return float((p[order][i] + below) / 2)


def fit_with_cut(docs: list[np.ndarray], grade: np.ndarray, fold: np.ndarray) -> CumulativeLink:
    """The model of all documents, with the cut that a model of the others gets on those where fold is set."""
    model = fit(docs, grade)
    inner = fit([d for d, f in zip(docs, fold) if not f], grade[~fold])
    p = np.array([inner.scores(d)[0] for d, f in zip(docs, fold) if f])
    model.cut = best_cut(p, grade[fold] > 0) if len(p) else 0.5
    return model


def fit_on(docs: DataFrame, labels: DataFrame, max_fit: int = MAX_FIT) -> CumulativeLink:
    """The model of a bounded sample of labelled documents; only their feature buckets come to the driver."""
    scratch = Scratch(docs.sparkSession)
    low = F.col("quality") == 0 if "quality" in labels.columns else F.lit(False)
    grade = F.when(F.col("toxic") <= 0, 0).when(low, 2).otherwise(1)
    pool = labels.where("doc_id is not null and toxic is not null").groupBy("doc_id").agg(F.max(grade).alias("grade"))
    sample = scratch.keep(pool.orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_fit))

    def run(batches):
        memory: dict = {}
        for b in batches:
            yield pd.DataFrame({"doc_id": b["doc_id"], "grade": b["grade"], "x": [features(t, memory).tobytes() for t in b["text"]]})

    # of rows that share an id the one with the least text hash, so the sample is bounded by max_fit whatever the documents hold
    one = docs.select("doc_id", "text").join(F.broadcast(sample), "doc_id").groupBy("doc_id", "grade").agg(F.min_by("text", F.struct(F.xxhash64("text"), F.length("text"))).alias("text"))
    rows = map_rows(one, run, "doc_id long, grade int, x binary")
    got = sorted((r["doc_id"], r["grade"], bytes(r["x"])) for r in rows.collect())
    fold = np.array([zlib.crc32(str(d).encode()) % 5 == 0 for d, _, _ in got], dtype=bool)
    return fit_with_cut([np.frombuffer(x, dtype=np.int32) for _, _, x in got], np.array([g for _, g, _ in got], dtype=int), fold)


def score(docs: DataFrame, model: CumulativeLink, cut: float | None = None) -> DataFrame:
    """doc_id, p_toxic, p_severe, expected_severity, severity (nearest grade) and toxic for every row of docs (doc_id, text)."""
    sent = docs.sparkSession.sparkContext.broadcast(model)
    least = model.cut if cut is None else cut

    def run(batches):
        memory: dict = {}
        for b in batches:
            p = np.array([sent.value.scores(features(t, memory)) for t in b["text"]]).reshape(-1, GRADES - 1)
            e = p.sum(1)
            toxic = p[:, 0] >= least
            # the nearest grade, and at least 1 where the text counts as toxic, 0 where it doesn't
            nearest = np.where(toxic, np.maximum(1, np.floor(e + 0.5)), 0).astype(np.int32)
            yield pd.DataFrame({"doc_id": b["doc_id"], "p_toxic": p[:, 0], "p_severe": p[:, 1], "expected_severity": e, "severity": nearest, "toxic": toxic})

    return map_rows(docs.select("doc_id", "text"), run, "doc_id long, p_toxic double, p_severe double, expected_severity double, severity int, toxic boolean")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("documents", "labels"))
    return score(docs, fit_on(docs, labels))
