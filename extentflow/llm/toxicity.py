"""Severity of toxic text by cumulative-link ordinal regression on sparse word features.

Grades 0..K-1 are ordered; P(grade >= k) = sigmoid(w . x - t[k-1]) with one weight vector w for all grades and rising
thresholds t. The expected severity of a text is the sum of these probabilities over k. Features say which words occur in a text, and
which word beginnings of 5 to 8 letters occur in it once, twice, three or five times (insults are inflected). The model is fitted on at most ``max_train`` labelled rows, those with the smallest hash of
their id; the vocabulary is the ``max_features`` features whose presence differs most between grades in these rows. Both
bounds are parameters, so model and driver work are the same at any corpus size; scoring reads every whole text.
"""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import scratch

MAX_TRAIN, MAX_FEATURES, LEAST_COUNT, LEAST_Z = 10_000, 2048, 5, 4.0
STEMS, TIMES = (5, 6, 7, 8), (1, 2, 3, 5)
REJECT_AT = 0.3
_LETTERS = bytes(c + 32 if 65 <= c <= 90 else c if 97 <= c <= 122 or c >= 128 else 32 for c in range(256))


def words_of(text: str | None) -> Counter[str]:
    """How often each word occurs: ASCII letters in lower case; other ASCII characters separate words."""
    return Counter(text.encode().translate(_LETTERS).decode().split()) if text else Counter()


def features(text: str | None, stems: frozenset[str] | None = None) -> set[str]:
    """Words, and ``^stem#n`` for each word beginning that occurs n times or more; ``stems``: only these beginnings."""
    words = words_of(text)
    counts: dict[str, int] = {}
    for w, n in words.items():
        for k in STEMS:
            if len(w) <= k:
                break
            stem = w[:k]
            if stems is None or stem in stems:
                counts[stem] = counts.get(stem, 0) + n
    return {*words, *(f"^{stem}#{t}" for stem, n in counts.items() for t in TIMES if n >= t)}


@dataclass(frozen=True)
class OrdinalModel:
    weights: dict[str, float]
    thresholds: tuple[float, ...]

    @cached_property
    def stems(self) -> frozenset[str]:
        return frozenset(f[1:].split("#")[0] for f in self.weights if f[0] == "^")

    def severity(self, text: str | None) -> float:
        """Expected grade; 0 where nothing was learned."""
        if not self.thresholds:
            return 0.0
        score = sum(self.weights[f] for f in sorted(self.weights.keys() & features(text, self.stems)))
        return float((1 / (1 + np.exp(np.clip(np.array(self.thresholds) - score, -700, 700)))).sum())


def fit_ordinal(x: np.ndarray, grade: np.ndarray, ridge: float = 1e-3, rounds: int = 400, rate: float = 0.05) -> tuple[np.ndarray, np.ndarray]:
    """Weights and thresholds of least mean negative log-likelihood plus ridge, by full-batch Adam steps.

    Thresholds are a first one and positive gaps, so they stay ordered; classes without rows leave a gap at its start value.
    """
    k = int(grade.max()) + 1 if len(grade) else 1
    if k < 2:
        return np.zeros(x.shape[1]), np.zeros(0)
    at_least = (grade[:, None] >= np.arange(1, k)).mean(axis=0).clip(1e-4, 1 - 1e-4)
    start = np.log((1 - at_least) / at_least)
    gaps = np.log(np.maximum(np.diff(start), 1e-2))
    p = np.concatenate([np.zeros(x.shape[1]), start[:1], gaps])
    m, v = np.zeros_like(p), np.zeros_like(p)
    d, rows = x.shape[1], np.arange(len(grade))
    x32 = x.astype(np.float32)
    for step in range(1, rounds + 1):
        t = np.cumsum(np.concatenate([p[d : d + 1], np.exp(p[d + 1 :])]))
        score = x32 @ p[:d].astype(np.float32)
        above = 1 / (1 + np.exp(np.clip(t[None, :] - score[:, None], -30, 30)))  # P(grade >= k)
        edge = np.hstack([np.ones((len(grade), 1)), above, np.zeros((len(grade), 1))])
        slope = edge * (1 - edge)
        share = np.maximum(edge[rows, grade] - edge[rows, grade + 1], 1e-9)
        g_score = -(slope[rows, grade] - slope[rows, grade + 1]) / share / len(grade)
        g_t = np.zeros(k + 1)
        np.add.at(g_t, grade, slope[rows, grade] / share / len(grade))
        np.add.at(g_t, grade + 1, -slope[rows, grade + 1] / share / len(grade))
        tail = np.cumsum(g_t[1:k][::-1])[::-1]
        grad = np.concatenate([x32.T @ g_score.astype(np.float32) + ridge * p[:d], tail[:1], tail[1:] * np.exp(p[d + 1 :])])
        m, v = 0.9 * m + 0.1 * grad, 0.999 * v + 0.001 * grad * grad
        p -= rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8)
    return p[:d], np.cumsum(np.concatenate([p[d : d + 1], np.exp(p[d + 1 :])]))


def fit(docs: DataFrame, labels: DataFrame, grade: str = "toxic", max_train: int = MAX_TRAIN, max_features: int = MAX_FEATURES) -> OrdinalModel:
    """Fit on labelled rows (doc_id and an integer grade >= 0; null ids or grades are left out, an id with several grades has the greatest).

    Without rows of two grades the model knows nothing and gives severity 0.
    """
    chosen = labels.select(F.col("doc_id").cast("long"), F.col(grade).cast("int").alias("grade")).where("doc_id is not null and grade >= 0").groupBy("doc_id").agg(F.max("grade").alias("grade")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_train)

    def words(batches):
        for b in batches:
            sets = [sorted(features(t)) for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(sets, pa.list_(pa.string()))], ["grade", "words"])

    # At most max_train rows of two numbers: a proven bound, so the texts stay where they are.
    picked = docs.select(F.col("doc_id").cast("long"), "text").join(F.broadcast(chosen), "doc_id").select("grade", "text").mapInArrow(words, "grade int, words array<string>")
    sample = scratch(picked, "labelled")
    grades = {r.grade: r.n for r in sample.groupBy("grade").agg(F.count("*").alias("n")).collect()}
    total = sum(grades.values())
    if len(grades) < 2:
        return OrdinalModel({}, ())
    mean = sum(g * n for g, n in grades.items()) / total
    var = sum((g - mean) ** 2 * n for g, n in grades.items()) / total
    # How far the mean grade of the texts with a feature lies from that of all, in standard errors.
    seen = sample.select("grade", F.explode("words").alias("word")).groupBy("word").agg(F.count("*").alias("n"), F.sum("grade").alias("s"))
    z = (F.col("s") - F.col("n") * mean) / F.sqrt(F.col("n") * var)
    top = seen.where(F.col("n") >= LEAST_COUNT).select("word", z.alias("z")).where(F.abs("z") >= LEAST_Z).orderBy(F.abs("z").desc(), "word").limit(max_features).collect()
    index = {r.word: i for i, r in enumerate(top)}

    def positions(batches):
        for b in batches:
            found = [[index[w] for w in words if w in index] for words in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(found, pa.list_(pa.int32()))], ["grade", "at"])

    rows = sorted((r.grade, r["at"]) for r in sample.mapInArrow(positions, "grade int, at array<int>").collect())
    x = np.zeros((len(rows), len(index)), np.float32)
    for i, (_, at) in enumerate(rows):
        x[i, at] = 1
    w, t = fit_ordinal(x, np.array([g for g, _ in rows]))
    return OrdinalModel({word: float(w[i]) for word, i in index.items()}, tuple(t.tolist()))


def severity_of(model: OrdinalModel, text: Column) -> Column:
    """Expected severity of a text column; null and empty texts have the severity of a text without known words."""

    @F.pandas_udf("double")
    def run(texts: pd.Series) -> pd.Series:
        return pd.Series([model.severity(t) for t in texts], dtype="float64")

    return run(text)


def score(docs: DataFrame, model: OrdinalModel) -> DataFrame:
    """(doc_id, severity, rejected) for every row; repeated rows repeat, an empty table gives none."""
    return docs.select("doc_id", severity_of(model, F.col("text")).alias("severity")).withColumn("rejected", F.col("severity") >= REJECT_AT)


def drop_toxic(docs: DataFrame, model: OrdinalModel, reject_at: float = REJECT_AT) -> DataFrame:
    """``docs`` without the rows of expected severity ``reject_at`` or more; columns unchanged."""
    return docs.where(severity_of(model, docs["text"]) < reject_at)
