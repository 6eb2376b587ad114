"""Language identification by nearest centroids of TF-IDF vectors of byte n-grams.

Texts are lower-cased, other ASCII characters than letters become spaces, and their byte bigrams and trigrams are hashed
into ``DIM`` buckets. A vector has (1 + ln tf) * idf, at length one. Each language gets ``CLUSTERS`` centroids by spherical
k-means over a bounded sample of its labelled texts (``SAMPLE`` over all languages); a text takes the language of the
centroid of largest cosine. A text whose cosine is below the range of its language's own texts is marked as rejected.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

DIM, CLUSTERS, SAMPLE, LEAST_ROWS, STEPS = 4096, 4, 2400, 8, 12
MOST_BROADCAST = 10_000  # languages, a row of two small values each
UNKNOWN = "und"
_LETTERS = bytes(c + 32 if 65 <= c <= 90 else c if 97 <= c <= 122 or c >= 128 else 32 for c in range(256))
_SHIFT = np.uint32(32 - DIM.bit_length() + 1)
PIECE = 1 << 20


def counts(text: str) -> np.ndarray:
    """How often each bucket's n-grams occur in a text."""
    b = np.frombuffer(b" " + text.encode().translate(_LETTERS) + b" ", np.uint8)
    out = np.zeros(DIM)
    for at in range(0, len(b) - 1, PIECE):
        part = b[at : at + PIECE + 2].astype(np.uint32)
        two = part[:-1] * np.uint32(257) + part[1:]
        grams = [two[: PIECE + 1] if at + PIECE + 2 < len(b) else two]
        if len(part) > 2:
            grams.append(two[:-1] * np.uint32(263) + part[2:] + np.uint32(1 << 25))
        for g in grams:
            out += np.bincount((g * np.uint32(2654435761)) >> _SHIFT, minlength=DIM)
    return out


def _unit(x: np.ndarray) -> np.ndarray:
    return x / np.maximum(np.linalg.norm(x, axis=-1, keepdims=True), 1e-12)


@dataclass(frozen=True)
class CentroidModel:
    languages: tuple[str, ...]  # of each centroid
    centroids: np.ndarray
    idf: np.ndarray
    least: np.ndarray  # of each centroid, the cosine under which a text is rejected

    def predict(self, texts) -> tuple[list[str], np.ndarray, np.ndarray]:
        """Language, cosine (0 to 1) and whether the text is too far from its language."""
        known = [i for i, t in enumerate(texts) if t and len(self.languages) and any(map(str.isalpha, t))]
        lang, score, far = [UNKNOWN] * len(texts), np.zeros(len(texts)), np.ones(len(texts), bool)
        for at in range(0, len(known), 256):
            part = known[at : at + 256]
            tf = np.array([counts(texts[i]) for i in part])
            sims = _unit(np.log1p(tf) * self.idf).astype(np.float32) @ self.centroids.T
            best = sims.argmax(axis=1)
            for i, k, s in zip(part, best, sims[np.arange(len(part)), best], strict=True):
                lang[i], score[i], far[i] = self.languages[k], min(1.0, max(0.0, float(s))), s < self.least[k]
        return lang, score, far


def spherical_kmeans(x: np.ndarray, k: int, steps: int = STEPS) -> np.ndarray:
    """Unit centroids; starts from the first row and then the row farthest from those taken."""
    first = [0]
    while len(first) < min(k, len(x)):
        first.append(int((x @ x[first].T).max(axis=1).argmin()))
    c = x[first]
    for _ in range(steps):
        near = (x @ c.T).argmax(axis=1)
        c = _unit(np.array([x[near == j].mean(axis=0) if (near == j).any() else c[j] for j in range(len(c))]))
    return c


def fit(labelled: DataFrame, clusters: int = CLUSTERS, sample: int = SAMPLE) -> CentroidModel:
    """Learn from rows (doc_id, text, lang); rows with a null text or lang teach nothing, and repeats of id and text teach once.

    Every language is learned, from ``max(LEAST_ROWS, sample / languages)`` rows of the smallest hash of id and text, or all it has: at most
    ``sample`` rows, or ``LEAST_ROWS`` for each language where there are many.
    """
    rows = labelled.select("text", "lang", F.xxhash64("doc_id", "text").alias("h")).where("text is not null and lang is not null")
    sizes = rows.groupBy("lang").agg(F.approx_count_distinct("h").alias("n")).orderBy("lang").collect()
    if not sizes:
        return CentroidModel((), np.zeros((0, DIM), np.float32), np.ones(DIM), np.zeros(0))
    each = max(LEAST_ROWS, sample // len(sizes))
    # A first draw of about twice the rows wanted leaves few to sort; where chance leaves too few, that language just has fewer.
    share = labelled.sparkSession.createDataFrame([(r.lang, min(1.0, 2.0 * each / max(r.n, 1))) for r in sizes], "lang string, share double")
    draw = F.pmod(F.col("h"), F.lit(1 << 30)) / F.lit(float(1 << 30))
    drawn = rows.join(F.broadcast(share) if len(sizes) <= MOST_BROADCAST else share, "lang").where(draw < F.col("share")).groupBy("lang", "h").agg(F.min("text").alias("text"))
    chosen = drawn.withColumn("nth", F.row_number().over(Window.partitionBy("lang").orderBy(F.pmod(F.col("h"), F.lit(1 << 30)), "h"))).where(F.col("nth") <= each)

    def run(batches):
        for b in batches:
            vectors = [counts(t).astype(np.float32).tobytes() for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(vectors, pa.binary())], ["lang", "tf"])

    got = chosen.select("lang", "text").mapInArrow(run, "lang string, tf binary").collect()
    got.sort(key=lambda r: (r.lang, bytes(r.tf)))  # an order that doesn't depend on how rows arrive
    lang = np.array([r.lang for r in got])
    x = np.array([np.frombuffer(r.tf, np.float32) for r in got]).reshape(len(got), DIM)
    del got
    idf = (np.log((1 + len(x)) / (1 + (x > 0).sum(axis=0))) + 1).astype(np.float32)
    np.log1p(x, out=x)
    x *= idf
    x /= np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-12)
    names, centroids, least = [], [], []
    for one in sorted(set(lang.tolist())):
        own = x[lang == one]
        c = spherical_kmeans(own, clusters)
        sims = own @ c.T
        near = sims.argmax(axis=1)
        for j in range(len(c)):
            s = sims[near == j, j]
            names.append(one)
            centroids.append(c[j])
            least.append(float(s.mean() - 4 * s.std()) if len(s) else 0.0)
    return CentroidModel(tuple(names), np.array(centroids, np.float32), idf, np.array(least))


def predict(text: Column, model: CentroidModel) -> Column:
    """struct(lang_pred, score, rejected) of a text column; ``und``, 0 and true for null and letterless texts."""

    @F.pandas_udf("lang_pred string, score double, rejected boolean")
    def run(texts: pd.Series) -> pd.DataFrame:
        lang, score, far = model.predict([t if isinstance(t, str) else None for t in texts])
        return pd.DataFrame({"lang_pred": lang, "score": score, "rejected": far})

    return run(text)


def identify(docs: DataFrame) -> DataFrame:
    """(doc_id, held_out, lang_pred, score, rejected) for every row of ``docs`` (doc_id, text, lang; other columns are ignored).

    A row is held out if crc32 of its id's digits leaves 2 when divided by 4; a null id counts as the empty string. Only
    other rows teach. Repeated rows repeat; an empty table gives none; without a labelled text all is ``und``.
    """
    out = F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")) % 4 == 2
    model = fit(docs.where(~out))
    got = docs.select("doc_id", out.alias("held_out"), predict(F.col("text"), model).alias("p"))
    return got.select("doc_id", "held_out", "p.lang_pred", "p.score", "p.rejected")
