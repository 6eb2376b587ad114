"""Toxicity, language, quality, licences, mixing, packing, search: accuracy on held-out rows, round trips, odd inputs."""

import random
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from extentflow.llm import language, licenses, mixing, packing, quality, queries, toxicity, vectors


def test_ordinal_fit_recovers_order():
    rng = np.random.default_rng(2)
    x = (rng.random((3000, 12)) < 0.3).astype(float)
    w = np.array([3, 2, 1, -2, 0, 0, 0, 0, 0, 0, 0, 0.0])
    grade = (x @ w + rng.logistic(size=3000))[:, None] > np.array([1.0, 3.0, 5.0])
    got, t = toxicity.fit_ordinal(x, grade.sum(axis=1))
    assert np.all(np.diff(t) > 0) and np.abs(got - w).max() < 0.6 and np.abs(t - [1, 3, 5]).max() < 0.6


def slow_likelihood(w, t, x, grade, ridge):
    """Mean negative log-likelihood plus ridge, one row and one grade at a time."""
    from math import exp, log

    total = 0.0
    for row, g in zip(x.tolist(), grade.tolist(), strict=True):
        score = sum(a * b for a, b in zip(row, w, strict=True))
        above = [1.0, *(1 / (1 + exp(k - score)) for k in t), 0.0]
        total -= log(above[g] - above[g + 1])
    return total / len(grade) + ridge / 2 * sum(a * a for a in w)


def test_ordinal_fit_is_at_the_minimum():
    """No step of any weight or threshold lowers the likelihood: numerical gradients at the fit are about zero."""
    rng = np.random.default_rng(7)
    x = (rng.random((300, 5)) < 0.4).astype(float)
    grade = ((x @ [2, 1, -1, 0.5, 0] + rng.logistic(size=300))[:, None] > np.array([0.0, 1.5, 3.0])).sum(axis=1)
    w, t = toxicity.fit_ordinal(x, grade, ridge=1e-2, rounds=3000, rate=0.02)
    at = slow_likelihood(w, t, x, grade, 1e-2)
    for i in range(8):
        for step in (-1e-2, 1e-2):
            p = np.concatenate([w, t])
            p[i] += step
            assert slow_likelihood(p[:5], p[5:], x, grade, 1e-2) > at - 1e-6


def test_toxicity_against_a_slow_version(spark, docs):
    """Three grades: vocabulary by a full scan of the words, severity by summing probabilities; an id with two labels has the greater."""
    from math import exp

    rng = random.Random(3)
    rows, grades = [], {}
    for i in range(300):
        g = rng.choice([0, 0, 0, 1, 2])
        grades[i] = g
        rows.append((i, " ".join(rng.choice(["calm", "plain", "word", "tree"]) for _ in range(12)) + (" rude" if g else "") + (" vile" if g == 2 else "")))
    labels = spark.createDataFrame([*grades.items(), *((i, 0) for i in range(300))], "doc_id long, toxic int")
    model = toxicity.fit(docs(rows), labels)
    words = {w for _, t in rows for w in toxicity.features(t)}
    n, mean = len(rows), sum(grades.values()) / len(rows)
    var = sum((g - mean) ** 2 for g in grades.values()) / n
    chosen = set()
    for w in words:
        have = [grades[i] for i, t in rows if w in toxicity.features(t)]
        if len(have) >= toxicity.LEAST_COUNT and abs(sum(have) - len(have) * mean) / (len(have) * var) ** 0.5 >= toxicity.LEAST_Z:
            chosen.add(w)
    assert set(model.weights) == chosen and {"rude", "vile"} <= chosen and len(model.thresholds) == 2
    for r in toxicity.score(docs(rows[:40]), model).collect():
        z = sum(model.weights.get(f, 0.0) for f in toxicity.features(rows[r.doc_id][1]))
        assert abs(r.severity - sum(1 / (1 + exp(t - z)) for t in model.thresholds)) < 1e-9
    assert model.severity("calm") < 0.3 < 0.7 < model.severity("rude tree") < 1.4 < model.severity("rude vile")


def test_toxicity_on_held_out_labels(spark):
    d = "/root/testdata/sf0.1"
    docs, labels = (spark.read.parquet(f"{d}/{t}.parquet") for t in ("documents", "labels"))
    train, test = labels.where("doc_id % 3 <> 0"), labels.where("doc_id % 3 = 0")
    model = toxicity.fit(docs, train)
    got = toxicity.score(docs.join(test, "doc_id", "left_semi"), model).join(test, "doc_id").collect()
    hits = [r.rejected == bool(r.toxic) for r in got]
    assert np.mean(hits) > 0.97
    assert np.mean([r.rejected for r in got if r.toxic]) > 0.88 and np.mean([r.rejected for r in got if not r.toxic]) < 0.005


def test_toxicity_of_odd_rows(spark, docs, odd):
    none = spark.createDataFrame([], "doc_id long, toxic int")
    model = toxicity.fit(docs(odd), none)
    got = toxicity.score(docs(odd, extra=True).drop("severity"), model).collect()
    assert len(got) == len(odd) and all(r.severity == 0 and not r.rejected for r in got)
    rows = [(i, f"bad word{i}" if i % 2 else f"good thing{i}") for i in range(60)]
    labels = spark.createDataFrame([*[(i, i % 2) for i in range(60)], (None, 1), (3, 1), (99, None)], "doc_id long, toxic int")
    model = toxicity.fit(docs(rows), labels)
    assert model.severity("very BAD, indeed") > 0.5 > model.severity("good") and model.severity(None) == model.severity("")
    df = docs([*rows, *odd], extra=True)
    assert toxicity.drop_toxic(df, model).columns == df.columns and toxicity.score(docs([]), model).count() == 0


def test_language_on_held_out_rows(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    got = language.identify(docs).join(docs, "doc_id").collect()
    held = [r for r in got if r.held_out]
    assert {r.held_out for r in got} == {True, False} and all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 4 == 2) for r in got)
    assert np.mean([r.lang_pred == r.lang for r in held]) > 0.95
    assert all(0 <= r.score <= 1 for r in got)


def slow_cosines(texts, labelled, clusters):
    """TF-IDF of byte bigrams and trigrams, k-means and cosines with dictionaries and loops."""
    from math import log, sqrt

    def grams(t):
        b = b" " + bytes(c + 32 if 65 <= c <= 90 else c if 97 <= c <= 122 or c >= 128 else 32 for c in t.encode()) + b" "
        out = {}
        for i in range(len(b) - 1):
            for code in [b[i] * 257 + b[i + 1]] + ([(b[i] * 257 + b[i + 1]) * 263 + b[i + 2] + (1 << 25)] if i + 2 < len(b) else []):
                bucket = (code * 2654435761 % (1 << 32)) >> (32 - 12)
                out[bucket] = out.get(bucket, 0) + 1
        return out

    def vector(tf):
        v = {k: log(1 + n) * idf[k] for k, n in tf.items()}
        norm = sqrt(sum(x * x for x in v.values()))
        return {k: x / norm for k, x in v.items()}

    dot = lambda a, b: sum(x * b.get(k, 0.0) for k, x in a.items())
    counted = sorted(((lang, grams(t)) for t, lang in labelled), key=lambda p: (p[0], np.array([p[1].get(k, 0) for k in range(4096)], np.float32).tobytes()))
    idf = {k: log((1 + len(counted)) / (1 + sum(k in tf for _, tf in counted))) + 1 for k in range(4096)}
    centroids = []
    for lang in sorted({x for x, _ in counted}):
        own = [vector(tf) for x, tf in counted if x == lang]
        c = [own[0]]
        while len(c) < min(clusters, len(own)):
            c.append(min(own, key=lambda v: max(dot(v, m) for m in c)))
        for _ in range(language.STEPS):
            near = [max(range(len(c)), key=lambda j: dot(v, c[j])) for v in own]
            for j in range(len(c)):
                mine = [v for v, k in zip(own, near, strict=True) if k == j]
                if mine:
                    total = {}
                    for v in mine:
                        for k, x in v.items():
                            total[k] = total.get(k, 0.0) + x
                    norm = sqrt(sum(x * x for x in total.values()))
                    c[j] = {k: x / norm for k, x in total.items()}
        centroids += [(lang, m) for m in c]
    return [max(((dot(vector(grams(t)), m), lang) for lang, m in centroids)) for t in texts]


def test_language_against_a_slow_version(spark, docs):
    rows = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").where("length(text) between 200 and 600").orderBy("doc_id").limit(60).collect()
    model = language.fit(docs([(r.doc_id, r.text, r.lang) for r in rows[:45] if r.lang]), clusters=2)
    lang, score, _ = model.predict([r.text for r in rows[45:]])
    for got, s, (want_score, want) in zip(lang, score, slow_cosines([r.text for r in rows[45:]], [(r.text, r.lang) for r in rows[:45] if r.lang], 2), strict=True):
        assert got == want and abs(s - want_score) < 1e-4


def test_every_language_is_learned(docs):
    """300 languages, one of them with most rows, all repeats of a few: each is predicted."""
    rows = [(i, f"{chr(97 + k % 26)}{chr(97 + k // 26)} " * 12 + f"q{chr(97 + k % 26)}z{chr(97 + k // 26)}x", f"l{k}") for i, k in enumerate([k for k in range(300) for _ in range(3)])]
    rows += [(9999, "the cat and the dog", "en")] * 2000
    model = language.fit(docs(rows))
    assert set(model.languages) == {f"l{k}" for k in range(300)} | {"en"}
    assert model.predict(["ca " * 12, "the dog and the cat"])[0] == ["l2", "en"]


def test_language_of_odd_rows(docs, odd):
    df = docs([*odd, (30, "12 34 .."), *[(100 + i, "the cat and the dog " * 5, "en") for i in range(20)], *[(200 + i, "der hund und die katze " * 5, "de") for i in range(20)]], extra=True).drop("score")
    got = {r.doc_id: r for r in language.identify(df).collect()}
    assert all(got[i].lang_pred == "und" and got[i].score == 0 for i in (1, 2, 3, 30))
    assert got[105].lang_pred == "en" and got[205].lang_pred == "de"
    assert language.identify(docs([])).count() == 0
    assert language.identify(docs([(1, "a b", None)])).first().lang_pred == "und"


def slow_measures(text):
    words = [w for w in "".join(" " if c in "\t\n\x0b\x0c\r" else c for c in text or "").split(" ") if w]
    grams = [tuple(words[i : i + 5]) for i in range(len(words) - 4)]
    covered = {i + k for i, g in enumerate(grams) if grams.count(g) > 1 for k in range(5)}
    seen, dup = set(), 0
    for line in (text or "").split("\n"):
        if line.strip(" \t\n\x0b\x0c\r"):
            dup += line in seen
            seen.add(line)
    return len(words), sum(map(len, words)), sum(c in "#*$%&|<>" for c in text or ""), dup, len(covered)


def test_quality_measures(spark, docs, odd):
    rng = random.Random(6)
    rows = [*[o for o in odd if o[0] != 4], *[(100 + i, "\n".join(" ".join(rng.choice(["a", "b", "c#", "é"]) for _ in range(rng.randrange(9))) for _ in range(5))) for i in range(30)]]
    none = spark.createDataFrame([], "doc_id long, quality int")
    df = docs(rows, extra=True)
    got = sorted((r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) for r in quality.judge(df, none).collect())
    assert got == sorted(slow_measures(r[1]) for r in rows)
    assert all(r.kept == (not r.base_failed) and r.base_failed == (r.n_words < 10 or 100 * r.n_repeat_words > 20 * r.n_words) for r in quality.judge(df, none).collect())
    assert quality.judge(docs([]), none).count() == 0


def test_quality_cutoffs_keep_their_promise(spark):
    from math import comb

    for x, n, p in [(0, 50, 0.05), (3, 400, 0.02), (7, 300, 0.1)]:
        got = spark.createDataFrame([(x, n)], "x long, n long").select(quality.binomial_tail(F.col("x"), F.col("n"), p).alias("t")).first().t
        assert got == pytest.approx(sum(comb(n, j) * p**j * (1 - p) ** (n - j) for j in range(x + 1)), rel=1e-9)
    rng = random.Random(1)
    rows = [(i, "en", 100, 400, 40 if rng.random() < 0.001 else 0, 0, 0, 10) for i in range(6000)]
    features = spark.createDataFrame(rows, "doc_id long, stratum string, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, n_lines int")
    labels = features.selectExpr("doc_id", "1 AS quality")
    got = quality.passed_steps(features, labels).collect()
    assert [(r.stratum, r.passed) for r in got] == [("en", len(quality.STEPS))]
    few = quality.passed_steps(features.where("doc_id < 100"), labels).collect()
    assert [r.passed for r in few] == [0]


def slow_passed(rows, good, risk, miss):
    """Walks the policies one by one for each stratum, counting rejected good rows and summing binomial terms."""
    from math import comb

    strata = {r["stratum"] for r in rows if r["doc_id"] in good}
    out = {}
    for s in strata:
        mine = [r for r in rows if r["stratum"] == s and r["doc_id"] in good]
        out[s], limits = 0, {}
        for rule, cutoff in quality.STEPS:
            limits[rule] = cutoff
            x = sum(any(r[k] > c for k, c in limits.items()) for r in mine)
            n = len(mine)
            if sum(comb(n, j) * risk**j * (1 - risk) ** (n - j) for j in range(x + 1)) > miss / len(strata):
                break
            out[s] += 1
    return out


def test_quality_policies_against_a_walk(spark, sf):
    d = "/root/testdata/sf0.1"
    docs, labels = (spark.read.parquet(f"{d}/{t}.parquet") for t in ("documents", "labels"))
    features = quality.measures(docs).cache()
    shown = features.where(f"NOT ({quality.BASE_FAILED})").selectExpr("doc_id", "stratum", *[f"{f} AS {r}" for r, f in quality.MEASURES.items()]).collect()
    good = {r.doc_id for r in labels.where("quality = 1").collect()}
    got = {r.stratum: r.passed for r in quality.passed_steps(features, labels).collect()}
    assert got == slow_passed([r.asDict() for r in shown], good, quality.RISK, quality.MISS) and max(got.values()) > 4
    judged = quality.judge(docs, labels).join(labels, "doc_id").collect()
    lost = [r for r in judged if not r.base_failed and not r.kept]
    assert len([r for r in lost if r.quality == 0]) > 100 and len([r for r in lost if r.quality == 1]) <= quality.RISK * len(good)


def test_licenses(spark, docs, odd):
    mit = licenses.KNOWN[2][1]
    rows = [*odd, (40, "Copyright (c) 2020 Someone\n\n" + mit.upper().replace(",", " , ").replace("SUBLICENSE", "sub-licence")), (41, "some words\nreleased under   the *MIT* licence\nmore"), (42, "All rights reserved"), (43, mit + " extra")]
    got = {r.doc_id: r for r in licenses.scan(docs(rows, extra=True).drop("digest", "license"), licenses.known_licenses(spark)).collect()}
    assert got[40].license == "MIT" and got[41].license is None and got[41].notices == ["MIT"] and got[42].license == "proprietary" and got[43].license is None
    assert got[1].digest is None and got[5].digest == got[6].digest and got[1].notices == []
    assert licenses.scan(docs([]), licenses.known_licenses(spark)).count() == 0
    df, known = docs(rows, extra=True), licenses.known_licenses(spark)
    inline, joined = licenses.scan(df, known), licenses.scan(df, known, most_inline=3)
    assert inline.exceptAll(joined).count() == 0 and joined.exceptAll(inline).count() == 0


def test_whole_licence_files(spark, docs):
    """Files as they are on many systems; upper case and other white space change nothing, another word does."""
    from pathlib import Path

    folder = Path("/usr/share/common-licenses")
    files = {"Apache-2.0": "Apache-2.0", "GPL-2.0": "GPL-2", "GPL-3.0": "GPL-3", "LGPL-2.1": "LGPL-2.1", "MPL-2.0": "MPL-2.0"}
    texts = {k: (folder / f).read_text() for k, f in files.items() if (folder / f).exists()}
    if not texts:
        pytest.skip("no licence files here")
    rows = [(i, t) for i, t in enumerate(texts.values())] + [(100 + i, t.upper().replace(" ", "  ")) for i, t in enumerate(texts.values())] + [(200 + i, t + " no") for i, t in enumerate(texts.values())]
    got = {r.doc_id: r.license for r in licenses.scan(docs(rows), licenses.known_licenses(spark)).collect()}
    for i, k in enumerate(texts):
        assert (got[i], got[100 + i], got[200 + i]) == (k, k, None)


def test_mixing(docs, odd, spark):
    rows = [(i, "x" * 100, "en", "big" if i < 3000 else "small") for i in range(3300)]
    out = mixing.mix(docs(rows), weights={"big": 1.0, "small": 1.0})
    sizes = {r.source: r["count"] for r in out.groupBy("source").count().collect()}
    assert abs(sizes["big"] - 1650) < 150 and abs(sizes["small"] - 1650) < 150
    again = mixing.mix(docs(rows).repartition(3), weights={"big": 1.0, "small": 1.0})
    assert out.exceptAll(again).count() == 0 and again.exceptAll(out).count() == 0
    heavy = mixing.mix(docs([(1, "x" * 1000, "en", "a"), (2, "y", "en", "b")]), weights={"b": 1.0})
    assert abs(heavy.count() - 1001) < 200 and {r.doc_id for r in heavy.collect()} == {2}
    got = mixing.mix(docs(odd, extra=True))
    plain = mixing.mix(docs(odd))
    assert got.select(*plain.columns).exceptAll(plain).count() == 0 and got.count() == plain.count()
    assert got.columns[-1] == "copy" and mixing.mix(docs([])).count() == 0
    assert got.where("doc_id = 5").groupBy("copy").count().where("count <> 2").count() == 0


def test_packing_round_trip(spark, docs, odd):
    path = queries.tokenizer_path()
    rng = random.Random(3)
    rows = [*odd, *[(100 + i, " ".join(rng.choice(["stop.", "the", "Long", "wörter", "it's", "<|endoftext|>", "x_1", "%%%"]) for _ in range(rng.randrange(400)))) for i in range(60)]]
    pieces = packing.pack(docs(rows, extra=True).coalesce(2), path, 256, block_tokens=5000).collect()
    model = packing.word_memo(path)
    want = {}
    for r in rows:
        ids = model.whole(r[1] or "") + np.array([2], "<u4").tobytes()
        want.setdefault(r[0], []).append(ids)
    for doc, texts in want.items():
        for ids in texts:
            n = len(ids) // 4
            own = [p for p in pieces if p.doc_id == doc and p.doc_tokens == n]
            assert sum(p.length for p in own) == n * sum(len(t) // 4 == n for t in texts)
            assert all(p.ids_crc32 in {zlib.crc32(t[4 * p.start : 4 * (p.start + p.length)]) for t in texts} for p in own)
    for s in {p.sequence_id for p in pieces}:
        at = 0
        for p in sorted((p for p in pieces if p.sequence_id == s), key=lambda p: p.offset):
            assert p.offset == at
            at += p.length
        assert 0 < at <= 256
    assert packing.pack(docs([]), path).count() == 0


def test_cuts_are_optimal():
    rng = random.Random(9)
    for _ in range(60):
        n, length = rng.randrange(1, 40), 16
        positions = sorted(rng.sample(range(1, 60), min(n, 59)))
        filled, last = [], 0
        for p in [*positions, positions[-1]]:
            while p - last > length:
                last += length
                filled.append(last)
            if p > last:
                filled.append(p)
                last = p
        pen = [rng.randrange(6) for _ in filled]
        cuts = packing.best_cuts(filled, pen, length)

        def cost(cs, filled=filled, pen=pen):
            total, at = 0, 0
            for c in cs:
                t = c - at
                total += (0 if t & (t - 1) == 0 and t >= 16 else length - t) + pen[filled.index(c)]
                at = c
            return total

        best = {0: 0}
        for i, q in enumerate(filled):
            best[q] = pen[i] + min(v + (0 if (q - p) & (q - p - 1) == 0 and q - p >= 16 else length - q + p) for p, v in best.items() if q - p <= length)
        assert cuts[-1] == filled[-1] and cost(cuts) == best[filled[-1]]


def slow_top(q, c, own, ids, k):
    return [sorted((-(x @ y), ids[j]) for j, y in enumerate(c) if own[i] != j)[:k] for i, x in enumerate(q)]


@pytest.mark.parametrize("seed", range(3))
@pytest.mark.parametrize("ends", [[24], [8, 16, 24], [1, 2, 3, 24]])
def test_search_cell(seed, ends):
    rng = np.random.default_rng(seed)
    c = rng.integers(-9, 9, (5000, 24)).astype(float)
    c[::7] *= 3
    c[11::13] = c[11]  # ties
    basis = np.linalg.svd(c.T @ c)[0]
    at, ids = np.arange(5000), rng.permutation(5000)
    i, j, scores = vectors.search_cell((at[:40], c[:40]), (at, ids, c), basis, ends, np.full(40, -np.inf), 5)
    for k, want in enumerate(slow_top(c[:40], c, at, ids, 5)):
        assert sorted(zip(-scores[i == k], ids[j[i == k]], strict=True)) == want


def test_stages_prune_more_and_more():
    """Vectors with most of their length in few directions: a stage leaves no more pairs than the one before, and the first most of them out."""
    rng = np.random.default_rng(5)
    c = np.floor(64 * rng.normal(size=(8192, 64)) * np.exp(-np.arange(64) / 6))
    basis, value, _ = np.linalg.svd(c.T @ c)
    ends = [*(np.searchsorted(np.cumsum(value) / value.sum(), vectors.ENERGY) + 1).tolist(), 64]
    trace = []
    vectors.search_cell((np.arange(200), c[:200]), (np.arange(8192), np.arange(8192), c), basis, ends, np.full(200, -np.inf), 20, trace)
    assert all(left == sorted(left, reverse=True) for left in trace)
    assert trace[0][0] == 200 * vectors.SLICE and sum(t[0] for t in trace[1:]) < 0.5 * 200 * vectors.SLICE * 3 and len(trace) <= 4
    assert all(t[-1] < 0.02 * 200 * vectors.SLICE for t in trace[1:])


def test_search_odd_rows(spark):
    """Nulls, repeats of an id with the same and with another vector, an id of null, an empty vector: against all pairs of rows."""
    nan = float("nan")
    rows = [(0, [0.5, 0.1]), (20, [0.5, 0.1]), (20, [0.5, 0.1]), (1, None), (2, [None, 0.2]), (3, [nan, 1.0]), (4, []), (5, [1.0]), (6, [-0.5, 0.9]), (6, [-0.5, 0.9]), (6, [0.7, 0.9]), (0, [2.0, 2.0]), (None, [1.0, 1.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").withColumn("score", F.lit("x"))
    ok = [(i, [int(np.floor(64 * np.float32(x).astype(float))) for x in v]) for i, v in rows if v is not None and all(x is not None and x == x for x in v)]
    last = 1 << 63
    want = []
    for a, (qid, q) in enumerate(ok):
        if qid is not None and qid % 20 == 0:
            best = sorted((-sum(x * y for x, y in zip(q, v)), last if i is None else i) for b, (i, v) in enumerate(ok) if a != b)[:4]
            want += [(qid, r, None if i == last else i, -s) for r, (s, i) in enumerate(best, 1)]
    got = vectors.top_k(df, F.col("vec_id") % 20 == 0, k=4, least_chunk=2, block=1).select("query_id", "rank", "vec_id", "score").collect()
    assert sorted(map(str, map(tuple, got))) == sorted(map(str, want))
    assert vectors.top_k(df.limit(0), F.col("vec_id") % 20 == 0).count() == 0


def test_search_bands_carry_the_best(spark):
    """Lengths that fall steeply: later bands are skipped, and nothing is lost."""
    rng = np.random.default_rng(1)
    c = rng.normal(size=(900, 8)) * np.exp(-np.arange(900) / 120)[:, None]
    df = spark.createDataFrame([(int(i), [float(x) for x in v]) for i, v in enumerate(c)], "vec_id long, embedding array<double>")
    got = {}
    for r in vectors.top_k(df, F.col("vec_id") % 20 == 0, k=5, least_chunk=100, block=10).collect():
        got.setdefault(r.query_id, []).append((r["rank"], -r.score, r.vec_id))
    ints = np.floor(64 * c)
    at = np.arange(900)
    for q, want in zip(at[::20], slow_top(ints[::20], ints, at[::20], at, 5), strict=True):
        assert [(s, i) for _, s, i in sorted(got[q])] == want
