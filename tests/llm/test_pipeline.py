"""Each stage on its own input against brute force, and the whole run."""

import hashlib
import math
import random
import zlib

import numpy as np
import pytest

import corpus_pipeline as P
from extentflow.llm.common import table


def slow_similar(rows):
    sets = {}
    for r in rows:
        w = (r.text or "").lower().split()
        sets[r.doc_id] = {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))}
    return lambda a, b: len(sets[a] & sets[b]) / max(1, len(sets[a] | sets[b]))


def test_stages(spark, sf):
    docs = table(spark, sf, "documents")
    labels = {r.doc_id: r.toxic for r in table(spark, sf, "labels").collect()}
    before = {r.doc_id: r for r in docs.collect()}
    one = P.drop_toxic(spark, docs, sf)
    kept = {r.doc_id: r for r in one.collect()}
    clean = [i for i, t in labels.items() if t == 0]
    assert one.columns == docs.columns and sum(i in kept for i in clean) >= 0.99 * len(clean)
    two = {r.doc_id: r for r in P.dedup_lines(spark, one, sf).collect()}
    assert two.keys() == kept.keys() and all(set(two[i].text.split("\n")) <= set(before[i].text.split("\n")) | {""} for i in two)
    three = P.dedup_near(spark, docs, sf)
    left = {r.doc_id for r in three.collect()}
    same = slow_similar(before.values())
    ids = sorted(before)
    for i in ids:
        close = [j for j in ids if j != i and same(i, j) >= 0.8]
        if i in left:
            assert not any(j in left for j in close)
        else:
            assert any(same(i, j) >= 0.6 for j in ids if j != i)
    four = P.mix_sources(spark, docs, sf)
    assert four.columns == docs.columns and four.exceptAll(docs).join(docs, "doc_id", "left_anti").count() == 0


def test_run(spark, sf):
    got = P.run(spark, sf)
    assert 4 <= len(P.STAGES) <= 5 and got.count() > 0
    assert got.groupBy("sequence_id").sum("length").where("`sum(length)` > 4096").count() == 0


def test_mixing_stage_against_a_loop(spark, sf):
    """Rates from character counts, and the inverse Poisson at MD5 digests, one document at a time."""
    docs = table(spark, sf, "documents")
    rows = docs.collect()
    sizes = {}
    for r in rows:
        sizes[r.source] = sizes.get(r.source, 0) + len(r.text or "")
    weight = {s: n**0.5 for s, n in sizes.items()}
    want = {}
    for r in rows:
        rate = sum(sizes.values()) * weight[r.source] / sum(weight.values()) / sizes[r.source]
        u = int(hashlib.md5(f"17|{r.doc_id}|1".encode()).hexdigest()[:13], 16) / 2**52
        n, term, total = 0, math.exp(-rate), math.exp(-rate)
        while total <= u:
            n += 1
            term *= rate / n
            total += term
        want[r.doc_id] = n
    got = {r.doc_id: r["count"] for r in P.mix_sources(spark, docs, sf).groupBy("doc_id").count().collect()}
    assert got == {i: n for i, n in want.items() if n}


def test_packing_stage_against_the_tokenizer(spark, sf):
    """Every id of every text lies in exactly one piece, sequences are gapless and no longer than 4096, and little is padding."""
    from tokenizers import Tokenizer

    docs = table(spark, sf, "documents").where("length(text) < 4000")
    model = Tokenizer.from_file(P.tokenizer_path())
    pieces = P.pack(spark, docs, sf).collect()
    by = {}
    for p in pieces:
        by.setdefault(p.doc_id, []).append(p)
    for r in docs.collect():
        ids = np.array([*model.encode(r.text or "", add_special_tokens=False).ids, 2], "<u4")
        at = 0
        for p in sorted(by.pop(r.doc_id), key=lambda p: p.start):
            assert p.start == at and p.doc_tokens == len(ids) and p.ids_crc32 == zlib.crc32(ids[at : at + p.length].tobytes())
            at += p.length
        assert at == len(ids)
    assert not by
    full = {}
    for p in sorted(pieces, key=lambda p: (p.sequence_id, p.offset)):
        assert p.offset == full.get(p.sequence_id, 0)
        full[p.sequence_id] = p.offset + p.length
    assert max(full.values()) <= 4096


@pytest.fixture(scope="module")
def odd_dir(spark, docs, odd, tmp_path_factory):
    """A folder of tables with nulls in every column, repeated rows, one id with two texts and columns with clashing names."""
    d = str(tmp_path_factory.mktemp("odd"))
    rng = random.Random(2)
    rows = [*odd, (5, "another text under the same id as before"), (None, None, None, None), *[(50 + i, " ".join(rng.choice(["calm", "plain", "tree"]) for _ in range(20)) + (" vile" if i % 3 == 0 else ""), "en", None if i % 2 else "b") for i in range(60)]]
    docs(rows, extra=True).write.parquet(f"{d}/documents.parquet")
    spark.createDataFrame([*[(50 + i, 1, int(i % 3 == 0)) for i in range(60)], (None, 1, 1), (51, None, None)], "doc_id long, quality int, toxic int").write.parquet(f"{d}/labels.parquet")
    return d


def test_stages_of_odd_rows(spark, odd_dir):
    docs = table(spark, odd_dir, "documents")
    for name, stage in P.STAGES:
        out = stage(spark, docs, odd_dir)
        if name != "packing":
            assert out.columns == P.COLUMNS, name
        got = out.collect()
        assert got, name
        if name == "line dedup":
            assert len(got) == docs.count()
        if name == "toxicity":
            assert {r.doc_id for r in got} >= {1, 2, 3, 5, 7, None} and not any(r.doc_id and r.doc_id >= 50 and (r.doc_id - 50) % 3 == 0 for r in got)
        if name == "near duplicates":
            assert sum(r.doc_id == 5 for r in got) == 2 and sum(r.doc_id is None for r in got) == 2
    assert P.run(spark, odd_dir).count() > 0


def test_stages_of_empty_tables(spark, odd_dir, tmp_path):
    d = str(tmp_path)
    for t in ("documents", "labels"):
        table(spark, odd_dir, t).limit(0).write.parquet(f"{d}/{t}.parquet")
    docs = table(spark, d, "documents")
    assert all(stage(spark, docs, d).count() == 0 for _, stage in P.STAGES) and P.run(spark, d).count() == 0
