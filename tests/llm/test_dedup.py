"""SimHash, spans, lines: against brute force on small fixtures, and odd inputs."""

import hashlib
import random
from collections import Counter

import pytest
import xxhash

import corpus_pipeline
from extentflow.llm import anchors, graph, linededup, simhash, similar, spandedup, suffixes


def slow_fingerprint(text):
    words = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "").encode()
    for space in b"\t\n\x0b\x0c\r":
        words = words.replace(bytes([space]), b" ")
    words = [w for w in words.split(b" ") if w]
    if not words:
        return 0
    shingles = [b" ".join(words[i : i + 3]) for i in range(max(1, len(words) - 2))]
    h = [xxhash.xxh64_intdigest(s, 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def slow_components(pairs_or_fps, near):
    root = list(range(len(pairs_or_fps)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(root)):
        for j in range(i):
            if near(pairs_or_fps[i], pairs_or_fps[j]):
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return [find(i) for i in range(len(root))]


def test_fingerprints(spark, sf, odd):
    texts = [t for _, t, *_ in odd] + [r.text for r in spark.read.parquet(f"{sf}/documents.parquet").limit(30).collect()]
    assert [simhash.fingerprint(t) for t in texts] == [slow_fingerprint(t) for t in texts]


@pytest.mark.parametrize("crowd", [2, 1000])
@pytest.mark.parametrize("distance", [1, 2, 3])
def test_links_give_all_components(spark, crowd, distance):
    rng = random.Random(crowd + distance)
    fps = []
    for _ in range(12):
        base = rng.getrandbits(64)
        for _ in range(10):
            x = base
            for _ in range(rng.randrange(5)):
                x ^= 1 << rng.randrange(64)
            fps.append(x)
    fps = sorted(set(fps) | {0, (1 << 64) - 1})
    signed = [x - (1 << 64) if x >> 63 else x for x in fps]
    edges = simhash.links(spark.createDataFrame([(x,) for x in signed], "fp long"), distance, 5, crowd).collect()
    mask = (1 << 64) - 1
    assert all(((e.a ^ e.b) & mask).bit_count() <= distance for e in edges)
    joined = {(min(e.a, e.b), max(e.a, e.b)) for e in edges}
    want = slow_components(signed, lambda a, b: ((a ^ b) & mask).bit_count() <= distance)
    got = slow_components(signed, lambda a, b: (min(a, b), max(a, b)) in joined)
    assert got == want


def test_whole_characters():
    raw = "aéb日c".encode()
    assert spandedup.whole_characters(raw, [(2, 3)]) == "ab日c" and spandedup.whole_characters(raw, [(1, 2)]) == "ab日c"
    assert spandedup.whole_characters(raw, [(5, 6)]) == "aébc" and spandedup.whole_characters(raw, [(0, len(raw))]) == ""
    assert spandedup.whole_characters(raw, []) == "aéb日c" and spandedup.whole_characters(raw, [(2, 5)]) == "ac"


@pytest.mark.parametrize("keep", [simhash.keep_one, similar.keep_one_similar])
def test_rows_of_one_id_and_other_texts_are_told_apart(docs, keep):
    long = [" ".join(f"{k}w{i}" for i in range(40)) for k in "abc"]
    rows = [(1, long[0]), (1, long[1]), (1, long[1]), (2, long[0]), (3, long[2]), (2, long[1])]
    got = sorted((r.doc_id, r.text) for r in keep(docs(rows, extra=True)).collect())
    assert got == [(1, long[0]), (1, long[1]), (3, long[2])]


def test_components_of_long_paths(spark):
    rng = random.Random(1)
    ids = rng.sample(range(10_000), 400)
    path = list(zip(ids, ids[1:], strict=False))
    star = [(20_000, 20_001 + i) for i in range(300)]
    got = {r.node: r.root for r in graph.components(spark.createDataFrame([*path, *star, (5, 5)], "a long, b long")).collect()}
    assert {got[i] for i in ids} == {min(ids)} and {got[20_001 + i] for i in range(300)} == {20_000}


def test_near_duplicates_of_odd_rows(docs, odd):
    got = simhash.near_duplicates(docs(odd, extra=True)).collect()
    assert len(got) == len(odd)
    by = {r.doc_id: r.component_id for r in got}
    assert by[1] == by[2] == by[3] == 1 and by[5] == by[6] == 5 and by[None] is None
    kept = simhash.keep_one(docs(odd, extra=True))
    assert sorted(r.doc_id or 0 for r in kept.collect()) == [0, 1, 4, 5, 7, 8] and kept.columns == docs(odd, extra=True).columns
    assert simhash.near_duplicates(docs([])).count() == 0


def test_similar_texts_only(docs, odd):
    rng = random.Random(8)
    vocabulary = [f"w{i}" for i in range(5000)]
    rows, family = [], {}
    for g in range(25):
        base = [rng.choice(vocabulary) for _ in range(rng.randrange(80, 300))]
        for copy in range(4):
            words = base[:]
            for _ in range(len(base) // 60 * (copy > 0)):
                words[rng.randrange(len(words))] = rng.choice(vocabulary)
            family[len(rows)] = g
            rows.append((len(rows), " ".join(words)))
    got = {r.doc_id: r.component_id for r in similar.similar_components(docs(rows)).collect()}
    shingles = {i: {tuple(t.split()[k : k + 5]) for k in range(len(t.split()) - 4)} for i, t in rows}
    for i in got:
        for j in got:
            if i < j:
                same = len(shingles[i] & shingles[j]) / len(shingles[i] | shingles[j])
                if family[i] != family[j]:
                    assert got[i] != got[j]
                elif same >= 0.85:
                    assert got[i] == got[j]
    assert sorted(r.doc_id or 0 for r in similar.keep_one_similar(docs(odd, extra=True)).collect()) == [0, 1, 4, 5, 7, 8]
    assert similar.keep_one_similar(docs([])).count() == 0


def jaccard_components(rows, similarity=0.8):
    """Brute force: the smallest id reachable over pairs of the similarity, and the pairs."""
    sets = {i: {tuple(t.split()[k : k + 5]) for k in range(len(t.split()) - 4)} for i, t in rows}
    root, close = {i: i for i in sets}, []
    for a in sets:
        for b in sets:
            if a < b and len(sets[a] & sets[b]) / len(sets[a] | sets[b]) >= similarity:
                close.append((a, b))
                low, high = sorted((root[a], root[b]))
                root = {i: low if r == high else r for i, r in root.items()}
    return root, close


def test_near_duplicates_in_a_template_crowd(docs):
    """Hundreds of pages of one template (about 0.7 alike), with planted pairs of 0.8 and more."""
    rng = random.Random(5)
    template = [f"t{i}" for i in range(250)]
    rows = []
    for g in range(360):
        words = template[:]
        at = rng.randrange(200)
        words[at : at + 40] = [f"p{g}x{i}" for i in range(40)]
        rows.append((len(rows), " ".join(words)))
        if g % 9 == 0:
            near = words[:]
            near[at + 5 : at + 25] = [f"q{g}x{i}" for i in range(20)]
            rows.append((len(rows), " ".join(near)))
    root, close = jaccard_components(rows)
    assert len(close) >= 40 and len(set(root.values())) > 300
    for part in (similar.PART, 20_000):  # one part for each crowded key, and several
        assert {r.doc_id: r.component_id for r in similar.similar_components(docs(rows), part=part).collect()} == root


def test_near_duplicates_just_above_and_below_the_bound(docs):
    """Pairs at 0.80 to 0.81 are linked and pairs at 0.79 to 0.80 are not: no distance cut, no chance."""
    assert similar.miss(0.8) < 1e-9
    rows = []
    for g in range(150):
        base = [f"g{g}w{i}" for i in range(204)]  # 200 shingles
        for cut in (0, 22, 23):  # shingles replaced at the end: 178 / 222 = 0.802, 177 / 223 = 0.794
            words = base[: 204 - cut] + [f"g{g}c{cut}n{i}" for i in range(cut)]
            rows.append((len(rows), " ".join(words)))
    near = {g: [r for r in rows[3 * g : 3 * g + 3]] for g in range(150)}
    for pair, linked in (((0, 1), True), ((0, 2), False)):
        some = [near[g][k] for g in near for k in pair]
        got = {r.doc_id: r.component_id for r in similar.similar_components(docs(some)).collect()}
        assert all((got[near[g][0][0]] == got[near[g][pair[1]][0]]) is linked for g in near)


def test_near_duplicate_stage_links_fingerprints_and_similar_sets(spark, docs):
    """The pipeline's stage against brute force over both kinds of links: one that fingerprints alone show, one that sets alone show, a chain of both."""
    rng = random.Random(3)
    tail = lambda g, n: " ".join(f"g{g}w{i}" for i in range(n))
    rows = []
    for g in range(12):
        run = f"red{g} green{g} blue{g} "
        rows += [run * 200 + tail(f"{g}a", 30), run * 200 + tail(f"{g}b", 90), run * 3 + tail(f"{g}b", 90)]  # fingerprints of 0 and 1, sets of 1 and 2
        rows += [tail(f"{g}c", 204), tail(f"{g}c", 190) + " " + tail(f"{g}d", 14), tail(f"{g}e", rng.randrange(1, 60))]  # sets of 3 and 4
    rows = [(i, t) for i, t in enumerate([*rows, None, " ", "only"])]
    rng.shuffle(rows)
    fps = {i: slow_fingerprint(t) for i, t in rows}
    sets = {i: {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} for i, w in ((i, (t or "").split()) for i, t in rows)}
    by_bits = lambda a, b: (fps[a] ^ fps[b]).bit_count() <= 2
    by_sets = lambda a, b: len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b])
    ids = sorted(fps)
    assert all(by_bits(6 * g, 6 * g + 1) and not by_sets(6 * g, 6 * g + 1) and by_sets(6 * g + 1, 6 * g + 2) for g in range(12))
    assert sum(by_sets(6 * g + 3, 6 * g + 4) and not by_bits(6 * g + 3, 6 * g + 4) for g in range(12)) >= 6 and not by_bits(1, 2)
    want = {ids[r] for r in slow_components(ids, lambda a, b: by_bits(a, b) or by_sets(a, b))}
    got = corpus_pipeline.dedup_near(spark, docs([*rows, *rows[:9], (None, rows[0][1])]), "")
    assert sorted(r.doc_id for r in got.where("doc_id is not null").collect()) == sorted(want) and got.where("doc_id is null").count() == 1


@pytest.mark.parametrize("seed", range(40))
def test_suffix_blocks_against_counting(seed):
    rng = random.Random(seed)
    letters, span = rng.choice([1, 2, 3, 20]), rng.choice([8, 11, 16, 24])
    base = bytes(rng.randrange(letters) + (0 if seed % 7 == 0 else 97) for _ in range(60))
    texts = []
    for _ in range(rng.randrange(1, 6)):
        t = bytearray(base[rng.randrange(20) :])
        for _ in range(rng.randrange(3)):
            t[rng.randrange(len(t))] = 97 + rng.randrange(letters)
        texts.append(bytes(t).ljust(span, b"a"))
    counts = [rng.randrange(1, len(t) - span + 2) for t in texts]
    seen = Counter(t[i : i + span] for t, k in zip(texts, counts, strict=True) for i in range(k))
    for t, k, hits in zip(texts, counts, suffixes.repeated(texts, counts, span), strict=True):
        assert list(hits) == [seen[t[i : i + span]] > 1 for i in range(k)]


def test_pieces_tile_the_windows():
    import numpy as np

    rng = np.random.default_rng(0)
    for text in (rng.integers(97, 123, 5000, np.uint8), np.full(3000, 97, np.uint8), np.tile(rng.integers(97, 123, 150, np.uint8), 10)):
        _, _, first, last, _ = anchors.pieces(text, 400)
        windows = np.concatenate([np.arange(a, b + 1) for a, b in zip(first, last, strict=True)])
        assert list(windows) == list(range(len(text) - 399))


def slow_spans(texts, span=400):
    seen = Counter(x[i : i + span] for x in texts for i in range(len(x) - span + 1))
    out = []
    for x in texts:
        gone = bytearray(len(x))
        for i in range(len(x) - span + 1):
            if seen[x[i : i + span]] > 1:
                gone[i : i + span] = b"\1" * span
        kept = bytes(b for b, g in zip(x, gone, strict=True) if not g)
        out.append((len(x), sum(gone), sum(1 for i, g in enumerate(gone) if g and (i == 0 or not gone[i - 1])), hashlib.sha256(kept).hexdigest()))
    return out


@pytest.mark.parametrize("crowd", [2000, 2])
def test_spans(docs, odd, crowd):
    rng = random.Random(4)
    make = lambda n: "".join(rng.choice("abcdeé ") for _ in range(n))
    passage, long = make(700), make(900)
    rows = [*odd, (20, make(300) + passage + make(50)), (21, passage[100:] + make(400)), (22, make(10) + passage), (23, long), (24, long), (25, "a" * 1500), (26, ("xyz" * 200)), (27, make(399)), (28, long[:450] + make(5) + long[450:]), (29, "\0" * 800)]
    out = spandedup.dedup_spans(docs(rows, extra=True), crowd=crowd, with_bytes=True).collect()
    for r in out:  # whole characters: what is left of the bytes, but for broken ones
        assert r.text == r.kept.decode(errors="ignore") or abs(len(r.text.encode()) - len(r.kept)) <= 4 * r.n_spans
    got = sorted((r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in spandedup.dedup_spans(docs(rows, extra=True), crowd=crowd).collect())
    assert got == sorted(slow_spans([(r[1] or "").encode() for r in rows]))
    assert spandedup.dedup_spans(docs([])).count() == 0


def slow_lines(rows, min_words):
    """Delete each line in a run of enough words that stands at an earlier place, by trying all runs."""
    lines = {k: t.split("\n") for k, t in rows}
    first, gone = {}, {k: set() for k in lines}
    places = [(k, i) for k in sorted(lines) for i in range(len(lines[k]))]
    for n in range(1, max(map(len, lines.values())) + 1):
        for k, i in places:
            run = tuple(lines[k][i : i + n])
            if len(run) == n and sum(len(x.split()) for x in run) >= min_words:
                if first.setdefault(run, (k, i)) < (k, i):
                    gone[k] |= set(range(i, i + n))
    return {k: "\n".join(x for i, x in enumerate(v) if i not in gone[k]) for k, v in lines.items()}


def test_ranks_are_the_order_of_suffixes(docs):
    """At each level: exactly the places whose run stands elsewhere, smaller ranks for smaller runs of line hashes, equal ones for equal runs."""
    rng = random.Random(3)
    rows = [(k, "\n".join(rng.choice("abcd") for _ in range(rng.randrange(1, 14)))) for k in range(30)]
    lines = linededup.lines_of(docs(rows))
    seq = {}
    for r in sorted(lines.collect(), key=lambda r: (r.doc, r.at)):
        seq.setdefault(r.doc, []).append((r.h1, r.h2))
    levels = linededup.rank_rounds(lines)
    assert len(levels) >= 3
    for k, level in enumerate(levels):
        got = {(r.doc, r.at): r["rank"] for r in level.collect()}
        runs = {(d, i): tuple(s[i : i + 2**k]) for d, s in seq.items() for i in range(len(s) - 2**k + 1)}
        often = Counter(runs.values())
        assert got.keys() == {p for p, run in runs.items() if often[run] > 1}
        by_rank = sorted(got, key=got.get)
        assert [runs[p] for p in by_rank] == sorted(runs[p] for p in by_rank)
        assert len(set(got.values())) == len({runs[p] for p in got})


@pytest.mark.parametrize("seed", range(4))
def test_lines_against_all_runs(docs, seed):
    rng = random.Random(seed)
    pool = [" ".join(rng.choice("abcdefg") for _ in range(rng.randrange(0, 5))) for _ in range(12)]
    rows = [(k, "\n".join(rng.choice(pool) for _ in range(rng.randrange(1, 12)))) for k in range(25)]
    got = {r.doc_id: r.text for r in linededup.dedup_lines(docs(rows), 5).collect()}
    assert got == slow_lines(rows, 5)


def test_lines_of_odd_rows(docs, odd):
    df = docs([*odd, (9, "one two three\nfour"), (10, "x\none two three\nfour")], extra=True)
    out = linededup.dedup_lines(df, 4)
    got = {r.doc_id: (r.text, r.n_removed) for r in out.collect()}
    assert out.count() == df.count() and out.columns == [*df.columns, "n_removed"]
    assert got[1] == (None, 0) and got[2] == ("", 0) and got[9][1] == 0 and got[10] == ("x", 2)
    assert got[5] == ("same text here for all", 0) and got[6] == ("", 1)
    assert linededup.dedup_lines(docs([])).count() == 0


def test_sorted_blocks_hold_little():
    """6 MB of pieces of many anchors: a task sorts about a MB of them at a time, which took 40 bytes a byte."""
    import random
    import tracemalloc

    import pyarrow as pa

    from extentflow.llm import spandedup

    rng = random.Random(5)
    rows = [(i, i, i // 4, 0, 201, rng.randbytes(600)) for i in range(10_000)]
    rows[9] = (9, 9, 2, 0, 201, rows[8][5])  # a copy in the block of anchor 2
    batch = pa.RecordBatch.from_arrays([pa.array(c) for c in zip(*rows, strict=True)], names=["t1", "t2", "anchor", "first", "windows", "body"])
    tracemalloc.start()
    got = sum((b.to_pylist() for b in spandedup.sorted_ranges([batch], 400)), [])
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert sorted((r["t1"], r["lo"], r["hi"]) for r in got) == [(8, 0, 600), (9, 0, 600)] and peak < 100e6, peak
