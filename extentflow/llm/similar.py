"""Near-duplicates by the Jaccard similarity of shingle sets: runs of neighbours in hash order as keys, exact verification.

All shingles (five words, 64-bit hashes) have one global order, that of their hashes. A text's keys are the runs of ``RUN`` shingles
that are neighbours in its ordered set, ``KEYS`` of them from the start; a mark before the first and one after the last shingle count as
shingles that all texts share. Two texts that both hold a run, with nothing of either in between, share a key. At a similarity
of 0.8 the first ``KEYS`` runs hold a common one but for a chance of ``miss`` (under 1e-9), whatever the length of the texts; sets of up to ``KEYS`` shingles give
all their runs and always share one, since ``o`` common shingles and two marks are cut into at most ``o / 4 + 1`` runs. Pairs that meet are verified by
their exact Jaccard similarity.

A key of more than ``crowd`` texts is not expanded into pairs of rows. Its texts are compared with one of them, the same for all keys where possible, and
the links found so far are merged; keys whose texts are one component then need no more. The others are dealt into
parts of bounded size, and each pair of parts is a task that compares all its texts of different components and returns links that merge components, at most one
for each text. Parity bitmaps, whose Hamming distance never exceeds the size of the symmetric difference, rule out pairs there without loss.
"""

from __future__ import annotations

import itertools

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import discard, scratch
from .graph import components

RUN, KEYS, CHUNK, PART, SOME_ROWS = 3, 60, 1 << 13, 1 << 18, 512
_FIRST, _LAST = np.array([0x243F6A8885A308D3], np.uint64), np.array([0x13198A2E03707344], np.uint64)
_M1, _M2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)


def _mixed(z: np.ndarray) -> np.ndarray:
    z = (z ^ (z >> np.uint64(30))) * _M1
    z = (z ^ (z >> np.uint64(27))) * _M2
    return z ^ (z >> np.uint64(31))


def shingles(text: str | None, width: int = 5) -> np.ndarray:
    """The set of hashed shingles in order; empty for a text without a word. A text of fewer words than a shingle is one shingle."""
    words = text.encode().lower().split() if text else []
    if not words:
        return np.zeros(0, np.uint64)
    digest, join, parts = xxhash.xxh64_digest, b" ".join, []
    for at in range(0, max(1, len(words) - width + 1), CHUNK):
        part = words[at : at + CHUNK + width - 1]
        runs = zip(*(part[i:] for i in range(width)), strict=False) if len(part) >= width else [part]
        parts.append(np.frombuffer(b"".join(map(digest, map(join, runs), itertools.repeat(7))), "<u8"))
    return np.unique(np.concatenate(parts))


def run_keys(ordered: np.ndarray) -> np.ndarray:
    """Keys of the first ``KEYS`` runs of neighbours of an ordered set; none for the empty set."""
    if not len(ordered):
        return np.zeros(0, np.uint64)
    marked = np.concatenate([_FIRST, ordered[: KEYS + RUN - 2], *([_LAST] if len(ordered) < KEYS + RUN - 1 else [])])
    n = len(marked) - RUN + 1
    key = np.zeros(n, np.uint64)
    for i in range(RUN):
        key = _mixed(key * np.uint64(0x9E3779B97F4A7C15) + marked[i : i + n])
    return key


def miss(similarity: float, keys: int = KEYS) -> float:
    """The chance that two long texts of this similarity share none of their first ``keys`` runs, the smaller set inside the larger (the worst case)."""
    state = np.zeros(RUN)
    state[1] = 1.0  # the mark before the first shingle
    for _ in range(keys + RUN - 2):
        state = np.concatenate([[(1 - similarity) * state.sum()], similarity * state[:-1]])
    return float(state.sum())


def _smaller(batches):
    """Parts of batches, so that the texts and sets of few rows are held at a time."""
    for b in batches:
        for at in range(0, b.num_rows, SOME_ROWS):
            yield b.slice(at, SOME_ROWS)


def _sign(docs: DataFrame, width: int) -> DataFrame:
    """(doc_id, th, node, n, keys): th is a hash of the text, node names the set of shingles, n is its size."""

    def run(batches):
        for b in _smaller(batches):
            sets = [shingles(t, width) for t in b.column(2).to_pylist()]
            node = np.array([xxhash.xxh3_64_intdigest(s.tobytes()) for s in sets], np.uint64).view(np.int64)
            keys = pa.array([run_keys(s).view(np.int64) for s in sets], pa.list_(pa.int64()))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(node), pa.array([len(s) for s in sets], pa.int64()), keys], ["doc_id", "th", "node", "n", "keys"])

    return docs.select(F.col("doc_id").cast("long"), F.xxhash64("text").alias("th"), "text").where("doc_id is not null").mapInArrow(run, "doc_id long, th long, node long, n long, keys array<long>")


def _sets(docs: DataFrame, width: int) -> DataFrame:
    """(node, shingles) of each different set."""

    def run(batches):
        for b in _smaller(batches):
            sets = [shingles(t, width) for t in b.column(0).to_pylist()]
            node = np.array([xxhash.xxh3_64_intdigest(s.tobytes()) for s in sets], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(node), pa.array([s.view(np.int64) for s in sets], pa.list_(pa.int64()))], ["node", "shingles"])

    return docs.select("text").mapInArrow(run, "node long, shingles array<long>").dropDuplicates(["node"])


def _alike(na: Column, nb: Column, similarity: float) -> Column:
    """Whether two sets of these sizes can reach the similarity."""
    return F.least(na, nb) / F.greatest(na, nb) >= similarity


def _verified(pairs: DataFrame, sets: DataFrame, similarity: float) -> DataFrame:
    both = pairs.join(sets.select(F.col("node").alias("a"), F.col("shingles").alias("sa")), "a").join(sets.select(F.col("node").alias("b"), F.col("shingles").alias("sb")), "b")
    common = F.size(F.array_intersect("sa", "sb"))
    return both.where(common / (F.size("sa") + F.size("sb") - common) >= similarity).select("a", "b")


def _bitmaps(sets: list[np.ndarray]) -> np.ndarray:
    """Parities of the shingles that fall on each of as many bits as the sets are large, as rows of words."""
    bits = 1 << max(6, int(np.mean([len(s) for s in sets])).bit_length())
    out = [np.packbits((np.bincount((s & np.uint64(bits - 1)).astype(np.int64), minlength=bits) & 1).astype(np.uint8)) for s in sets]
    return np.array(out).view(np.uint64)


def merging_links(label: np.ndarray, sets: list[np.ndarray], left: np.ndarray, right: np.ndarray, similarity: float) -> list[tuple[int, int]]:
    """Pairs (of ``left`` x ``right``, as places in ``sets``) of the similarity, such that every other such pair is in one component by ``label`` and them."""
    maps, n, label, links = _bitmaps(sets), np.array([len(s) for s in sets]), label.copy(), []
    for i in left:
        others = right[(label[right] != label[i]) & (np.minimum(n[right], n[i]) >= similarity * np.maximum(n[right], n[i]) - 1e-6)]
        apart = np.bitwise_count(maps[others] ^ maps[i]).sum(axis=1, dtype=np.int64)
        for j in others[apart <= (n[others] + n[i]) * (1 - similarity) / (1 + similarity) + 1e-6]:
            if label[i] == label[j]:
                continue
            common = len(np.intersect1d(sets[i], sets[j], assume_unique=True))
            if common / (n[i] + n[j] - common) >= similarity:
                links.append((int(i), int(j)))
                label[label == label[j]] = label[i]
    return links


def _crowds(many: DataFrame, roots: DataFrame, sets: DataFrame, similarity: float, part: int) -> DataFrame:
    """Links (a, b) that complete the components inside each key of ``many`` (key, node, n)."""
    named = scratch(many.join(roots, "node", "left").select("key", "node", "n", F.coalesce("root", "node").alias("root")), "crowded")
    unsettled = named.groupBy("key").agg(F.min("root").alias("low"), F.max("root").alias("high"), F.count("*").alias("texts"), F.bit_xor(F.xxhash64("node")).alias("who"), F.sum("n").alias("volume")).where("low <> high")
    once = unsettled.groupBy("texts", "who", "volume").agg(F.min("key").alias("key"))  # keys of the same texts need one of them
    dealt = named.join(once.select("key", F.ceil(F.col("volume") / part).alias("parts")), "key").withColumn("part", F.pmod(F.xxhash64("node", "key"), F.col("parts")))
    spread = dealt.withColumn("q", F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1)))
    cells = spread.select("key", F.least("part", "q").alias("i"), F.greatest("part", "q").alias("j"), "part", "node", "root").join(sets, "node")

    def compare(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("node")
        node, at = pdf["node"].to_numpy(), pdf["part"].to_numpy()
        label = np.unique(pdf["root"].to_numpy(), return_inverse=True)[1]
        left, right = np.flatnonzero(at == pdf["i"].iloc[0]), np.flatnonzero(at == pdf["j"].iloc[0])
        links = merging_links(label, [np.asarray(s, np.int64).view(np.uint64) for s in pdf["shingles"]], left, right, similarity) if len(left) and len(right) else []
        return pd.DataFrame({"a": [node[i] for i, _ in links], "b": [node[j] for _, j in links]}, dtype="int64")

    return cells.groupBy("key", "i", "j").applyInPandas(compare, "a long, b long")


def _labelled(docs: DataFrame, width: int = 5, similarity: float = 0.8, crowd: int = 16, part: int = PART) -> DataFrame:
    """(doc_id, th, first): first is the smallest (doc_id, th) reachable over pairs of at least this similarity."""
    signed = scratch(_sign(docs, width), "signed")
    reps = scratch(signed.groupBy("node").agg(F.min(F.struct("doc_id", "th")).alias("head"), F.min("n").alias("n"), F.first("keys").alias("keys")), "reps")
    members = reps.select("node", "n", F.explode("keys").alias("key"))
    sizes = members.groupBy("key").agg(F.count("*").alias("texts"), F.min_by(F.struct("node", "n"), F.xxhash64("node")).alias("hub")).where("texts > 1")
    shared = scratch(members.join(sizes, "key"), "shared")
    few = shared.where(F.col("texts") <= crowd).select("key", "node", "n")
    pairs = few.alias("x").join(few.alias("y"), "key").where((F.col("x.node") < F.col("y.node")) & _alike(F.col("x.n"), F.col("y.n"), similarity)).select(F.col("x.node").alias("a"), F.col("y.node").alias("b"))
    many = shared.where(F.col("texts") > crowd)
    stars = many.where((F.col("node") != F.col("hub.node")) & _alike(F.col("n"), F.col("hub.n"), similarity)).select(F.least("node", "hub.node").alias("a"), F.greatest("node", "hub.node").alias("b"))
    found = scratch(pairs.union(stars).distinct(), "pairs")
    wanted = found.select(F.col("a").alias("node")).union(found.select("b")).union(many.select("node")).distinct()
    heads = reps.join(wanted, "node", "left_semi").select("head.doc_id", "head.th")
    sets = scratch(_sets(docs.withColumn("th", F.xxhash64("text")).join(heads, ["doc_id", "th"], "left_semi"), width), "sets")
    near = scratch(_verified(found, sets, similarity), "similar")
    more = _crowds(many.select("key", "node", "n"), components(near), sets, similarity, part)
    links = scratch(near.union(more), "links")
    discard(shared, found, sets, near)
    named = reps.join(components(links), "node", "left").select("node", "head", F.coalesce("root", "node").alias("root"))
    least = named.groupBy("root").agg(F.min("head").alias("first"))
    return signed.join(named.join(least, "root").select("node", "first"), "node").select("doc_id", "th", "first")


def similar_components(docs: DataFrame, **parameters) -> DataFrame:
    """(doc_id, component_id) of every row with an id: component_id is the smallest id reachable over pairs of at least ``similarity`` (0.8).

    Null and wordless texts are equal to each other. Repeated rows each get a row, and so do rows of one id and other texts; an empty table
    gives none. ``width``: words of a shingle; ``part`` bounds, on average, the shingles of one part of a key of more than ``crowd`` texts.
    """
    return _labelled(docs, **parameters).select("doc_id", F.col("first.doc_id").alias("component_id"))


def keep_one_similar(docs: DataFrame, **parameters) -> DataFrame:
    """``docs`` with one row of each group of ``similar_components``: that of the smallest doc_id, and of the smallest text hash where
    several texts have that id. Of rows equal in id and text any one stays.

    Columns are those of ``docs``, whatever their names; rows with a null doc_id are kept, since nothing names them.
    """
    heads = _labelled(docs.select("doc_id", "text"), **parameters).select("first.doc_id", "first.th").distinct()
    return kept_rows(docs, heads)


def kept_rows(docs: DataFrame, heads: DataFrame) -> DataFrame:
    """The rows of ``docs`` whose (doc_id, text hash) is among ``heads``, one of each, and those without an id."""
    rows = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("th"))
    named = rows.join(heads, ["doc_id", "th"], "left_semi").dropDuplicates(["doc_id", "th"])
    return named.union(rows.where("doc_id is null").select(*named.columns)).select("row.*")
