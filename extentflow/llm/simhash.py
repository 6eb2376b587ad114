"""SimHash near-duplicate detection with pigeonhole blocks.

A document's fingerprint has bit j set if more than half of its shingle hashes have it set. Fingerprints that
differ in at most ``max_distance`` of 64 bits are linked. The 64 bits are cut into ``blocks`` blocks: two linked
fingerprints agree on at least ``blocks - max_distance`` of them, so the choices of that many blocks are join keys
that miss no link. Pairs that share a key are verified by Hamming distance. A key shared by more than ``crowd``
fingerprints is never expanded into pairs: there each fingerprint emits the points half the distance away over
the bits the key leaves open, and all who meet at a point are linked to the smallest of them, which joins exactly
those within ``max_distance`` through chains of links and costs a constant number of rows for each member.

Fingerprints so close stand for texts that are all but equal. ``keep_one`` can add to these links those of texts whose sets of
shingles are alike to a wider bound (``similar``), which no block of a fingerprint could find without a miss.
"""

from __future__ import annotations

import itertools

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import similar
from .common import scratch
from .graph import components
from .similar import kept_rows

BITS = 64
CHUNK = 1 << 15


def fingerprint(text: str | None, width: int = 3, seed: int = 42) -> int:
    """The 64-bit fingerprint of one text, unsigned; a text without a word has 0."""
    words = text.encode().lower().split() if text else []
    if not words:
        return 0
    digest, join = xxhash.xxh64_digest, b" ".join
    if len(words) < width:
        return int.from_bytes(digest(join(words), seed), "big")
    n = len(words) - width + 1
    set_bits = np.zeros(BITS, np.int64)
    for at in range(0, n, CHUNK):
        part = words[at : at + CHUNK + width - 1]
        runs = zip(*(part[i:] for i in range(width)), strict=False)
        h = np.frombuffer(b"".join(map(digest, map(join, runs), itertools.repeat(seed))), np.uint8)
        set_bits += np.unpackbits(h.reshape(-1, 8), axis=1).sum(axis=0, dtype=np.uint32)
    return int.from_bytes(np.packbits(2 * set_bits > n).tobytes(), "big")


def fingerprints(docs: DataFrame, width: int = 3, seed: int = 42) -> DataFrame:
    """(doc_id, th, fp): th is a hash of the text, fp the fingerprint as a signed long. One row for each input row, nulls and copies included."""

    def sign(batches):
        for batch in batches:
            fps = [fingerprint(t, width, seed) for t in batch.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(np.array(fps, np.uint64).view(np.int64))], ["doc_id", "th", "fp"])

    return docs.select(F.col("doc_id").cast("long"), F.xxhash64("text").alias("th"), "text").mapInArrow(sign, "doc_id long, th long, fp long")


def _signed(x: int) -> int:
    return x - (1 << BITS) if x >> (BITS - 1) else x


def block_masks(blocks: int, max_distance: int) -> list[int]:
    """Masks of the bits that a join key keeps: every choice of ``blocks - max_distance`` blocks."""
    cuts = [BITS * i // blocks for i in range(blocks + 1)]
    parts = [((1 << (b - a)) - 1) << a for a, b in itertools.pairwise(cuts)]
    return [sum(c) for c in itertools.combinations(parts, blocks - max_distance)]


def _ball(fp: Column, mask: int, radius: int) -> list[tuple[int, Column]]:
    """The points up to ``radius`` flips of open bits away, with the number of flips."""
    open_bits = [i for i in range(BITS) if not mask >> i & 1]
    return [
        (r, fp.bitwiseXOR(F.lit(_signed(sum(1 << i for i in c)))))
        for r in range(radius + 1)
        for c in itertools.combinations(open_bits, r)
    ]


def links(distinct_fps: DataFrame, max_distance: int = 2, blocks: int = 5, crowd: int = 32) -> DataFrame:
    """Edges (a, b) between fingerprints at most ``max_distance`` apart whose components are those of all such pairs.

    ``distinct_fps`` has one column fp without repeats. Every close pair outside crowded keys is an edge; inside a
    crowded key a close pair may be joined through a third member that is close to both.
    """
    masks = block_masks(blocks, max_distance)
    keys = distinct_fps.select("fp", F.explode(F.array(*[F.struct(F.lit(i).alias("choice"), F.col("fp").bitwiseAND(F.lit(_signed(m))).alias("kept")) for i, m in enumerate(masks)])).alias("k")).select("fp", "k.choice", "k.kept")
    sizes = keys.groupBy("choice", "kept").agg(F.count("*").alias("n")).where("n > 1")
    shared = scratch(keys.join(sizes, ["choice", "kept"]), "blocks")
    few = shared.where(F.col("n") <= crowd).select("choice", "kept", "fp")
    pairs = (
        few.alias("x").join(few.alias("y"), ["choice", "kept"])
        .where((F.col("x.fp") < F.col("y.fp")) & (F.bit_count(F.col("x.fp").bitwiseXOR(F.col("y.fp"))) <= max_distance))
        .select(F.col("x.fp").alias("a"), F.col("y.fp").alias("b"))
    )
    many = shared.where(F.col("n") > crowd)
    near, far = max_distance // 2, (max_distance + 1) // 2
    around = [
        F.when(F.col("choice") == i, F.array(*[F.struct(F.lit(r <= near).alias("is_near"), p.alias("point")) for r, p in _ball(F.col("fp"), m, far)]))
        for i, m in enumerate(masks)
    ]
    points = many.select("fp", "choice", F.explode(F.coalesce(*around)).alias("q")).select("fp", "choice", "q.is_near", "q.point")
    # A point has no more members than a ball of that radius: the lists are bounded by construction.
    met = points.groupBy("choice", "point").agg(F.min(F.when(F.col("is_near"), F.col("fp"))).alias("hub"), F.collect_set("fp").alias("fps")).where("hub is not null and size(fps) > 1")
    stars = met.select(F.explode("fps").alias("a"), F.col("hub").alias("b")).where("a <> b")
    return pairs.union(stars).distinct()


def _labelled(docs: DataFrame, width: int = 3, seed: int = 42, max_distance: int = 2, blocks: int = 5, crowd: int = 32) -> DataFrame:
    """(doc_id, th, fp, first): first is the smallest (doc_id, th) reachable through links."""
    fps = scratch(fingerprints(docs, width, seed), "fps")
    distinct = fps.groupBy("fp").agg(F.min(F.when(F.col("doc_id").isNotNull(), F.struct("doc_id", "th"))).alias("least"))
    roots = components(links(distinct.select("fp"), max_distance, blocks, crowd))
    named = distinct.join(roots, distinct.fp == roots.node, "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
    heads = named.groupBy("root").agg(F.min("least").alias("first"))
    return fps.join(named.join(heads, "root").select("fp", "first"), "fp")


def near_duplicates(docs: DataFrame, **parameters) -> DataFrame:
    """(doc_id, fp, component_id) for every row of ``docs`` (columns doc_id, text; others are ignored).

    component_id is the smallest doc_id reachable through links, the row's own included. Null and blank texts have
    fingerprint zero and link as any other. Repeated rows each get a row, and so do rows of one id and other texts. A null doc_id keeps its row and
    never names a component unless all of it is null. An empty table gives an empty result. Parameters: ``width`` (words of a shingle), ``seed``,
    ``max_distance``, ``blocks`` and ``crowd`` as for ``links``.
    """
    return _labelled(docs, **parameters).select("doc_id", "fp", F.col("first.doc_id").alias("component_id"))


def hex_fingerprint(fp: Column) -> Column:
    return F.lower(F.lpad(F.hex(fp), 16, "0"))


def _both(fingerprinted: DataFrame, alike: DataFrame) -> DataFrame:
    """(first): the smallest (doc_id, th) of each component over the links of both labellings (th, first); texts are named by th."""
    labels = scratch(fingerprinted.where("first is not null").select("th", "first").distinct(), "labels")
    edges = labels.union(alike.select("th", "first")).select(F.col("th").alias("a"), F.col("first.th").alias("b"))
    firsts = labels.select("first").distinct().withColumn("node", F.col("first.th"))
    return firsts.join(components(edges), "node", "left").groupBy(F.coalesce("root", "node")).agg(F.min("first").alias("first")).select("first")


def keep_one(docs: DataFrame, similarity: float | None = None, **parameters) -> DataFrame:
    """``docs`` with one row of each component of ``near_duplicates``: that of the smallest doc_id, and of the smallest text hash where
    several texts have that id. Of rows equal in id and text any one stays.

    With ``similarity`` a component is what is reachable over those links and the ones of ``similar.similar_components`` at that similarity, in any mixture.
    Columns are those of ``docs``, whatever their names. Rows with a null doc_id are kept, since nothing names them.
    """
    texts = docs.select("doc_id", "text")
    labelled = _labelled(texts, **parameters)
    if similarity is not None:
        labelled = _both(labelled, similar._labelled(texts, similarity=similarity))
    heads = labelled.select("first.doc_id", "first.th").where("doc_id is not null").distinct()
    return kept_rows(docs, heads)
