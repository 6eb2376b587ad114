"""Removal of byte strings of ``span`` bytes that occur twice or more in the corpus, by suffix arrays over shared pieces.

Sorting every suffix of the corpus is neither affordable nor needed: two equal windows of ``span`` bytes have the same anchor
(``anchors.pieces``), so only pieces whose anchor occurs in several places can hold one. These are few, and blocks of pieces with one anchor are
independent of each other. In three steps:

1. Pieces are counted by (anchor, digest). A piece that is there twice as a whole is covered entirely, and one copy stands for all:
   this settles the copies of texts and the insides of shared passages before anything is sorted, in two-stage counts.
2. Blocks with several different pieces of one anchor are sorted by two-stage suffix sorting (``suffixes``), and windows with a common
   prefix of ``span`` bytes with a neighbour are found. A task streams its blocks, about a MB of text at a time.
3. A block of more than ``crowd`` different pieces (a passage in very many texts, at its edges) would outgrow a task: its windows are
   counted by their 128-bit digests instead, spread over all tasks.

Texts are told apart by two 64-bit hashes of the whole text, which makes rows with equal texts one text that is there twice.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import anchors
from .common import scratch
from .suffixes import repeated

SPAN, CROWD, CHUNK_BYTES, ROWS = 400, 2000, 1_000_000, 500
TEXT = ["t1", "t2"]


def _identity() -> list[Column]:
    text = F.coalesce(F.col("text"), F.lit(""))
    return [F.xxhash64(text).alias("t1"), F.xxhash64(F.lit(1), text).alias("t2")]


def _columns(schema: str, *arrays) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([a if isinstance(a, pa.Array) else pa.array(a) for a in arrays], names=[c.split()[0] for c in schema.split(", ")])


def _few(batches):
    """Batches of few rows: what a task holds of them as Python objects at a time."""
    for b in batches:
        for at in range(0, b.num_rows, ROWS):
            yield b.slice(at, ROWS)


def cut(docs: DataFrame, span: int) -> DataFrame:
    """(t1, t2, anchor, digest, first, last, inner): the pieces of each text of at least ``span`` bytes."""
    schema = "t1 long, t2 long, anchor long, digest long, first int, last int, inner boolean"

    def run(batches):
        for b in _few(batches):
            t1, t2 = b.column(0).to_numpy(), b.column(1).to_numpy()
            found, sizes = [], []
            for text in b.column(2).to_pylist():
                p = anchors.pieces(np.frombuffer((text or "").encode(), np.uint8), span)
                found.append(p)
                sizes.append(len(p[0]))
            if not sum(sizes):
                continue
            a, d, first, last, inner = (np.concatenate(x) for x in zip(*found, strict=True))
            yield _columns(schema, np.repeat(t1, sizes), np.repeat(t2, sizes), a.view(np.int64), d.view(np.int64), first.astype(np.int32), last.astype(np.int32), inner)

    return docs.select(*_identity(), "text").where("octet_length(text) >= %d" % span).mapInArrow(run, schema)


def _bodies(docs: DataFrame, wanted: DataFrame, span: int) -> DataFrame:
    """The bytes of the ``wanted`` pieces (one place each), from the texts they stand in."""
    schema = "t1 long, t2 long, anchor long, first int, windows int, crowded boolean, body binary"
    per_text = wanted.groupBy(*TEXT).agg(F.collect_list(F.struct("anchor", "first", "last", "crowded")).alias("pieces"))

    def run(batches):
        seen = set()
        for b in _few(batches):
            rows = []
            for t1, t2, text, pieces in zip(*(b.column(i).to_pylist() for i in range(4)), strict=True):
                if (t1, t2) in seen:  # copies of a text
                    continue
                seen.add((t1, t2))
                raw = text.encode()
                rows += [(t1, t2, p["anchor"], p["first"], p["last"] - p["first"] + 1, p["crowded"], raw[p["first"] : p["last"] + span]) for p in pieces]
            if rows:
                types = [pa.int64()] * 3 + [pa.int32()] * 2 + [pa.bool_(), pa.binary()]
                yield _columns(schema, *(pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)))

    texts = docs.select(*_identity(), "text").where("octet_length(text) >= %d" % span)
    return texts.join(per_text, TEXT).select(*TEXT, "text", "pieces").mapInArrow(run, schema)


RANGES = "t1 long, t2 long, lo int, hi int"


def _runs(t1, t2, first, hits, span) -> list[tuple[int, int, int, int]]:
    """Byte ranges that the hit windows of a piece cover."""
    at = np.flatnonzero(hits)
    if not len(at):
        return []
    breaks = np.flatnonzero(np.diff(at) > span)
    lo = at[np.concatenate([[0], breaks + 1])]
    hi = at[np.append(breaks, len(at) - 1)] + span
    return [(t1, t2, first + int(a), first + int(b)) for a, b in zip(lo, hi, strict=True)]


def sorted_ranges(batches, span: int):
    """Ranges of repeated windows among the pieces of a task, which come by anchor; sorting takes about 40 bytes for each byte held."""
    held, size, last = [], 0, None

    def flush():
        unique = list({(r[2], r[0], r[1], r[3]): r for r in held}.values())  # a text's copies in other tasks
        hits = repeated([r[5] for r in unique], [r[4] for r in unique], span)
        rows = [x for r, h in zip(unique, hits, strict=True) for x in _runs(r[0], r[1], r[3], h, span)]
        types = [pa.int64(), pa.int64(), pa.int32(), pa.int32()]
        return _columns(RANGES, *(pa.array([r[i] for r in rows], t) for i, t in enumerate(types)))

    for b in _few(batches):
        for row in zip(*(b.column(i).to_pylist() for i in range(6)), strict=True):
            if size > CHUNK_BYTES and row[2] != last:
                yield flush()
                held, size = [], 0
            held.append(row)
            size += len(row[5])
            last = row[2]
    if held:
        yield flush()


def _sorted_blocks(bodies: DataFrame, span: int) -> DataFrame:
    """Ranges of repeated windows in blocks that fit into a task."""
    fit = bodies.where("not crowded").select(*TEXT, "anchor", "first", "windows", "body")
    return fit.repartition("anchor").sortWithinPartitions("anchor").mapInArrow(lambda batches: sorted_ranges(batches, span), RANGES)


def _counted_windows(bodies: DataFrame, span: int) -> DataFrame:
    """Ranges of repeated windows in crowded blocks."""
    schema = "t1 long, t2 long, at int, d1 long, d2 long"

    def run(batches):
        for b in batches:
            for t1, t2, first, windows, body in zip(*(b.column(i).to_pylist() for i in range(5)), strict=True):
                text = np.frombuffer(body, np.uint8)
                h = anchors.gram_hashes(text, 256)[256]
                at = np.arange(windows)
                d2 = h[at] ^ (h[at + span - 256] * np.uint64(0x9E3779B97F4A7C15))
                yield _columns(schema, np.full(windows, t1), np.full(windows, t2), (at + first).astype(np.int32), anchors.digest(h, at, at + span).view(np.int64), d2.view(np.int64))

    windows = bodies.where("crowded").select(*TEXT, "first", "windows", "body").mapInArrow(run, schema).distinct()
    again = windows.groupBy("d1", "d2").agg(F.count("*").alias("n")).where("n > 1").select("d1", "d2")
    return windows.join(again, ["d1", "d2"]).select(*TEXT, F.col("at").alias("lo"), (F.col("at") + span).alias("hi"))


def covered(docs: DataFrame, span: int = SPAN, crowd: int = CROWD) -> DataFrame:
    """(t1, t2, lo, hi): byte ranges whose union is what repeated strings of ``span`` bytes cover, by text."""
    pieces = scratch(cut(docs, span), "pieces")
    kinds = pieces.groupBy("anchor", "digest").agg(F.count("*").alias("n"), F.max("inner").alias("inner"), F.min(F.struct(*TEXT, "first", "last")).alias("place"))
    kinds = scratch(kinds, "kinds")
    shared = kinds.groupBy("anchor").agg(F.count("*").alias("kinds"), F.sum("n").alias("n"), F.max("inner").alias("inner")).where("n > 1 or inner")
    judged = scratch(kinds.select("anchor", "digest", F.col("n").alias("copies"), "place").join(shared.select("anchor", "kinds", F.col("inner").alias("inner")), "anchor"), "judged")
    twice = judged.where("copies > 1").select("anchor", "digest")
    whole = pieces.select(*TEXT, "anchor", "digest", "first", "last").join(twice, ["anchor", "digest"]).select(*TEXT, F.col("first").alias("lo"), (F.col("last") + span).alias("hi"))
    open_ = judged.where("kinds > 1 or (inner and copies = 1)").select("anchor", "place.*", (F.col("kinds") > crowd).alias("crowded"))
    bodies = scratch(_bodies(docs, open_, span), "bodies")
    return whole.union(_sorted_blocks(bodies, span)).union(_counted_windows(bodies, span)).distinct()


def union_of(ranges: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for lo, hi in sorted(ranges):
        if out and lo <= out[-1][1]:
            out[-1] = (out[-1][0], max(hi, out[-1][1]))
        else:
            out.append((lo, hi))
    return out


def whole_characters(raw: bytes, spans: list[tuple[int, int]]) -> str:
    """The text outside the spans; of a character that a span's end cuts through nothing is left."""
    kept, at = [], 0
    for lo, hi in spans:
        while lo < len(raw) and raw[lo] & 0xC0 == 0x80:
            lo -= 1
        while hi < len(raw) and raw[hi] & 0xC0 == 0x80:
            hi += 1
        kept.append(raw[at:lo])
        at = hi
    kept.append(raw[at:])
    return b"".join(kept).decode()


def dedup_spans(docs: DataFrame, span: int = SPAN, crowd: int = CROWD, with_bytes: bool = False) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256, text) for every row; ``with_bytes`` adds ``kept``, the bytes that are left.

    ``text`` is what is left as characters: a character of which a removed span covers some bytes only is left out as a whole.

    Texts are UTF-8 bytes, a null text is empty; matches don't cross texts. Every byte in a string of ``span`` bytes that also starts anywhere else,
    in the same text or another, is removed, judged on the input; ``span`` must be between 256 and 512. Rows with equal texts are each other's
    copies: from ``span`` bytes on nothing of them is left. A null doc_id stays null; an empty table gives none; other columns are ignored.
    """
    if not 256 <= span <= 512:
        raise ValueError("span must be between 256 and 512 bytes")
    ranges = covered(docs.select("doc_id", "text"), span, crowd).groupBy(*TEXT).agg(F.collect_list(F.struct("lo", "hi")).alias("ranges"))
    schema = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, text string, kept binary"

    def run(batches):
        for b in _few(batches):
            rows = []
            for doc, text, found in zip(*(b.column(i).to_pylist() for i in range(3)), strict=True):
                raw = (text or "").encode()
                spans = union_of([(r["lo"], r["hi"]) for r in found]) if found else []
                kept, at = [], 0
                for lo, hi in spans:
                    kept.append(raw[at:lo])
                    at = hi
                kept.append(raw[at:])
                left = b"".join(kept)
                rows.append((doc, len(raw), len(raw) - len(left), len(spans), hashlib.sha256(left).hexdigest(), whole_characters(raw, spans), left if with_bytes else None))
            types = [pa.int64()] * 4 + [pa.string(), pa.string(), pa.binary()]
            yield _columns(schema, *(pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)))

    joined = docs.select(*_identity(), F.col("doc_id").cast("long"), "text").join(ranges, TEXT, "left").select("doc_id", "text", "ranges")
    out = joined.mapInArrow(run, schema)
    return out if with_bytes else out.drop("kept")


ORACLE_SQL = f"""
    WITH d AS (
        SELECT doc_id, hex(encode(coalesce(text, ''))) AS h, octet_length(encode(coalesce(text, ''))) AS n FROM documents
    ), w AS (
        SELECT doc_id, i, md5(substr(h, 2 * i + 1, {2 * SPAN})) AS m FROM (SELECT doc_id, h, unnest(generate_series(0, n - {SPAN})) AS i FROM d)
    ), again AS (
        SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY m) AS c FROM w) WHERE c > 1
    ), marked AS (
        SELECT doc_id, i, CASE WHEN i - lag(i) OVER (PARTITION BY doc_id ORDER BY i) <= {SPAN} THEN 0 ELSE 1 END AS fresh FROM again
    ), gone AS (
        SELECT doc_id, min(i) AS lo, max(i) + {SPAN} AS hi FROM (SELECT *, sum(fresh) OVER (PARTITION BY doc_id ORDER BY i) AS g FROM marked) GROUP BY doc_id, g
    ), kept AS (
        SELECT doc_id, coalesce(lag(hi) OVER (PARTITION BY doc_id ORDER BY lo), 0) AS a, lo AS b FROM gone
        UNION ALL SELECT d.doc_id, coalesce(max(hi), 0), any_value(n) FROM d LEFT JOIN gone ON d.doc_id = gone.doc_id GROUP BY d.doc_id
    ), edges AS (
        SELECT kept.doc_id, h, a, b, a + length(regexp_extract(substr(h, 2 * a + 1, 6), '^([89AB].)*')) // 2 AS c,
               CASE WHEN substr(h, 2 * b + 1, 1) IN ('8', '9', 'A', 'B') THEN b - 1 - length(regexp_extract(substr(h, 2 * b - 5, 6), '([89AB].)*$')) // 2 ELSE b END AS e
        FROM kept JOIN d ON kept.doc_id = d.doc_id
    ), texts AS (
        SELECT doc_id, sha256(unhex(string_agg(substr(h, 2 * a + 1, 2 * (b - a)), '' ORDER BY a))) AS kept_sha256,
               decode(unhex(string_agg(substr(h, 2 * c + 1, 2 * greatest(e - c, 0)), '' ORDER BY a))) AS text
        FROM edges GROUP BY doc_id
    )
    SELECT d.doc_id, CAST(any_value(n) AS BIGINT) AS n_bytes, CAST(coalesce(sum(hi - lo), 0) AS BIGINT) AS n_removed, CAST(count(lo) AS BIGINT) AS n_spans, any_value(kept_sha256) AS kept_sha256, any_value(text) AS text
    FROM d LEFT JOIN gone ON d.doc_id = gone.doc_id JOIN texts ON texts.doc_id = d.doc_id GROUP BY d.doc_id
"""
