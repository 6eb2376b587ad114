"""Exact top-k inner products: candidates by descending length, rotated partial sums and residual bounds.

Vectors are turned into integers floor(scale * x) first. An orthogonal rotation, from the singular vectors of all candidates (their d x d
second-moment matrix), moves length into the first coordinates. Candidates are taken in ``BANDS`` of falling length, one job each; the k best of a
query so far go from band to band, and a query whose k-th best score no vector of a band's greatest length can reach (Cauchy-Schwarz) isn't sent
to that band, nor are the band's candidates sent to a block without queries. What is left are cells of a block of queries and a chunk of candidates,
one task each, so neither side is ever gathered or broadcast.

A cell takes its candidates by descending length too, slice by slice, and extends the rotated products in stages whose ends come
from the singular values (``ENERGY``). After each stage the product so far plus the product of the lengths of what is left bounds
every score from above; rows and columns without a pair that can still reach its query's k-th best are cut out, and a slice without such a pair is
left. Pairs that stay to the end get their exact integer score. The k-th best starts from the scores against the ``HEAD`` longest candidates
of all, a fixed number of vectors sent to every task.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import discard, scratch

HEAD, BLOCK, SLICE = 1024, 16_384, 2048
LEAST_CHUNK, MOST_CHUNK, CELLS = 4096, 65_536, 64
BANDS = (1 / 16, 1 / 4)  # the first shares of the candidates, by falling length; the rest is one band
ENERGY = (0.5, 0.75, 0.9)  # shares of the second moments that end a stage
MOST_ROTATED = 2048  # wider vectors keep their coordinates: the bound holds for any basis
NO_ID = (1 << 63) - 1


def to_integers(vectors: DataFrame, scale: int) -> DataFrame:
    """(vec_id, v, len2): v is floor(scale * x) as packed 64-bit integers; vectors that are null or hold null or non-finite components are left out.

    An empty vector is a vector whose products are all 0. A null id becomes ``NO_ID``, the last of all.
    """

    def run(batches):
        for batch in batches:
            lists = batch.column(1)
            size = pc.fill_null(pc.list_value_length(lists), 0).to_numpy(zero_copy_only=False).astype(np.int64)
            flat = pc.fill_null(lists.flatten(), float("nan")).to_numpy(zero_copy_only=False)
            end = np.cumsum(size)
            bad = np.concatenate([[0], np.cumsum(~np.isfinite(flat))])
            keep = np.flatnonzero(~np.asarray(lists.is_null()) & (bad[end] == bad[end - size]))
            ints = np.floor(scale * np.where(np.isfinite(flat), flat, 0.0)).astype("<i8")
            squares = np.concatenate([[0.0], np.cumsum(ints.astype(np.float64) ** 2)]) if len(set(size[keep].tolist())) > 1 else None
            if squares is None and len(keep):
                width = int(size[keep[0]])
                rows = ints[(end - size)[keep][:, None] + np.arange(width)]
                len2 = (rows.astype(np.float64) ** 2).sum(axis=1)
                packed = [r.tobytes() for r in rows]
            else:
                packed = [ints[end[i] - size[i] : end[i]].tobytes() for i in keep]
                len2 = np.array([float((ints[end[i] - size[i] : end[i]].astype(np.float64) ** 2).sum()) for i in keep])
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(keep)), pa.array(packed, pa.binary()), pa.array(len2, pa.float64())], ["vec_id", "v", "len2"])

    return vectors.select(F.coalesce(F.col("vec_id").cast("long"), F.lit(NO_ID)).alias("vec_id"), F.col("embedding").cast("array<double>")).mapInArrow(run, "vec_id long, v binary, len2 double")


def _matrix(packed: list[bytes], width: int) -> np.ndarray:
    """Rows as float64, shorter ones padded with zeros, which adds nothing to a product."""
    if packed and all(len(p) == 8 * width for p in packed):
        return np.frombuffer(b"".join(packed), "<i8").reshape(len(packed), width).astype(np.float64)
    out = np.zeros((len(packed), width))
    for i, p in enumerate(packed):
        out[i, : len(p) // 8] = np.frombuffer(p, "<i8")
    return out


def rotation(ints: DataFrame, width: int) -> tuple[np.ndarray, list[int]]:
    """Right singular vectors of all candidates by falling singular value, and the ends of the stages.

    Each task sums the products of its vectors; the sums meet row by row of the matrix, and ``width`` rows, at most ``MOST_ROTATED``, reach the driver.
    """
    if width > MOST_ROTATED:
        return np.eye(width), sorted({max(1, width // 2), width})

    def run(batches):
        total = np.zeros((width, width))
        for batch in batches:
            x = _matrix(batch.column(0).to_pylist(), width)
            total += x.T @ x
        i, j = np.divmod(np.arange(width * width), width)
        yield pa.RecordBatch.from_arrays([pa.array(i), pa.array(j), pa.array(total.ravel())], ["i", "j", "s"])

    sums = ints.select("v").mapInArrow(run, "i long, j long, s double").groupBy("i", "j").agg(F.sum("s").alias("s"))
    rows = sums.groupBy("i").agg(F.transform(F.array_sort(F.collect_list(F.struct("j", "s"))), lambda x: x["s"]).alias("row")).collect()
    moments = np.zeros((width, width))
    for r in rows:
        moments[r.i] = r.row
    basis, value, _ = np.linalg.svd(moments)
    share = np.cumsum(value) / max(value.sum(), 1e-300)
    return basis, sorted({int(np.searchsorted(share, e)) + 1 for e in ENERGY} - {width, width + 1} | {width})


class _Best:
    """The k best (score, smaller id first) of each query, kept as rows sorted from best to worst."""

    def __init__(self, n: int, k: int):
        self.k, self.score, self.at = k, np.full((n, k), -np.inf), np.full((n, k), -1)
        self.id = np.full((n, k), NO_ID)

    def least(self) -> np.ndarray:
        return self.score[:, -1]

    def add(self, q: np.ndarray, at: np.ndarray, ids: np.ndarray, scores: np.ndarray) -> None:
        """Rows (query index, candidate index, id, score); a pair must not come twice."""
        if len(q) == 0:
            return
        touched, k = np.unique(q), self.k
        allq = np.concatenate([np.repeat(touched, k), q])
        alla = np.concatenate([self.at[touched].ravel(), at])
        alli = np.concatenate([self.id[touched].ravel(), ids])
        alls = np.concatenate([self.score[touched].ravel(), scores])
        order = np.lexsort((alli, -alls, allq))
        begin = np.searchsorted(allq[order], touched)
        rows = order[begin[:, None] + np.arange(k)]
        self.score[touched], self.id[touched], self.at[touched] = alls[rows], alli[rows], alla[rows]


def search_cell(queries, candidates, basis: np.ndarray, ends: list[int], floor: np.ndarray, k: int, trace: list | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Best k candidates of one cell for each query: (query index, candidate index, score).

    ``queries``: (row numbers, vectors); ``candidates``: (row numbers, ids, vectors). A row is not its own candidate: one whose number is the query's is
    passed over (-1: none is). ``floor``: a score that k others reach. ``trace`` gets, for each slice, the pairs left after each stage.
    """
    (qrow, q), (crow, cid, c) = queries, candidates
    length = np.sqrt((c * c).sum(axis=1))
    order = np.lexsort((cid, -length))
    length = length[order]
    rq, rc = q @ basis, (c @ basis)[order]
    qlen = np.sqrt((q * q).sum(axis=1))
    rest = lambda x, at: np.sqrt((x[:, at:] ** 2).sum(axis=1))
    qrest, crest = {e: rest(rq, e) for e in ends}, {e: rest(rc, e) for e in ends}
    slack = 1e-9 * (1 + qlen * (length[0] if len(length) else 0))  # for rounding in the rotated products
    best = _Best(len(q), k)
    for at in range(0, len(order), SLICE):
        need = np.maximum(best.least(), floor) - slack
        rows = np.flatnonzero(qlen * length[at] >= need)
        if not len(rows):
            break
        cols = np.arange(at, min(at + SLICE, len(order)))
        partial, done, hit, left = np.zeros((len(rows), len(cols))), 0, None, []
        for e in ends:
            partial += rq[rows, done:e] @ rc[cols, done:e].T
            bound = partial if e == ends[-1] else partial + qrest[e][rows, None] * crest[e][None, cols]
            hit = bound >= need[rows, None]
            left.append(int(hit.sum()))
            if not left[-1]:
                break
            done = e
            some, other = hit.any(axis=1), hit.any(axis=0)
            if e != ends[-1] and (some.mean() < 0.75 or other.mean() < 0.75):
                rows, cols, partial, hit = rows[some], cols[other], partial[np.ix_(some, other)], hit[np.ix_(some, other)]
        if trace is not None:
            trace.append(left)
        i, j = np.nonzero(hit)
        i, j = rows[i], order[cols[j]]
        kept = qrow[i] != crow[j]
        i, j = i[kept], j[kept]
        score = np.concatenate([np.einsum("ij,ij->i", q[i[s : s + 65536]], c[j[s : s + 65536]]) for s in range(0, len(i), 65536)] or [np.zeros(0)])
        good = score >= np.maximum(best.least(), floor)[i]
        best.add(i[good], j[good], cid[j[good]], score[good])
    i, j = np.nonzero(best.at >= 0)
    return i, best.at[i, j], best.score[i, j]


def _pmod_hash(salt: int, parts: int) -> Column:
    return F.pmod(F.xxhash64(F.lit(salt), "row"), F.lit(parts))


def _floors(queries: DataFrame, head: list, width: int, k: int) -> DataFrame:
    """``queries`` with ``need``, the k-th best score against the head: at least k others reach it."""
    rows, vectors = np.array([r.row for r in head], np.int64), _matrix([bytes(r.v) for r in head], width)

    def run(batches):
        for b in batches:
            s = _matrix(b.column(b.schema.get_field_index("v")).to_pylist(), width) @ vectors.T
            own = np.where(b.column(b.schema.get_field_index("copies")).to_numpy() > 1, -1, b.column(b.schema.get_field_index("row")).to_numpy())
            s[own[:, None] == rows[None, :]] = -np.inf
            need = np.partition(s, len(rows) - k, axis=1)[:, len(rows) - k] if len(rows) > k else np.full(len(own), -np.inf)
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(need)], [*b.schema.names, "need"])

    fields = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in queries.schema)
    return queries.mapInArrow(run, f"{fields}, need double")


def _cells(queries: DataFrame, band: DataFrame, chunks: int, blocks: list[int], basis: np.ndarray, ends: list[int], k: int) -> DataFrame:
    """(row, best): for each query the best of each chunk of a band, as structs (minus, vec_id, copies)."""
    width = basis.shape[0]
    left = queries.withColumn("chunk", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(chunks - 1).cast("long")))).select("block", "chunk", "row", "copies", "need", "v")
    right = band.withColumn("chunk", _pmod_hash(2, chunks)).withColumn("block", F.explode(F.array(*map(F.lit, blocks)).cast("array<long>"))).select("block", "chunk", "row", "vec_id", "copies", "v")
    schema = "row long, minus long, vec_id long, copies long"

    def cell(a: pa.Table, b: pa.Table) -> pa.Table:
        column = lambda t, name: t.column(name).to_numpy()
        row, copies, crow = column(a, "row"), column(b, "copies"), column(b, "row")
        own = np.where(column(a, "copies") > 1, -1, row)  # a row that is there several times is its own repeats' candidate
        c = (crow, column(b, "vec_id"), _matrix(b.column("v").to_pylist(), width))
        if not len(row) or not len(crow):
            i, j, score = np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)
        else:
            i, j, score = search_cell((own, _matrix(a.column("v").to_pylist(), width)), c, basis, ends, column(a, "need"), k)
        found = [row[i], -score.astype(np.int64), c[1][j], copies[j] - (crow[j] == row[i])]
        return pa.table([pa.array(x, pa.int64()) for x in found], ["row", "minus", "vec_id", "copies"])

    return left.groupBy("block", "chunk").cogroup(right.groupBy("block", "chunk")).applyInArrow(cell, schema)


def top_k(vectors: DataFrame, is_query: Column, k: int = 20, scale: int = 64, least_chunk: int = LEAST_CHUNK, block: int = BLOCK) -> DataFrame:
    """(query_id, rank, vec_id, score): for each row that meets ``is_query`` (a condition on vec_id) its k best other rows.

    Ties go to the smaller vec_id, a null one last; a query with fewer candidates has fewer rows. Vectors that are null or hold null or non-finite
    components take no part. A row is never its own candidate, but every other row is, whether it repeats the query's id, its
    vector or both; a query that is there twice is answered twice. Shorter vectors count as padded with zeros. Scores are exact
    while every partial sum stays below 2**53. An empty table gives no rows. Other columns are ignored.
    """
    distinct = to_integers(vectors, scale).groupBy("vec_id", "v").agg(F.first("len2").alias("len2"), F.count("*").alias("copies"))
    ints = scratch(distinct.withColumn("row", F.monotonically_increasing_id()), "ints")
    shares = F.percentile_approx("len2", F.array(*[F.lit(1 - s) for s in BANDS]), F.lit(10_000)).alias("cuts")
    about = ints.agg(F.count("*").alias("n"), F.max(F.octet_length("v")).alias("bytes"), F.count(F.when(is_query & (F.col("vec_id") != NO_ID), 1)).alias("queries"), shares).first()
    n, width, blocks = about.n, max(1, (about.bytes or 0) // 8), max(1, -(-about.queries // block))
    basis, ends = rotation(ints, width)
    head = ints.orderBy(F.col("len2").desc(), "row").limit(HEAD).select("row", "v").collect()
    asked = ints.where(is_query & (F.col("vec_id") != NO_ID)).withColumn("block", _pmod_hash(1, blocks))
    queries = scratch(_floors(asked, head, width, k), "queries")
    best, edges = None, [float("inf"), *(about.cuts or []), -1.0]
    for high, low in zip(edges, edges[1:], strict=False):
        band = ints.where((F.col("len2") <= high) & (F.col("len2") > low))
        size = band.agg(F.count("*").alias("n"), F.max("len2").alias("most")).first()
        if not size.n:
            continue
        reach = queries if best is None else queries.join(best.select(F.col("row").alias("_r"), F.when(F.size("best") >= k, -F.get("best", F.lit(k - 1))["minus"]).cast("double").alias("kth")), F.col("row") == F.col("_r"), "left").withColumn("need", F.greatest("need", "kth")).drop("_r", "kth")
        live = reach.where(F.sqrt(F.col("len2") * F.lit(size.most)) * (1 + 1e-9) + 1e-6 >= F.col("need"))
        some = sorted(r.block for r in live.select("block").distinct().collect())  # as many numbers as there are blocks
        if not some:
            break
        chunk = min(MOST_CHUNK, max(least_chunk, -(-n // CELLS)))
        found = _cells(live, band, max(1, -(-size.n // chunk)), some, basis, ends, k)
        both = found.select("row", F.struct("minus", "vec_id", "copies").alias("b"))
        both = both if best is None else both.union(best.select("row", F.explode("best")))
        # At most k entries of a query from each cell and k from the bands before: the lists are bounded by k times the number of chunks.
        merged = scratch(both.groupBy("row").agg(F.slice(F.array_sort(F.collect_list("b")), 1, k).alias("best")), "best")
        if best is not None:
            discard(best)
        best = merged
    if best is None:
        return ints.limit(0).select(F.col("vec_id").alias("query_id"), F.lit(0).alias("rank"), "vec_id", F.lit(0).cast("long").alias("score"))
    spread = F.slice(F.flatten(F.transform("best", lambda b: F.array_repeat(b, F.least(b["copies"], F.lit(k)).cast("int")))), 1, k)
    named = best.join(queries.select("row", F.col("vec_id").alias("query_id"), "copies"), "row").select("query_id", spread.alias("best"), F.explode(F.sequence(F.lit(1).cast("long"), "copies")))
    ranked = named.select("query_id", F.posexplode("best").alias("at", "b"))
    return ranked.select("query_id", (F.col("at") + 1).cast("int").alias("rank"), F.nullif(F.col("b.vec_id"), F.lit(NO_ID)).alias("vec_id"), (-F.col("b.minus")).alias("score"))
