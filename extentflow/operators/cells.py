"""Windows whose extents end at rows: their aggregate is a step function over the range attribute.

Row s counts for every id in [s, s + R). In batch, sums and counts are prefix sums of marks (+v at s, -v at s + R); extremes are
running ones from both ends of blocks of R. ``CellFold`` keeps the steps themselves, row by row and in any arrival order, for streams.
"""

from __future__ import annotations

from bisect import bisect_left, bisect_right, insort
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import ids
from ..spec import EVERY_RANKS, EVERY_ROWS, PER_ROW, WindowSpec, validate
from . import aggregates as A
from . import scan
from .fold import covered, ranged_extreme, ranged_sum


def keep_ids(df: DataFrame, spec: WindowSpec, chunk_size: int) -> DataFrame | None:
    """The ids that an every-n spec keeps, or None for all."""
    if spec.kind == PER_ROW:
        return None
    if spec.kind == EVERY_ROWS:
        return df.where(F.pmod(F.col(spec.sattr), F.lit(spec.slide)) == 0).select(F.col(spec.attr).alias("wid")).distinct()
    numbered = scan.rank_rows(df.select(spec.attr), spec.attr, ids.div(F.col(spec.attr), chunk_size), "_r", spec.base)
    return numbered.where(F.pmod("_r", F.lit(spec.slide)) == 0).select(F.col(spec.attr).alias("wid")).distinct()


def edge_fold(df: DataFrame, spec: WindowSpec, aggs: list[A.Agg], strategy: str = "auto", chunk_size: int | None = None, with_rows: list[str] | None = None) -> DataFrame:
    """wid (attribute value of the defining row; pattr first, if any) and the aggregates over (wid - R, wid].

    Rows of one value define one extent. ``with_rows`` joins the extents back to the rows that define them and adds these columns.
    ``chunk_size`` (attribute units, R or more is best) bounds what one task sorts; frames are cut at multiples of R inside it, with a halo of R.
    """
    validate(spec, df.schema)
    keys = [spec.pattr] if spec.pattr else []
    rows = df.where(F.col(spec.attr).isNotNull())
    size = chunk_size or max(spec.range_, 1) * 4
    if strategy == "auto":
        strategy = "delta" if all(a.kind in A.INVERTIBLE for a in aggs) else "frame"
    out = {"delta": _delta, "frame": _frame, "window": _window}[strategy](rows, spec, aggs, keys, size)
    kept = keep_ids(rows, spec, size)
    if kept is not None:
        out = out.join(kept, "wid", "left_semi")
    if with_rows:
        named = rows.select(F.col(spec.attr).alias("wid"), *[k for k in keys if k not in with_rows], *with_rows)
        if spec.kind == EVERY_ROWS:
            named = rows.where(F.pmod(F.col(spec.sattr), F.lit(spec.slide)) == 0).select(F.col(spec.attr).alias("wid"), *with_rows)
        out = named.join(out, ["wid", *keys])
    return out


def _delta(rows, spec, aggs, keys, size):
    parts = A.parts_of(aggs)
    mark = lambda at, sign, own: F.struct(at.alias("wid"), F.lit(own).alias("_own"), *[(F.coalesce(c, F.lit(0)) * sign).cast("long").alias(n) for n, (_, c) in parts.items()])
    x = F.col(spec.attr)
    marks = rows.select(*keys, F.explode(F.array(mark(x, 1, 1), mark(x + F.lit(spec.range_), -1, 0))).alias("m")).select(*keys, "m.*")
    sums = marks.groupBy(*keys, "wid").agg(F.max("_own").alias("_own"), *[F.sum(n).alias(n) for n in parts])
    steps = scan.chunked_scan(sums, ["wid"], ids.div(F.col("wid"), size), {f"_{n}": ("sum", n) for n in parts}, keys)
    return steps.where("_own = 1").select(*keys, "wid", *[F.col(f"_{n}").alias(n) for n in parts]).select(*keys, "wid", *A.finish(aggs))


def _blocks_in_chunks(at: DataFrame, spec: WindowSpec, parts: dict[str, tuple], keys: list[str], size: int, peers: bool = False) -> DataFrame:
    """(keys, wid, parts) for each place of ``at`` (keys, wid, parts of one row; with ``peers`` several rows of a place): blocks of R cut (wid - R, wid] into the
    block's rows up to wid and the rest of the block before it. Both are running aggregates, so an extent costs the same however many rows it holds. Rows are shuffled
    once, in chunks of several blocks with a halo of R: inside, each place has its block's running aggregate, and each row is copied R - 1 further on, to the place of
    the last extent that holds it, into the next block."""
    wid, chunk, names = F.col("wid"), F.col("_chunk"), list(parts)
    span = max(size // spec.range_, 1)
    held = scan.with_halo(at, "wid", spec.range_, span * spec.range_).withColumn("_block", ids.div(wid, spec.range_)).repartition(*keys, "_chunk")
    fn = {"sum": F.sum, "min": F.min, "max": F.max}
    through = lambda block, order: Window.partitionBy(*keys, "_chunk", block).orderBy(order).rangeBetween(Window.unboundedPreceding, Window.currentRow)
    ahead, back = through("_block", F.asc("wid")), through("_in", F.desc("_at"))
    first = ~F.lag("wid").over(Window.partitionBy(*keys, "_chunk", "_block").orderBy("wid")).eqNullSafe(wid) if peers else F.lit(True)
    ends = held.select(*keys, "wid", "_chunk", "_block", *names, (F.col("_owner") & first).alias("_ends"), *[fn[m](n).over(ahead).alias(f"_{n}_ahead") for n, (m, _) in parts.items()])
    copy = lambda when, block, place, own: F.when(when, F.struct(block.alias("_in"), place.alias("_at"), F.lit(own).alias("_own")))
    block = F.col("_block")
    both = F.array(copy(F.col("_ends"), block, wid, True), copy(ids.div(block + 1, span) == chunk, block + 1, wid + F.lit(spec.range_ - 1), False))
    placed = ends.select(*keys, "wid", "_chunk", *names, *[f"_{n}_ahead" for n in names], F.inline(both)).where("_own is not null")
    halves = placed.select(*keys, "wid", "_own", *[f"_{n}_ahead" for n in names], *[fn[m](F.when(~F.col("_own"), F.col(n))).over(back).alias(f"_{n}_back") for n, (m, _) in parts.items()])
    merged = {"sum": lambda a, b: F.coalesce(a + b, a, b), "min": F.least, "max": F.greatest}
    return halves.where("_own").select(*keys, "wid", *[merged[m](F.col(f"_{n}_ahead"), F.col(f"_{n}_back")).alias(n) for n, (m, _) in parts.items()])


def _frame(rows, spec, aggs, keys, size):
    at = rows.groupBy(*keys, F.col(spec.attr).alias("wid")).agg(*A.start(aggs))
    return _blocks_in_chunks(at, spec, A.parts_of(aggs), keys, size).select(*keys, "wid", *A.finish(aggs))


def _window(rows, spec, aggs, keys, size):
    """The window clause of SQL over the rows themselves, peers not merged before, its frames cut at multiples of R: the baseline."""
    parts = A.parts_of(aggs)
    each = rows.select(*keys, F.col(spec.attr).alias("wid"), *[c.alias(n) for n, (_, c) in parts.items()])
    return _blocks_in_chunks(each, spec, parts, keys, size, peers=True).select(*keys, "wid", *A.finish(aggs))


ZERO = (0, 0, None, None)


def add_value(partial: tuple, v: int | None) -> tuple:
    """(count, sum, min, max) with one more row; there is no way back, nor need for one."""
    n, s, lo, hi = partial
    return (n + 1, s, lo, hi) if v is None else (n + 1, s + v, v if lo is None else min(lo, v), v if hi is None else max(hi, v))


@dataclass
class CellFold:
    """Steps of the aggregate over the attribute axis; each starts at a row (a *start* cell) or R behind one (an *expiry* cell).

    A cut takes its value from the step it splits: that of the greatest cell at or below it, or, behind a purge, the carried value of the
    greatest cell purged. Cells at one place are one cell.
    """

    range_: int
    slide: int = 1
    ranked: bool = False  # slide over ranks, else over arrival numbers
    base: int = 0
    at: list[int] = field(default_factory=list)
    value: dict[int, tuple] = field(default_factory=dict)
    rows: dict[int, list[int]] = field(default_factory=dict)  # start cells: arrival numbers of their rows
    carry: tuple = ZERO
    passed: int = 0  # rows emitted or dropped so far: the rank of the first row left
    bound: int | None = None

    def _cut(self, w: int) -> None:
        if w not in self.value:
            i = bisect_right(self.at, w)
            self.value[w] = self.value[self.at[i - 1]] if i else self.carry
            insort(self.at, w)

    def row(self, s: int, v: int | None = None, number: int = 0) -> bool:
        """Take one row; false if it comes after its place was closed."""
        if self.bound is not None and s < self.bound:
            return False
        self._cut(s)
        self._cut(s + self.range_)
        self.rows.setdefault(s, []).append(number)
        for i in range(bisect_left(self.at, s), bisect_left(self.at, s + self.range_)):
            w = self.at[i]
            self.value[w] = add_value(self.value[w], v)
        return True

    def close(self, p: int | None) -> list[tuple[int, tuple]]:
        """No later row has s < p (None: no later row at all): the answers of the ids below, in order."""
        end = len(self.at) if p is None else bisect_left(self.at, p)
        out = []
        for w in self.at[:end]:
            numbers = self.rows.pop(w, None)
            if numbers is not None:
                wanted = (self.passed + self.base) % self.slide == 0 if self.ranked else any(n % self.slide == 0 for n in numbers)
                self.passed += len(numbers)
                if wanted:
                    out.append((w, self.value[w]))
        if end:
            self.carry = self.value[self.at[end - 1]]
        for w in self.at[:end]:
            del self.value[w]
        del self.at[:end]
        self.bound = p if p is not None else self.bound
        return out

    def start_cells(self) -> dict[int, int]:
        return {w: self.value[w][0] for w in self.at if w in self.rows}

    def expiry_cells(self) -> dict[int, int]:
        return {w: self.value[w][0] for w in self.at if w not in self.rows}


def cell_trace(rows: list[int], range_: int) -> list[tuple[dict[int, int], dict[int, int]]]:
    """Start and expiry cells (with counts) after each row."""
    fold, out = CellFold(range_), []
    for s in rows:
        fold.row(s)
        out.append((fold.start_cells(), fold.expiry_cells()))
    return out


def all_cells(s: np.ndarray, valid: np.ndarray | None, v: np.ndarray | None, range_: int) -> tuple[np.ndarray, ...]:
    """(at, n, values, sum, least, greatest) of each cell of rows at ``s``: what ``CellFold`` holds after all of them, whatever their order. ``n`` counts rows, ``values`` those with one.
    Without values (None) only (at, n).

    A row counts for the cells from its own to the one before its expiry cell, so its partial is a range over places: sums by marks, extremes by ranges of powers of two.
    """
    at = np.unique(np.concatenate([s, s + range_]))
    first, behind, size = np.searchsorted(at, s), np.searchsorted(at, s + range_), len(at)
    if v is None:
        return at, covered(first, behind, size)
    start, stop, v = first[valid], behind[valid], v[valid]
    return at, covered(first, behind, size), covered(start, stop, size), ranged_sum(start, stop, v, size), ranged_extreme(start, stop, v, size, "min"), ranged_extreme(start, stop, v, size, "max")


def cell_fold(df: DataFrame, spec: WindowSpec, value: str | None, key: str | None = None) -> DataFrame:
    """The cells themselves in batch: (key, wid, n, s, lo, hi; without a value only key, wid, n), all cells of a group at once (``all_cells``), n log n for n rows however many an extent holds.
    A group of rows is in one task's memory; ``edge_fold`` gives the same extents by sums and frames at any size. ``key`` rows are a task's group; without one the
    axis is cut into shards with a halo of R, each its own group. Peers of a value come out as one row."""
    ranked = spec.kind == EVERY_RANKS
    if ranked and key is None:
        raise ValueError("ranks over the whole stream: use edge_fold, or a key")
    rows = df.where(F.col(spec.attr).isNotNull())
    if key is None:
        rows = scan.with_halo(rows.withColumn("_x", F.col(spec.attr)), "_x", spec.range_, max(spec.range_, 1) * 8)
        group = "_chunk"
    else:
        rows = rows.withColumn("_owner", F.lit(True))
        group = key
    wanted = F.coalesce(F.pmod(F.col(spec.sattr), F.lit(spec.slide)) == 0, F.lit(False)) if spec.kind == EVERY_ROWS else F.lit(True)
    narrow = rows.select(F.col(group).alias("_g"), F.col(spec.attr).cast("long").alias("_s"), *([F.col(value).cast("long").alias("_v")] if value else []), (F.col("_owner") & wanted).alias("_wanted"))
    kind = narrow.schema["_g"].dataType.simpleString()

    def run(table):
        s = table["_s"].to_numpy()
        valid, v = (table["_v"].is_valid().to_numpy(), table["_v"].fill_null(0).to_numpy()) if value else (None, None)
        at, n, *rest = all_cells(s, valid, v, spec.range_)
        own = np.unique(s[table["_wanted"].to_numpy()])
        if ranked:
            own = own[(np.searchsorted(np.sort(s), own) + spec.base) % spec.slide == 0]
        i = np.searchsorted(at, own)
        got = [pa.array(c[i], mask=rest[0][i] == 0) for c in rest[1:]]
        return pa.table([table["_g"].take(pa.array(np.zeros(len(i), np.int64))), pa.array(own), pa.array(n[i]), *got], names=["g", "wid", "n", *names])

    names = ["s", "lo", "hi"] if value else []
    folded = narrow.groupBy("_g").applyInArrow(run, ", ".join([f"g {kind}", *[f"{c} long" for c in ("wid", "n", *names)]]))
    return folded.withColumnRenamed("g", key) if key else folded.drop("g")
