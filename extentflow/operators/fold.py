"""Folds: aggregates for each window extent, in one pass over the rows, by several strategies with one result.

rows     one row for each id, then a group-by in which the id is one more key; k = R/S copies before the shuffle's partial aggregate
range    a row updates all its ids' partials inside a task (Arrow), without being copied
delta    sums and counts: one mark where a row's ids begin and one behind their end, then a prefix sum; no factor k at all
pane     sub-windows of gcd(R, S) are aggregated first and shared by all extents that cover them
holistic medians from panes that keep how often each value occurs; sketch: from quantile sketches, approximate
blocks   extremes over panes from prefix and suffix extremes of blocks of R/gcd panes: constant work for each extent
"""

from __future__ import annotations

from math import gcd

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import ids
from ..spec import LANDMARK, PARTITIONED, SLIDING, WindowSpec, classify, normalise, validate
from . import aggregates as A
from .scan import chunked_scan
from .tagging import ranked, resolve_origin, tag

ROWS_LIMIT = 64  # the rows form is refused by ``auto`` above so many copies
CHUNK_IDS, SPAN_IDS = 4096, 1 << 16


def fold(df: DataFrame, spec: WindowSpec, aggs: list[A.Agg], keys: list[str] | None = None, strategy: str = "auto", emit_empty: bool = False) -> DataFrame:
    """keys, wid and one column for each aggregate; ids without a row are left out unless ``emit_empty`` (then for every key, ids up to the last).

    A partitioned spec groups by its partition. A null attribute is in no extent, a null value changes no aggregate but count(*), a null key is a group.
    """
    spec, keys = normalise(spec, list(keys or []))
    spec = resolve_origin(df, validate(spec, df.schema))
    if spec.kind == PARTITIONED:
        df = ranked(df.where(F.col(spec.attr).isNotNull()), spec)
        keys = [spec.pattr, *[k for k in keys if k != spec.pattr]]
        spec = WindowSpec(SLIDING, "_rank", spec.range_, spec.slide, 0)
    if spec.kind == LANDMARK:
        return _landmark(df, spec, aggs, keys)
    if spec.kind != SLIDING:
        raise ValueError(f"{classify(spec).value} windows are folded in operators.cells")
    if strategy == "auto":
        from ..plans.planner import choose

        strategy = choose(spec, aggs)
    needed = list(dict.fromkeys([*keys, spec.attr, *[a.column for a in aggs if a.column]]))
    narrow = df.select(*needed).where(F.col(spec.attr).isNotNull())
    out = {"rows": _rows, "range": _range, "delta": _delta, "pane": _pane, "blocks": _blocks, "native": _native, "holistic": _holistic, "sketch": _sketch}[strategy](narrow, spec, aggs, keys)
    return _with_empty(out, aggs, keys) if emit_empty else out


def _rows(df, spec, aggs, keys):
    if any(a.kind in A.HOLISTIC for a in aggs):
        return tag(df, spec, "rows").groupBy(*keys, "wid").agg(*[F.percentile(a.column, F.lit(0.5)).alias(a.name) for a in aggs])
    return tag(df, spec, "rows").groupBy(*keys, "wid").agg(*A.start(aggs)).select(*keys, "wid", *A.finish(aggs))


def _range(df, spec, aggs, keys):
    """Rows update their ids' partials inside a batch, in stretches of ``SPAN_IDS`` ids: sums by differences, extremes by ranges of powers of two."""
    parts = A.parts_of(aggs)
    tagged = tag(df, spec, "range").select(*keys, F.col("wid.lo").alias("_lo"), F.col("wid.hi").alias("_hi"), *[c.cast("long").alias(n) for n, (_, c) in parts.items()])
    schema = tagged.drop("_lo", "_hi").schema.fields
    from pyspark.sql import types as T

    out_schema = T.StructType([*schema[: len(keys)], T.StructField("wid", T.LongType()), *schema[len(keys) :]])
    kinds, n_keys = [m for m, _ in parts.values()], len(keys)

    def run(batches):
        for b in batches:
            cols = [b.column(i) for i in range(b.num_columns)]
            lo, hi = cols[n_keys].to_numpy(), cols[n_keys + 1].to_numpy()
            if not len(lo):
                continue
            code = np.zeros(len(lo), np.int64)
            for c in cols[:n_keys]:
                coded = c.dictionary_encode(null_encoding="encode")
                code = np.unique(code * (len(coded.dictionary) + 1) + coded.indices.to_numpy(), return_inverse=True)[1]
            order = np.lexsort((lo, code))
            stretch = lo[order] // SPAN_IDS
            cuts = np.flatnonzero((np.diff(code[order]) != 0) | (np.diff(stretch) != 0)) + 1
            values = [(~np.asarray(c.is_null()), c.fill_null(0).to_numpy()) for c in cols[n_keys + 2 :]]
            for rows in np.split(order, cuts):
                base = lo[rows[0]]
                first, behind = lo[rows] - base, hi[rows] - base + 1
                live = np.flatnonzero(covered(first, behind) > 0)
                arrays = []
                for m, (valid, v) in zip(kinds, values, strict=True):
                    ok = valid[rows]
                    got = (ranged_sum if m == "sum" else ranged_extreme)(first[ok], behind[ok], v[rows][ok], int(behind.max()), m)
                    seen = covered(first[ok], behind[ok], int(behind.max())) > 0
                    arrays.append(pa.array(got[live], pa.int64(), mask=~seen[live]))
                at = pa.array(np.full(len(live), rows[0]))
                yield pa.RecordBatch.from_arrays([*[c.take(at) for c in cols[:n_keys]], pa.array(live + base), *arrays], names=out_schema.names)

    return tagged.mapInArrow(run, out_schema).groupBy(*keys, "wid").agg(*A.merge(aggs)).select(*keys, "wid", *A.finish(aggs))


def covered(first: np.ndarray, behind: np.ndarray, size: int | None = None) -> np.ndarray:
    """How many of the ranges first .. behind - 1 hold each of the places 0 .. size - 1."""
    size = int(behind.max()) if size is None else size
    marks = np.bincount(first, minlength=size + 1)[: size + 1] - np.bincount(behind, minlength=size + 1)[: size + 1]
    return np.cumsum(marks)[:-1]


def ranged_sum(first: np.ndarray, behind: np.ndarray, v: np.ndarray, size: int, _kind: str = "sum") -> np.ndarray:
    marks = np.zeros(size + 1, np.int64)
    np.add.at(marks, first, v)
    np.subtract.at(marks, behind, v)
    return np.cumsum(marks)[:-1]


def ranged_extreme(first: np.ndarray, behind: np.ndarray, v: np.ndarray, size: int, kind: str) -> np.ndarray:
    """The least or greatest value of the ranges that hold each place: a range is two overlapping ones of a power of two, which are halved down to places."""
    step, none = (np.minimum, np.iinfo(np.int64).max) if kind == "min" else (np.maximum, np.iinfo(np.int64).min)
    level = np.frexp((behind - first).astype(np.float64))[1] - 1  # floor of the logarithm
    acc = np.full(size, none, np.int64)
    for k in range(int(level.max(initial=0)), -1, -1):
        half = 1 << k
        if k < level.max(initial=0):  # ranges of twice the length, acc[i] for i .. i + 2 * half - 1, become two of this one
            halved = acc.copy()
            halved[half:] = step(halved[half:], acc[: size - half])
            acc = halved
        own = level == k
        step.at(acc, first[own], v[own])
        step.at(acc, behind[own] - half, v[own])
    return acc


def _delta(df, spec, aggs, keys):
    """Marks, a prefix sum over ids, and the step function written out up to the next mark."""
    if not all(a.kind in A.INVERTIBLE for a in aggs):
        raise ValueError("only sums and counts can be taken back")
    parts = A.parts_of(aggs)
    tagged = tag(df, spec, "range")
    values = [F.coalesce(c, F.lit(0)).cast("long") for _, c in parts.values()]
    mark = lambda at, sign: F.struct(at.alias("wid"), F.lit(sign).cast("long").alias("_rows"), *[(v * sign).alias(n) for n, v in zip(parts, values, strict=True)])
    marks = tagged.select(*keys, F.explode(F.array(mark(F.col("wid.lo"), 1), mark(F.col("wid.hi") + 1, -1))).alias("m")).select(*keys, "m.*")
    sums = marks.groupBy(*keys, "wid").agg(*[F.sum(n).alias(n) for n in ["_rows", *parts]])
    chunk = ids.div(F.col("wid"), CHUNK_IDS)
    stepped = chunked_scan(sums, ["wid"], chunk, {f"_{n}": ("sum", n) for n in ["_rows", *parts]} | {"_next": ("min", "wid", "before", True)}, keys)
    live = stepped.where("__rows > 0").select(*keys, F.explode(F.sequence(F.col("wid"), F.col("_next") - 1)).alias("wid"), *[F.col(f"_{n}").alias(n) for n in parts])
    return live.select(*keys, "wid", *A.finish(aggs))


def pane_width(spec: WindowSpec) -> int:
    return gcd(spec.range_, spec.slide)


def panes(df: DataFrame, spec: WindowSpec, aggs: list[A.Agg], keys: list[str]) -> DataFrame:
    """(keys, pane, partials): the table that several specs with this pane width can share."""
    return df.groupBy(*keys, ids.div(F.col(spec.attr) - F.lit(spec.origin), pane_width(spec)).alias("pane")).agg(*A.start(aggs))


def _pane_ids(spec: WindowSpec) -> tuple[Column, Column]:
    x = F.col("pane") * F.lit(pane_width(spec)) + F.lit(spec.origin)
    return ids.first_id(spec, x), ids.last_id(spec, x)


def _pane(df, spec, aggs, keys):
    lo, hi = _pane_ids(spec)
    parts = panes(df, spec, aggs, keys)
    if spec.range_ < spec.slide:
        parts = parts.where(lo <= hi)
    return parts.withColumn("wid", F.explode(F.sequence(lo, hi))).groupBy(*keys, "wid").agg(*A.merge(aggs)).select(*keys, "wid", *A.finish(aggs))


def _blocks(df, spec, aggs, keys):
    """Extremes of any R/gcd neighbouring panes: the suffix of one block and the prefix of the next."""
    if not all(a.kind in A.EXTREME for a in aggs):
        raise ValueError("blocks are for extremes")
    if spec.range_ < spec.slide:
        return _pane(df, spec, aggs, keys)
    g = pane_width(spec)
    span, step = spec.range_ // g, spec.slide // g
    parts = A.parts_of(aggs)
    got = panes(df, spec, aggs, keys).withColumn("block", ids.div(F.col("pane"), span))
    # Only blocks next to a pane with rows can matter; their panes are written out, so that prefixes are there at every pane.
    near = got.select(*keys, F.explode(F.array(F.col("block"), F.col("block") + 1)).alias("block")).distinct()
    spine = near.select(*keys, "block", F.explode(F.sequence(F.col("block") * span, F.col("block") * span + (span - 1))).alias("pane"))
    on = F.lit(True)
    right = got.select(*[F.col(k).alias(f"_{k}") for k in keys], F.col("pane").alias("_pane"), *parts)
    on = spine["pane"] == right["_pane"]
    for k in keys:
        on = on & spine[k].eqNullSafe(right[f"_{k}"])
    dense = spine.join(right, on, "left").select(*keys, "block", "pane", *parts)
    ahead = Window.partitionBy(*keys, "block").orderBy("pane")
    back = Window.partitionBy(*keys, "block").orderBy(F.col("pane").desc())
    agg = {"min": F.min, "max": F.max}
    swept = dense.select(*keys, "pane", *[agg[m](n).over(ahead).alias(f"p_{n}") for n, (m, _) in parts.items()], *[agg[m](n).over(back).alias(f"s_{n}") for n, (m, _) in parts.items()])
    # An extent ends with pane (w + 1) * step - 1: that pane's prefix, and the suffix at the extent's first pane.
    ends = swept.where(F.pmod(F.col("pane") + 1, F.lit(step)) == 0).select(*keys, ids.div(F.col("pane") + 1, step).alias("_w1"), *[F.col(f"p_{n}").alias(n) for n in parts])
    starts = swept.where((F.pmod(F.col("pane") + span, F.lit(step)) == 0)).select(*keys, ids.div(F.col("pane") + span, step).alias("_w1"), *[F.col(f"s_{n}").alias(n) for n in parts])
    both = ends.union(starts).groupBy(*keys, "_w1").agg(*A.merge(aggs))
    kept = both.where("_w1 >= 1").where(F.coalesce(*[F.col(n).isNotNull() for n in parts]) if len(parts) == 1 else F.greatest(*[F.col(n).isNotNull().cast("int") for n in parts]) == 1)
    return kept.select(*keys, (F.col("_w1") - 1).alias("wid"), *A.finish(aggs))


def _holistic(df, spec, aggs, keys):
    """Medians: panes keep how often each value occurs, extents merge these counts."""
    out = None
    lo, hi = _pane_ids(spec)
    for a in aggs:
        counts = df.where(F.col(a.column).isNotNull()).groupBy(*keys, ids.div(F.col(spec.attr) - F.lit(spec.origin), pane_width(spec)).alias("pane"), F.col(a.column).alias("_v")).agg(F.count("*").alias("_n"))
        merged = counts.where(lo <= hi).withColumn("wid", F.explode(F.sequence(lo, hi))).groupBy(*keys, "wid", "_v").agg(F.sum("_n").alias("_n"))
        one = merged.groupBy(*keys, "wid").agg(F.percentile(F.col("_v"), F.lit(0.5), F.col("_n")).alias(a.name))
        out = one if out is None else out.join(one, [*keys, "wid"])
    return out


def _sketch(df, spec, aggs, keys):
    """Approximate medians: a quantile sketch for each pane, merged for each extent."""
    lo, hi = _pane_ids(spec)
    parts = [F.kll_sketch_agg_double(F.col(a.column).cast("double")).alias(a.name) for a in aggs]
    got = df.groupBy(*keys, ids.div(F.col(spec.attr) - F.lit(spec.origin), pane_width(spec)).alias("pane")).agg(*parts).where(lo <= hi).withColumn("wid", F.explode(F.sequence(lo, hi)))
    lists = got.groupBy(*keys, "wid").agg(*[F.collect_list(a.name).alias(a.name) for a in aggs])  # R/gcd sketches of fixed size
    merged = [F.aggregate(a.name, F.lit(None).cast("binary"), lambda x, k: F.when(x.isNull(), k).otherwise(F.kll_sketch_merge_double(x, k))).alias(a.name) for a in aggs]
    return lists.select(*keys, "wid", *merged).select(*keys, "wid", *[F.kll_sketch_get_quantile_double(a.name, F.lit(0.5)).alias(a.name) for a in aggs])


def _native(df, spec, aggs, keys):
    """The engine's own time windows over the attribute as microseconds; needs S <= R."""
    if spec.slide > spec.range_:
        raise ValueError("the engine's windows have no gaps")
    stamp = F.timestamp_micros(F.col(spec.attr) - F.lit(spec.origin))
    w = F.window(stamp, f"{spec.range_} microseconds", f"{spec.slide} microseconds")
    got = df.groupBy(*keys, w.alias("w")).agg(*A.start(aggs))
    wid = ids.div(F.unix_micros(F.col("w.end")), spec.slide) - 1
    return got.select(*keys, wid.alias("wid"), *A.finish(aggs)).where("wid >= 0")


def _landmark(df, spec, aggs, keys):
    """Partials of slides, then a running merge; ids between two slides with rows repeat the earlier one's result, up to the last id of all."""
    parts = A.parts_of(aggs)
    slides = df.where(F.col(spec.attr).isNotNull()).groupBy(*keys, ids.first_id(spec, F.col(spec.attr)).alias("wid")).agg(*A.start(aggs))
    chunk = ids.div(F.col("wid"), CHUNK_IDS)
    run = chunked_scan(slides, ["wid"], chunk, {f"_{n}": (m, n) for n, (m, _) in parts.items()} | {"_next": ("min", "wid", "before", True)}, keys)
    ahead = run.select(*keys, "wid", "_next", *[F.col(f"_{n}").alias(n) for n in parts])
    last = slides.agg(F.max("wid")).scalar()
    filled = ahead.select(*keys, F.explode(F.sequence(F.col("wid"), F.coalesce(F.col("_next") - 1, last))).alias("wid"), *parts)
    return filled.select(*keys, "wid", *A.finish(aggs))


def _with_empty(out, aggs, keys):
    """Every key with every id from 0 to the last: counts 0, others null."""
    series = F.explode(F.sequence(F.lit(0).cast("long"), out.agg(F.max("wid")).scalar() if keys else F.col("_last"))).alias("wid")
    spine = out.select(*keys).distinct().select(*keys, series) if keys else out.agg(F.max("wid").alias("_last")).where("_last is not null").select(series)
    right = out.select(*[F.col(k).alias(f"_{k}") for k in keys], F.col("wid").alias("_wid"), *[a.name for a in aggs])
    on = spine["wid"] == right["_wid"]
    for k in keys:
        on = on & spine[k].eqNullSafe(right[f"_{k}"])
    return spine.join(right, on, "left").select(*keys, "wid", *[F.coalesce(a.name, F.lit(0)).alias(a.name) if a.kind == "count" else F.col(a.name) for a in aggs])
