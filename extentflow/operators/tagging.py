"""Taggers: rows get the ids of the extents they belong to, closers get the id they close."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import ids
from ..spec import EVERY_RANKS, EVERY_ROWS, LANDMARK, PARTITIONED, PER_ROW, WindowSpec
from . import scan

FORMS = ("range", "set", "rows")


def resolve_origin(df: DataFrame, spec: WindowSpec) -> WindowSpec:
    """A spec without origin takes the attribute's minimum: one aggregate and one number on the driver."""
    from dataclasses import replace

    if spec.origin is not None or spec.kind in (PER_ROW, EVERY_ROWS, EVERY_RANKS):
        return spec
    return replace(spec, origin=df.agg(F.min(spec.attr)).first()[0] or 0)


def ranked(df: DataFrame, spec: WindowSpec, chunk: Column | None = None) -> DataFrame:
    """Partitioned row counts need one counter for each key: the 0-based rank in the key becomes the attribute ``_rank``."""
    return scan.rank_in_key(df, spec.pattr, [spec.attr], "_rank", chunk) if spec.kind == PARTITIONED else df


def tag(df: DataFrame, spec: WindowSpec, form: str = "range", chunk: Column | None = None) -> DataFrame:
    """Append ``wid``: a struct lo..hi (*range*), an array (*set*), or one row for each id (*rows*).

    Rows with a null attribute are in no extent, nor are rows in the gaps of S > R; neither is kept. For kinds whose extents end at rows
    the range is the interval in which their ids lie, and only *range* is defined.
    """
    if form not in FORMS:
        raise ValueError(f"form must be one of {FORMS}")
    data_driven = spec.kind in (PER_ROW, EVERY_ROWS, EVERY_RANKS)
    if form != "range" and (data_driven or spec.kind == LANDMARK):
        raise ValueError("ids of this kind are known as a range only")
    x = F.col("_rank") if spec.kind == PARTITIONED else F.col(spec.attr)
    kept = ranked(df.where(F.col(spec.attr).isNotNull()), spec, chunk)
    lo, hi = ids.first_id(spec, x), ids.last_id(spec, x)
    if spec.kind not in (PER_ROW, EVERY_ROWS, EVERY_RANKS, LANDMARK) and spec.range_ < spec.slide:
        kept = kept.where(lo <= hi)
    if form == "range":
        out = kept.withColumn("wid", F.struct(lo.alias("lo"), hi.alias("hi")))
    elif spec.range_ == spec.slide:
        out = kept.withColumn("wid", lo if form == "rows" else F.array(lo))
    else:
        series = F.sequence(lo, hi)
        out = kept.withColumn("wid", F.explode(series) if form == "rows" else series)
    return out.drop("_rank") if spec.kind == PARTITIONED else out


def tag_closers(closers: DataFrame, spec: WindowSpec, bound: str = "bound") -> DataFrame:
    """Append ``wid_bound``: ids below it are closed by a closer that promises no later x < bound. Other pattern columns pass."""
    return closers.withColumn("wid_bound", ids.closed_before(spec, F.col(bound)))
