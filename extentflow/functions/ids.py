"""Window ids as column arithmetic: integer division only, so whole-stage code and no rounding."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..spec import EVERY_RANKS, EVERY_ROWS, LANDMARK, PER_ROW, WindowSpec


def div(a: Column, b: int) -> Column:
    """Floor division of a long column by a positive number."""
    by = F.lit(b).cast("long")
    return F.call_function("div", a - F.pmod(a, by), by)


def first_id(spec: WindowSpec, x: Column) -> Column:
    """The first id of a row at ``x``. For kinds whose ids are attribute values, the start of the id interval."""
    if spec.kind in (PER_ROW, EVERY_ROWS, EVERY_RANKS):
        return x
    return div(x - F.lit(spec.origin or 0), spec.slide)


def last_id(spec: WindowSpec, x: Column) -> Column:
    """The last id; smaller than the first where a row is in no extent (gaps). Landmark ids have no last one: null."""
    if spec.kind in (PER_ROW, EVERY_ROWS, EVERY_RANKS):
        return x + F.lit(spec.range_ - 1)
    if spec.kind == LANDMARK:
        return F.lit(None).cast("long")
    return div(x - F.lit(spec.origin or 0) + F.lit(spec.range_), spec.slide) - 1


def extent_start(spec: WindowSpec, w: Column) -> Column:
    """First attribute value of an extent (the kinds that end at a row: the value it starts behind, plus one)."""
    m = spec.origin or 0
    if spec.kind in (PER_ROW, EVERY_ROWS, EVERY_RANKS):
        return w - F.lit(spec.range_ - 1)
    if spec.kind == LANDMARK:
        return F.lit(m).cast("long")
    return F.greatest(F.lit(m).cast("long"), (w + 1) * F.lit(spec.slide) + F.lit(m - spec.range_))


def extent_end(spec: WindowSpec, w: Column) -> Column:
    """The attribute value behind an extent's last."""
    if spec.kind in (PER_ROW, EVERY_ROWS, EVERY_RANKS):
        return w + 1
    return (w + 1) * F.lit(spec.slide) + F.lit(spec.origin or 0)


def closed_before(spec: WindowSpec, bound: Column) -> Column:
    """The first id still open once no later row has x < ``bound``: ids below it are closed."""
    if spec.kind in (PER_ROW, EVERY_ROWS, EVERY_RANKS):
        return bound
    return F.greatest(F.lit(0).cast("long"), div(bound - F.lit(spec.origin or 0), spec.slide))
