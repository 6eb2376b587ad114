"""Window specifications: what a window is, apart from how it is evaluated.

Every spec is over one canonical long attribute (see ``functions.canon``). Extents are half-open on the right for sliding kinds
and left-open for the kinds whose extents end at a row.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, replace
from datetime import timedelta
from enum import Enum

from pyspark.sql import types as T


class ContextClass(Enum):
    """What must be known to tell a row's window ids."""

    CONTEXT_FREE = "CF"  # the spec and the row
    FORWARD_CONTEXT_FREE = "FCF"  # earlier rows too: a count for each partition
    FORWARD_BOUNDED = "FCB"  # later rows decide which ids exist; their interval is known at arrival
    FORWARD_UNBOUNDED = "FCU"  # later rows can change ids already given


SLIDING, LANDMARK, PER_ROW, EVERY_ROWS, EVERY_RANKS, PARTITIONED = "sliding", "landmark", "per_row", "every_rows", "every_ranks", "partitioned"
_UNITS = {"microsecond": 1, "millisecond": 1_000, "second": 1_000_000, "minute": 60_000_000, "hour": 3_600_000_000, "day": 86_400_000_000, "week": 604_800_000_000}


def length(value: int | timedelta | str) -> int:
    """A duration in microseconds or a number of rows or units as a plain integer: 300, timedelta(minutes=5), '5 minutes', '1000 rows'."""
    if isinstance(value, timedelta):
        return round(value.total_seconds() * 1_000_000)
    if isinstance(value, str):
        total = 0
        parts = re.findall(r"([\d.]+)\s*([a-z]+)", value.lower())
        if not parts:
            raise ValueError(f"not a length: {value!r}")
        for number, unit in parts:
            unit = unit.rstrip("s")
            if unit in ("row", "unit", "cent"):
                total += int(number)
            elif unit in _UNITS:
                total += round(float(number) * _UNITS[unit])
            else:
                raise ValueError(f"unknown unit in {value!r}")
        return total
    if isinstance(value, bool) or not isinstance(value, int):
        raise TypeError(f"not a length: {value!r}")
    return value


@dataclass(frozen=True)
class WindowSpec:
    kind: str
    attr: str  # windowing (sliding kinds) or range attribute
    range_: int = 0
    slide: int = 1
    origin: int | None = 0  # any lower bound of the attribute; None: its minimum, which costs a pass
    pattr: str | None = None  # partitioning attribute
    sattr: str | None = None  # slide attribute of the every-n kinds
    base: int = 0  # number of the first row or rank

    @property
    def driven(self) -> str:
        """Whether rows define the extents, or steps of the attribute's domain."""
        return "data" if self.kind in (PER_ROW, EVERY_ROWS, EVERY_RANKS) else "domain"

    @property
    def ratio(self) -> float:
        return self.range_ / self.slide


def sliding(range_, slide, attr: str, origin: int | None = 0, pattr: str | None = None, rows: bool = False) -> WindowSpec:
    """RANGE and SLIDE on one attribute; with ``pattr`` and ``rows``, on the arrival number inside each partition."""
    if pattr and rows:
        return partitioned(range_, slide, attr, pattr)
    return WindowSpec(SLIDING, attr, length(range_), length(slide), origin, pattr)


def tumbling(range_, attr: str, origin: int | None = 0) -> WindowSpec:
    return sliding(range_, range_, attr, origin)


def landmark(slide, attr: str, origin: int | None = 0) -> WindowSpec:
    """Every extent starts at the stream's start."""
    return WindowSpec(LANDMARK, attr, 0, length(slide), origin)


def per_row(range_, attr: str, pattr: str | None = None) -> WindowSpec:
    """Each row defines the extent that ends with it; rows of one attribute value define one extent."""
    return WindowSpec(PER_ROW, attr, length(range_), 1, None, pattr)


def every_n(range_, attr: str, n: int, sattr: str, base: int = 0) -> WindowSpec:
    """Every n-th row defines an extent: by arrival number (``sattr`` names its column) or by ``rank(attr)``."""
    called = re.fullmatch(r"rank\((.+)\)", sattr.replace(" ", ""))
    if called and called[1] != attr:
        raise ValueError("only the rank of the range attribute can be slid over")
    return WindowSpec(EVERY_RANKS if called else EVERY_ROWS, attr, length(range_), n, None, None, sattr, base)


def partitioned(range_, slide, attr: str, pattr: str) -> WindowSpec:
    """Row counts inside each partition: ids are (number, partition value)."""
    return WindowSpec(PARTITIONED, attr, length(range_), length(slide), 0, pattr)


def classify(spec: WindowSpec) -> ContextClass:
    return {
        SLIDING: ContextClass.CONTEXT_FREE, LANDMARK: ContextClass.CONTEXT_FREE, PARTITIONED: ContextClass.FORWARD_CONTEXT_FREE,
        PER_ROW: ContextClass.FORWARD_BOUNDED, EVERY_ROWS: ContextClass.FORWARD_BOUNDED, EVERY_RANKS: ContextClass.FORWARD_UNBOUNDED,
    }[spec.kind]


def normalise(spec: WindowSpec, group_by: list[str]) -> tuple[WindowSpec, list[str]]:
    """A partitioned window over the domain equals grouping by the partition: no rank, no extra shuffle."""
    if spec.kind == SLIDING and spec.pattr:
        return replace(spec, pattr=None), [spec.pattr, *[g for g in group_by if g != spec.pattr]]
    return spec, group_by


def validate(spec: WindowSpec, schema: T.StructType | None = None) -> WindowSpec:
    if spec.kind != LANDMARK and spec.range_ <= 0:
        raise ValueError("RANGE must be positive")
    if spec.slide <= 0:
        raise ValueError("SLIDE must be positive")
    if spec.kind in (EVERY_ROWS, EVERY_RANKS) and spec.base not in (0, 1):
        raise ValueError("rows and ranks start at 0 or 1")
    if schema is not None:
        named = [spec.attr, *([spec.pattr] if spec.pattr else []), *([spec.sattr] if spec.kind == EVERY_ROWS else [])]
        for name in named:
            if name not in schema.names:
                raise ValueError(f"no column {name}")
        if isinstance(schema[spec.attr].dataType, (T.DoubleType, T.FloatType)):
            raise ValueError("floating-point attributes have no exact window ids: give a scale (functions.canon)")
    return spec
