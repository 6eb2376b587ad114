"""Aggregates as mergeable partials: how rows start them, how partials merge, how they finish."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

INVERTIBLE = {"count", "sum", "avg", "stddev_pop"}
EXTREME = {"min", "max", "bool_and", "bool_or"}  # merged by least or greatest
HOLISTIC = {"median"}


@dataclass(frozen=True)
class Agg:
    kind: str
    column: str | None
    name: str
    scale: int = 1  # averages divide by it, so that integer sums give decimal results

    def parts(self) -> dict[str, tuple[str, Column]]:
        """Partial name -> (merge, value of one row). Nulls change nothing."""
        c = F.col(self.column) if self.column else None
        one = F.lit(1).cast("long") if c is None else F.when(c.isNotNull(), 1).otherwise(0).cast("long")
        if self.kind == "count":
            return {f"{self.name}__n": ("sum", one)}
        if self.kind in ("sum", "min", "max"):
            return {f"{self.name}__{self.kind}": (self.kind, c)}
        if self.kind == "avg":
            return {f"{self.name}__n": ("sum", one), f"{self.name}__s": ("sum", c)}
        if self.kind == "stddev_pop":
            return {f"{self.name}__n": ("sum", one), f"{self.name}__s": ("sum", c), f"{self.name}__q": ("sum", c * c)}
        if self.kind in ("bool_and", "bool_or"):
            return {f"{self.name}__{self.kind}": ("min" if self.kind == "bool_and" else "max", c.cast("long"))}
        if self.kind == "approx_distinct":
            return {f"{self.name}__hll": ("hll", c)}
        raise ValueError(f"{self.kind} has no mergeable partial")

    def finish(self) -> Column:
        n, s, q = (F.col(f"{self.name}__{p}") for p in "nsq")
        if self.kind == "count":
            out = n
        elif self.kind == "avg":
            out = F.when(n > 0, s / (n * F.lit(float(self.scale))))
        elif self.kind == "stddev_pop":
            wide = lambda v: v.cast("decimal(38,0)")  # noqa: E731  products of sums leave the range of longs
            out = F.when(n > 0, F.sqrt((wide(n) * wide(q) - wide(s) * wide(s)).cast("double")) / (n * F.lit(float(self.scale))))
        elif self.kind in ("bool_and", "bool_or"):
            out = F.col(f"{self.name}__{self.kind}") == 1
        elif self.kind == "approx_distinct":
            out = F.hll_sketch_estimate(f"{self.name}__hll")
        else:
            out = F.col(f"{self.name}__{self.kind}")
        return out.alias(self.name)


def count_(name: str = "n", column: str | None = None) -> Agg:
    return Agg("count", column, name)


def sum_(column: str, name: str) -> Agg:
    return Agg("sum", column, name)


def min_(column: str, name: str) -> Agg:
    return Agg("min", column, name)


def max_(column: str, name: str) -> Agg:
    return Agg("max", column, name)


def avg_(column: str, name: str, scale: int = 1) -> Agg:
    return Agg("avg", column, name, scale)


def stddev_(column: str, name: str, scale: int = 1) -> Agg:
    """Exact for integers whose sum of squares over an extent is a long."""
    return Agg("stddev_pop", column, name, scale)


def median_(column: str, name: str) -> Agg:
    return Agg("median", column, name)


def bool_and_(column: str, name: str) -> Agg:
    return Agg("bool_and", column, name)


def bool_or_(column: str, name: str) -> Agg:
    return Agg("bool_or", column, name)


def approx_distinct_(column: str, name: str) -> Agg:
    """The number of different values, estimated from sketches of fixed size (for the rows and pane forms)."""
    return Agg("approx_distinct", column, name)


_MERGE = {"sum": F.sum, "min": F.min, "max": F.max, "hll": F.hll_union_agg}
_START = {**_MERGE, "hll": F.hll_sketch_agg}


def parts_of(aggs: list[Agg]) -> dict[str, tuple[str, Column]]:
    return {name: part for a in aggs for name, part in a.parts().items()}


def start(aggs: list[Agg]) -> list[Column]:
    """Aggregate rows into partials."""
    return [_START[m](c).alias(n) for n, (m, c) in parts_of(aggs).items()]


def merge(aggs: list[Agg]) -> list[Column]:
    """Aggregate partials into partials."""
    return [_MERGE[m](n).alias(n) for n, (m, _) in parts_of(aggs).items()]


def finish(aggs: list[Agg]) -> list[Column]:
    return [a.finish() for a in aggs]
