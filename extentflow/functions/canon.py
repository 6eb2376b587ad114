"""Canonical long attributes: timestamps as microseconds, dates as days, decimals as unscaled numbers."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql import types as T

ORIGIN = "2024-01-01 00:00:00"


def micros(ts: Column, origin: str = ORIGIN) -> Column:
    """Microseconds from ``origin`` of a TIMESTAMP_NTZ column, in any session time zone."""
    gap = ts - F.lit(origin).cast("timestamp_ntz")
    part = lambda unit: F.extract(F.lit(unit), gap).cast("long")
    seconds = F.extract(F.lit("SECOND"), gap)
    return ((part("DAY") * 24 + part("HOUR")) * 60 + part("MINUTE")) * 60_000_000 + (seconds * 1_000_000).cast("long")


def days(ts: Column, origin: str) -> Column:
    return F.datediff(ts.cast("date"), F.lit(origin).cast("date")).cast("long")


def cents(value: Column) -> Column:
    return F.round(value * 100).cast("long")


def to_long(column: str, kind: T.DataType, origin: str = ORIGIN, scale: int | None = None) -> Column:
    """The canonical long of a column by its type; floating point needs a decimal ``scale``."""
    c = F.col(column)
    if isinstance(kind, (T.ByteType, T.ShortType, T.IntegerType, T.LongType)):
        return c.cast("long")
    if isinstance(kind, T.DateType):
        return F.datediff(c, F.lit(origin).cast("date")).cast("long")
    if isinstance(kind, T.TimestampType):
        return F.unix_micros(c) - F.unix_micros(F.lit(origin).cast("timestamp"))
    if isinstance(kind, T.TimestampNTZType):
        return micros(c, origin)
    if isinstance(kind, T.DecimalType):
        return (c * (10**kind.scale)).cast("long")
    if isinstance(kind, (T.FloatType, T.DoubleType)) and scale is not None:
        return F.round(c * (10**scale)).cast("long")
    raise TypeError(f"{column}: {kind.simpleString()} can't be a window attribute" + (" without a scale" if isinstance(kind, (T.FloatType, T.DoubleType)) else ""))
