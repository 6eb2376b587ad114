"""What a window is: id domains, extent contents and ids of rows, independent of any evaluation. The oracle of the other operators."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import ids
from ..spec import EVERY_RANKS, EVERY_ROWS, LANDMARK, PARTITIONED, PER_ROW, WindowSpec
from . import scan
from .tagging import ranked, tag


def domain_of(df: DataFrame, spec: WindowSpec, chunk: Column | None = None) -> DataFrame:
    """The ids of the windows over ``df``: 0 to the last id that a row is in (sliding kinds), (id, partition) pairs, or attribute values.

    ``chunk`` is an order-preserving chunk of the attribute, for ranks; four ranges wide where none is given.
    """
    rows = df.where(F.col(spec.attr).isNotNull())
    if spec.kind == PER_ROW:
        return rows.select(F.col(spec.attr).alias("wid")).distinct()
    if spec.kind == EVERY_ROWS:
        return rows.where(F.pmod(F.col(spec.sattr), F.lit(spec.slide)) == 0).select(F.col(spec.attr).alias("wid")).distinct()
    if spec.kind == EVERY_RANKS:
        numbered = scan.rank_rows(rows, spec.attr, chunk if chunk is not None else ids.div(F.col(spec.attr), max(spec.range_, 1) * 4), "_r", spec.base)
        return numbered.where(F.pmod("_r", F.lit(spec.slide)) == 0).select(F.col(spec.attr).alias("wid")).distinct()
    keys = [spec.pattr] if spec.kind == PARTITIONED else []
    x = F.col("_rank") if keys else F.col(spec.attr)
    last = F.max(ids.first_id(spec, x) if spec.kind == LANDMARK else ids.last_id(spec, x))
    top = ranked(rows, spec).groupBy(*keys).agg(last.alias("last")).where("last >= 0")
    return top.select(*keys, F.explode(F.sequence(F.lit(0).cast("long"), F.col("last"))).alias("wid"))


def members_of(df: DataFrame, spec: WindowSpec, wid: int, partition=None) -> DataFrame:
    """The rows of one extent, as a range filter on the attribute that reaches the scan."""
    if spec.kind == PARTITIONED:
        inside = ranked(df.where(F.col(spec.pattr).eqNullSafe(F.lit(partition))), spec)
        lo, hi = max(0, (wid + 1) * spec.slide - spec.range_), (wid + 1) * spec.slide
        return inside.where((F.col("_rank") >= lo) & (F.col("_rank") < hi)).drop("_rank")
    x = F.col(spec.attr)
    if spec.kind in (PER_ROW, EVERY_ROWS, EVERY_RANKS):
        return df.where((x > wid - spec.range_) & (x <= wid))
    m, end = spec.origin or 0, (spec.origin or 0) + (wid + 1) * spec.slide
    start = m if spec.kind == LANDMARK else max(m, end - spec.range_)
    return df.where((x >= start) & (x < end))


def membership_by_row(df: DataFrame, spec: WindowSpec, key: str) -> DataFrame:
    """(key, wid) pairs, from the rows' side: each row's ids.

    Where extents end at rows there are as many pairs as rows in extents, however they are computed. A row's ids then come in order (the window that drops peers
    has sorted them by bucket and id, and the join keeps that), so that the pairs of neighbouring rows are alike and pack well where they are written.
    """
    if spec.kind in (PER_ROW, EVERY_ROWS, EVERY_RANKS):
        width = spec.range_
        each = df.where(F.col(spec.attr).isNotNull()).select(key, F.col(spec.attr).alias("_x"))
        rows = each.withColumn("_bucket", F.explode(F.sequence(ids.div(F.col("_x"), width), ids.div(F.col("_x") + (width - 1), width))))
        ends = each.select(F.col("_x").alias("wid")) if spec.kind == PER_ROW else domain_of(df, spec)
        before = F.lag("wid").over(Window.partitionBy("_bucket").orderBy("wid"))
        domain = ends.withColumn("_bucket", ids.div(F.col("wid"), width)).withColumn("_before", before).where("_before IS NULL OR _before < wid").drop("_before")
        return rows.join(domain, "_bucket").where((F.col("wid") >= F.col("_x")) & (F.col("wid") < F.col("_x") + width)).select(key, "wid")
    return tag(df, spec, "rows").select(key, *([spec.pattr] if spec.kind == PARTITIONED else []), "wid")


def membership_by_extent(df: DataFrame, spec: WindowSpec, key: str) -> DataFrame:
    """(key, wid) pairs, from the extents' side: the rows between each extent's ends, as a range join over buckets of the attribute."""
    keys = [spec.pattr] if spec.kind == PARTITIONED else []
    rows = ranked(df.where(F.col(spec.attr).isNotNull()), spec)
    x = F.col("_rank") if keys else F.col(spec.attr)
    width = max(spec.range_, 1)
    rows = rows.select(key, *[F.col(k).alias(f"_k_{k}") for k in keys], x.alias("_x")).withColumn("_bucket", ids.div(F.col("_x"), width))
    start, end = ids.extent_start(spec, F.col("wid")), ids.extent_end(spec, F.col("wid"))
    extents = domain_of(df, spec).withColumn("_start", start).withColumn("_end", end).where("_start < _end").withColumn("_bucket", F.explode(F.sequence(ids.div(F.col("_start"), width), ids.div(F.col("_end") - 1, width))))
    joined = extents.join(rows, "_bucket").where("_x >= _start AND _x < _end")
    for k in keys:
        joined = joined.where(F.col(k).eqNullSafe(F.col(f"_k_{k}")))
    return joined.select(key, *keys, "wid")


def check_inverse(df: DataFrame, spec: WindowSpec, key: str) -> DataFrame:
    """Pairs that only one side has: empty if ids of rows and contents of extents are inverse to each other."""
    a, b = membership_by_row(df, spec, key), membership_by_extent(df, spec, key)
    return a.exceptAll(b).withColumn("only", F.lit("row")).union(b.exceptAll(a).withColumn("only", F.lit("extent")))
