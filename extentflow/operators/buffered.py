"""Baselines that keep rows: every extent's rows are gathered and each is processed again for each extent it is in."""

from __future__ import annotations

import heapq

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..spec import WindowSpec
from . import aggregates as A
from .tagging import tag


def buffered_fold(df: DataFrame, spec: WindowSpec, aggs: list[A.Agg], keys: list[str] | None = None) -> DataFrame:
    """Materialise each extent as a list of rows, then aggregate over the list. The baseline: its memory is the extent, and it isn't meant for large ones."""
    keys = list(keys or [])
    parts = A.parts_of(aggs)
    rows = tag(df, spec, "rows").select(*keys, "wid", F.struct(*[c.alias(n) for n, (_, c) in parts.items()]).alias("_row"))
    lists = rows.groupBy(*keys, "wid").agg(F.collect_list("_row").alias("_rows"))
    over = {"min": F.array_min, "max": F.array_max}

    def one(n: str, m: str):
        values = F.transform("_rows", lambda r: r[n])
        return F.aggregate(values, F.lit(0).cast("long"), lambda a, v: a + F.coalesce(v, F.lit(0))) if m == "sum" else over[m](values)

    return lists.select(*keys, "wid", *[one(n, m).alias(n) for n, (m, _) in parts.items()]).select(*keys, "wid", *A.finish(aggs))


def reorder_buffer(df: DataFrame, places: int, x: str = "x", pos: str = "pos", size: int = 4096) -> DataFrame:
    """``df`` with ``out_pos``, ``dropped``, ``passed_before`` and ``passed``: a heap of ``places`` rows sorts arrivals; a row smaller than one already passed on is dropped.

    The heap always holds the greatest ``places`` rows so far, so what it has passed on ends with the next greatest, which slack in places gives in chunks
    with carried heaps. Rows are passed on in order, so a row's place in the output is its number among those not dropped. ``out_pos`` is null for the others.
    """
    from ..functions.ids import div
    from . import closers, scan

    bounds = closers.slack_rows(df, places, x, pos, size).withColumnsRenamed({"bound": "passed_before", "upto": "passed"})
    marked = bounds.withColumn("dropped", F.coalesce(F.col(x) < F.col("passed_before"), F.lit(False)))
    numbered = scan.chunked_scan(marked, [x, pos], div(F.col(x), 1 << 36), {"_n": ("count", F.when(~F.col("dropped"), 1), "before")})
    return numbered.withColumn("out_pos", F.when(~F.col("dropped"), F.col("_n"))).drop("_n")


def reorder_heap(df: DataFrame, places: int, x: str = "x", pos: str = "pos") -> DataFrame:
    """``df`` with ``out_pos`` and ``dropped`` as ``reorder_buffer`` gives them.

    The literal, sequential form: the whole stream goes through one heap in one task. It is there to be compared with.
    """
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema) + ", out_pos long, dropped boolean"

    def run(pdf):
        import pandas as pd

        pdf = pdf.drop(columns="_all").sort_values(pos).reset_index(drop=True)
        heap, out, dropped, passed, n = [], [None] * len(pdf), [False] * len(pdf), None, 0

        def send():
            nonlocal passed, n
            v, i = heapq.heappop(heap)
            if passed is not None and v < passed:
                dropped[i] = True
                return
            passed, out[i] = v, n
            n += 1

        for i, v in enumerate(pdf[x].tolist()):
            heapq.heappush(heap, (v, i))
            if len(heap) > places:
                send()
        while heap:
            send()
        return pdf.assign(out_pos=pd.array(out, "Int64"), dropped=dropped)

    return df.withColumn("_all", F.lit(0)).groupBy("_all").applyInPandas(run, schema)


def sequential_fold(df: DataFrame, spec: WindowSpec, aggs: list[A.Agg], keys: list[str] | None = None) -> DataFrame:
    """An operator that closes an extent when a later row arrives: any disorder loses rows."""
    from . import closers, replay

    return replay.fold_ranges(replay.apply(closers.ordered(df), spec, "strict"), aggs, list(keys or []))


def as_of(left: DataFrame, right: DataFrame, by: str, value: str) -> DataFrame:
    """``left`` with the last ``value`` of ``right`` at or before each ``by``, by a union and a running last value in chunks."""
    from ..functions.ids import div
    from .scan import chunked_scan

    size = 1 << 36
    cols = left.columns
    both = left.select(*cols, F.lit(None).cast("long").alias("_at"), F.lit(1).alias("_side")).unionByName(right.select(by, F.col(by).cast("long").alias("_at"), F.lit(0).alias("_side")), allowMissingColumns=True)
    got = chunked_scan(both, [by, "_side"], div(F.col(by), size), {"_last": ("max", "_at")}).where("_side = 1").drop("_at", "_side")
    named = right.select(F.col(by).alias("_by"), F.col(value).alias(value))
    return got.join(named, got["_last"] == named["_by"], "left").select(*cols, value)


def gaps_and_islands(df: DataFrame, key: str, x: str, gap: int) -> DataFrame:
    """Sessions: a new one after more than ``gap`` without a row of the key."""
    w = Window.partitionBy(key).orderBy(x, "pos")
    fresh = F.when(F.col(x) - F.lag(x).over(w) <= gap, 0).otherwise(1)
    return df.withColumn("_new", fresh).withColumn("session", F.sum("_new").over(w.rowsBetween(Window.unboundedPreceding, Window.currentRow))).drop("_new")
