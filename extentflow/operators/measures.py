"""Cost and accuracy measures. Shares and means are integer counts and one final division, so that engines agree to the last bit."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import ids
from ..functions.ids import div
from ..spec import EVERY_ROWS, WindowSpec
from ..sources.written import scratch
from . import scan

PPM = 1_000_000


def compare(got: DataFrame, exact: DataFrame, value: str, keys: list[str] | None = None) -> DataFrame:
    """(keys, wid, got, exact, wrong, error_ppm): every exact extent, with what was answered.

    error_ppm is 10**6 * |got - exact| / |exact|; a missing answer is wrong and all error; null where the exact value is 0.
    """
    keys = list(keys or [])
    right = got.select(*[F.col(k).alias(f"_{k}") for k in keys], F.col("wid").alias("_wid"), F.col(value).alias("got"))
    left = exact.select(*keys, "wid", F.col(value).alias("exact"))
    on = left["wid"] == right["_wid"]
    for k in keys:
        on = on & left[k].eqNullSafe(right[f"_{k}"])
    error = F.when(F.col("exact") == 0, None).when(F.col("got").isNull(), PPM).otherwise(F.round(F.abs(F.col("got") - F.col("exact")) / F.abs("exact") * PPM)).cast("long")
    return left.join(right, on, "left").select(*keys, "wid", "got", "exact", (~F.col("got").eqNullSafe(F.col("exact"))).alias("wrong"), error.alias("error_ppm"))


def accuracy(compared: DataFrame, by: list[str] | None = None) -> DataFrame:
    """(by, extents, missing, wrong, zero_exact, error_pct, wrong_pct)."""
    n_wrong, n = F.count(F.when(F.col("wrong"), 1)), F.count("*")
    got = compared.groupBy(*(by or [])).agg(n.alias("extents"), F.count(F.when(F.col("got").isNull(), 1)).alias("missing"), n_wrong.alias("wrong"), F.count(F.when(F.col("error_ppm").isNull(), 1)).alias("zero_exact"), F.sum("error_ppm").alias("_e"), F.count("error_ppm").alias("_n"))
    return got.select(*(by or []), "extents", "missing", "wrong", "zero_exact", (F.coalesce("_e", F.lit(0)) / (F.greatest(F.col("_n"), F.lit(1)) * F.lit(float(PPM / 100)))).alias("error_pct"), (F.col("wrong") * 100 / F.greatest(F.col("extents"), F.lit(1))).alias("wrong_pct"))


def latency(emits: DataFrame, last_members: DataFrame, spec: WindowSpec, keys: list[str] | None = None, by: list[str] | None = None) -> DataFrame:
    """One row (for each group ``by`` of the emits) over the emitted ids: by the clock behind the extent's end (a), behind its last member's arrival (b), and in positions behind it (c).

    ``last_members``: keys, wid, last_pos, last_at over all members, counted in time or not. Negative values of (b) and (c): emitted too early.
    """
    keys = list(keys or [])
    both = emits.join(last_members, [*keys, "wid"])
    a = F.col("emit_at") - ids.extent_end(spec, F.col("wid"))
    b, c = F.col("emit_at") - F.col("last_at"), F.col("emit_pos") - F.col("last_pos")
    named = both.select(*(by or []), a.alias("a"), b.alias("b"), c.alias("c"))
    return named.groupBy(*(by or [])).agg(F.count("*").alias("emitted"), *[f.alias(f"{v}_{n}") for v in "abc" for n, f in (("mean", F.sum(v) / F.count("*")), ("p50", F.percentile(v, F.lit(0.5))), ("max", F.max(v)))])


def work_profile(df: DataFrame, spec: WindowSpec) -> DataFrame:
    """(rows, updates, mean ids of a row, panes, pane updates): what a row form and a pane form have to do."""
    from math import gcd

    g = gcd(spec.range_, spec.slide)
    x = F.col(spec.attr) - F.lit(spec.origin or 0)
    n_ids = F.greatest(ids.last_id(spec, F.col(spec.attr)) - ids.first_id(spec, F.col(spec.attr)) + 1, F.lit(0))
    got = df.groupBy(div(x, g).alias("_pane")).agg(F.count("*").alias("_n"), F.sum(n_ids).alias("_u"), F.max(n_ids).alias("_k"))
    return got.agg(F.sum("_n").alias("rows"), F.sum("_u").alias("updates"), (F.sum("_u") / F.sum("_n")).alias("ids_per_row"), F.count("*").alias("panes"), (F.sum("_n") + F.sum("_k")).alias("pane_updates"))


def state_profile(df: DataFrame, spec: WindowSpec, keys: list[str], pos: str = "pos", bound: str = "bound") -> DataFrame:
    """One row: the most partials (group, id) live at any arrival against the most rows a buffering operator holds.

    A partial lives from the first arrival of its group and id to the arrival whose bound closes it; a row is held until the bound passes the end of
    its last extent. Both are counted by marks and a prefix sum over arrivals.
    """
    c = div(F.col(pos), 4096)
    x = F.col(spec.attr)
    closed = F.coalesce(ids.closed_before(spec, F.col(bound)), F.lit(0).cast("long"))
    rows = scratch(scan.chunked_scan(df.select(*keys, pos, spec.attr, closed.alias("_c")), [pos], c, {"_closed": ("max", "_c"), "_earlier": ("max", "_c", "before")}), "state")
    closing = rows.withColumn("_earlier", F.coalesce("_earlier", F.lit(0).cast("long"))).where("_closed > _earlier").select(F.explode(F.sequence(F.col("_earlier"), F.col("_closed") - 1)).alias("wid"), F.col(pos).alias("_end"))
    born = rows.select(*keys, pos, F.explode(F.sequence(ids.first_id(spec, x), ids.last_id(spec, x))).alias("wid")).groupBy(*keys, "wid").agg(F.min(pos).alias("_born"))
    lives = born.join(closing, "wid", "left")
    held = rows.select(F.col(pos).alias("_born"), ids.last_id(spec, x).alias("wid")).join(closing, "wid", "left")

    def most(spans: DataFrame, name: str) -> DataFrame:
        marks = spans.select(F.explode(F.array(F.struct(F.col("_born").alias("p"), F.lit(1).alias("d")), F.struct(F.col("_end").alias("p"), F.lit(-1).alias("d")))).alias("m")).select("m.*").where("p is not null")
        sums = marks.groupBy("p").agg(F.sum("d").alias("d"))
        return scan.chunked_scan(sums, ["p"], div(F.col("p"), 4096), {"live": ("sum", "d")}).agg(F.max("live").alias(name))

    return df.sparkSession.range(1).select(most(lives, "most_partials").scalar().alias("most_partials"), most(held, "most_rows").scalar().alias("most_rows"))


def cell_profile(df: DataFrame, spec: WindowSpec, pos: str = "pos", bound: str = "bound") -> DataFrame:
    """One row for windows whose extents end at rows: most_cells, most_rows and most_needed live at any arrival.

    A cell lives from the first row at its place (a row's own, or R behind it) to the arrival whose bound is above it. A buffering operator that
    knows no more than the spec holds a row until the bound is above the last place the row counts for (most_rows); one that knew which extents there will
    be holds it until the last of these is closed, and not at all where there is none (most_needed).
    """
    from .cells import keep_ids

    x, size = F.col(spec.attr), max(spec.range_, 1) * 4
    rows = scratch(df.select(pos, spec.attr, bound, *([spec.sattr] if spec.kind == EVERY_ROWS and spec.sattr not in (pos, spec.attr, bound) else [])).where(x.isNotNull()), "cells")
    kept = keep_ids(rows, spec, size)
    kept = rows.select(F.col(spec.attr).alias("wid")).distinct() if kept is None else kept
    cells = rows.select(F.explode(F.array(x, x + F.lit(spec.range_))).alias("w"), pos).groupBy("w").agg(F.min(pos).alias("born"))
    # The last kept id of a row: the greatest not above x + R - 1, if it isn't below x.
    ends = rows.select(pos, x.alias("x"), (x + F.lit(spec.range_ - 1)).alias("w"), F.lit(None).cast("long").alias("_id")).unionByName(kept.select(F.lit(None).cast("long").alias(pos), F.lit(None).cast("long").alias("x"), F.col("wid").alias("w"), F.col("wid").alias("_id")))
    last = scan.chunked_scan(ends, ["w"], div(F.col("w"), size), {"last": ("max", "_id", "peers")}).where("x is not null")
    closing = rows.where(F.col(bound).isNotNull()).groupBy(F.col(bound).alias("_b")).agg(F.min(pos).alias("_p"))

    def most(lives: DataFrame, name: str) -> DataFrame:
        """``lives``: w and born; a place w is given up at the first arrival whose bound is above it."""
        axis = lives.select("w", "born", F.lit(None).cast("long").alias("_p")).unionByName(closing.select(F.col("_b").alias("w"), F.lit(None).cast("long").alias("born"), "_p"))
        ended = scan.chunked_scan(axis, ["w"], div(F.col("w"), size), {"end": ("min", "_p", "below", True)}).where("born is not null")
        marks = ended.select(F.explode(F.array(F.struct(F.col("born").alias("p"), F.lit(1).alias("d")), F.struct(F.col("end").alias("p"), F.lit(-1).alias("d")))).alias("m")).select("m.*").where("p is not null").groupBy("p").agg(F.sum("d").alias("d"))
        return scan.chunked_scan(marks, ["p"], div(F.col("p"), 4096), {"live": ("sum", "d")}).agg(F.max("live").alias(name))

    held = rows.select((x + F.lit(spec.range_ - 1)).alias("w"), F.col(pos).alias("born"))
    needed = last.where("last >= x").select(F.col("last").alias("w"), F.col(pos).alias("born"))
    counts = {"most_cells": cells, "most_rows": held, "most_needed": needed}
    return df.sparkSession.range(1).select(*[most(lives, name).scalar().alias(name) for name, lives in counts.items()])


def disorder_profile(df: DataFrame, x: str = "x", pos: str = "pos", chunk: int = 1 << 32) -> DataFrame:
    """Per arrival: lateness (greatest x so far minus x) and displacement (position minus rank of x, ties by position)."""
    late = scan.chunked_scan(df.select(pos, x), [pos], div(F.col(pos), 4096), {"_most": ("max", x)}).withColumn("lateness", F.col("_most") - F.col(x)).drop("_most")
    ranked = scan.number_rows(late, [x, pos], div(F.col(x), chunk), "_rank")
    return ranked.withColumn("displacement", F.col(pos) - F.col("_rank")).drop("_rank")


def disorder_summary(profile: DataFrame) -> DataFrame:
    return profile.agg(F.count("*").alias("rows"), F.max("lateness").alias("max_lateness"), (F.sum("lateness") / F.count("*")).alias("mean_lateness"), F.max(F.abs("displacement")).alias("max_displacement"), F.count(F.when(F.col("lateness") > 0, 1)).alias("late_rows"))


def drop_profile(df: DataFrame, spec: WindowSpec, bound="bound") -> DataFrame:
    """(policy, rows_lost, pairs_lost) against exact."""
    from .replay import all_policies

    kept = all_policies(df, spec, bound).groupBy("policy").agg(F.count("*").alias("r"), F.sum(F.col("hi") - F.col("lo") + 1).alias("p"))
    full = kept.where("policy = 'exact'")
    rows, pairs = full.select("r").scalar(), full.select("p").scalar()
    return kept.where("policy <> 'exact'").select("policy", (rows - F.col("r")).alias("rows_lost"), (pairs - F.col("p")).alias("pairs_lost"))


def run_seconds(df: DataFrame, times: int = 3) -> float:
    """Median wall time of a full run into a sink that keeps nothing."""
    took = []
    for _ in range(times):
        t = time.time()
        df.write.format("noop").mode("overwrite").save()
        took.append(time.time() - t)
    return sorted(took)[len(took) // 2]


def scan_seconds(df: DataFrame, times: int = 3) -> float:
    return run_seconds(df, times)
