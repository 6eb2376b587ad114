"""Order-based quantities without a single-partition window: chunked prefix scans, numbering, ranks, halos.

A scan over a total order is cut into chunks by a deterministic, order-preserving chunk expression. One aggregate gives a row for
each chunk. What comes before a chunk is found in two levels: inside groups of ``FAN`` neighbouring chunks, and before each group from
one row for each group, which is the only thing that is ever ordered in one place (one row for each ``FAN`` chunks: with chunks of 4,096 rows, 3,725
rows for 10**12). An ordinary window works inside each chunk. All running quantities that share an order come from one scan, each with its own frame and
direction: the rows are shuffled once and read once more, in the columns the totals need. Recomputing a lost task gives the same chunks.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.ids import div

FAN = 1 << 16
_AGG = {"sum": F.sum, "count": F.count, "max": F.max, "min": F.min}
_MERGE = {"sum": F.sum, "count": F.sum, "max": F.max, "min": F.min}
_FRAMES = {
    "through": lambda w: w.rowsBetween(Window.unboundedPreceding, Window.currentRow),
    "before": lambda w: w.rowsBetween(Window.unboundedPreceding, -1),
    "peers": lambda w: w.rangeBetween(Window.unboundedPreceding, Window.currentRow),
    "below": lambda w: w.rangeBetween(Window.unboundedPreceding, -1),
}


def _combine(kind: str, carried: Column, own: Column) -> Column:
    if kind in ("sum", "count"):
        return F.coalesce(carried, F.lit(0)) + F.coalesce(own, F.lit(0))
    return F.greatest(carried, own) if kind == "max" else F.least(carried, own)


def _matching(left: DataFrame, right: DataFrame, keys: Sequence[str], at: str) -> Column:
    on = left[at].eqNullSafe(right[f"{at}_r"])
    for k in keys:
        on = on & left[k].eqNullSafe(right[f"_k_{k}"])
    return on


def _carried(totals: DataFrame, kinds: dict[str, tuple[str, bool]], keys: Sequence[str]) -> DataFrame:
    """(_k_<keys>, _chunk_r, _b_<name>): for each chunk the merged totals of the chunks before it (``kinds``: kind, from the end)."""
    turned = {False: F.asc, True: F.desc}
    before = lambda at, by: {rev: Window.partitionBy(*by).orderBy(turn(at)).rowsBetween(Window.unboundedPreceding, -1) for rev, turn in turned.items()}
    grouped = totals.withColumn("_super", div(F.col("_chunk"), FAN))
    inside, outside = before("_chunk", [*keys, "_super"]), before("_super", keys)
    low = grouped.select(*keys, "_super", F.col("_chunk").alias("_chunk_r"), *[_MERGE[kind](f"_t_{n}").over(inside[rev]).alias(f"_l_{n}") for n, (kind, rev) in kinds.items()])
    supers = grouped.groupBy(*keys, "_super").agg(*[_MERGE[kind](f"_t_{n}").alias(f"_t_{n}") for n, (kind, _) in kinds.items()])
    high = supers.select(*[F.col(k).alias(f"_k_{k}") for k in keys], F.col("_super").alias("_super_r"), *[_MERGE[kind](f"_t_{n}").over(outside[rev]).alias(f"_h_{n}") for n, (kind, rev) in kinds.items()])
    both = low.join(high, _matching(low, high, keys, "_super"))
    return both.select(*[f"_k_{k}" for k in keys], "_chunk_r", *[_combine(kind, F.col(f"_h_{n}"), F.col(f"_l_{n}")).alias(f"_b_{n}") for n, (kind, _) in kinds.items()])


def chunked_scan(df: DataFrame, order: Sequence[str], chunk: Column, outs: dict[str, tuple], keys: Sequence[str] = (), reverse: bool = False, frame: str = "through") -> DataFrame:
    """``df`` with running aggregates ``outs`` in ``order`` inside ``keys``: name -> (sum, count, max or min; column[; frame[; reverse]]).

    ``chunk`` must not fall along ``order``. ``frame``: *through* includes the row, *before* leaves it out, *peers* includes all rows that are
    equal in ``order``, *below* leaves them out (one integer column). With ``reverse`` the scan comes from the end. ``frame`` and ``reverse`` are those of
    the outs that name none. Null keys are a key. Empty frames give 0 for sums and counts, else null.
    """
    full = {n: (o[0], F.col(o[1]) if isinstance(o[1], str) else o[1], o[2] if len(o) > 2 else frame, o[3] if len(o) > 3 else reverse) for n, o in outs.items()}
    keyed = df.withColumn("_chunk", chunk)
    totals = keyed.groupBy(*keys, "_chunk").agg(*[_AGG[kind](c).alias(f"_t_{n}") for n, (kind, c, _, _) in full.items()])
    carried = _carried(totals, {n: (kind, rev) for n, (kind, _, _, rev) in full.items()}, keys)
    inside = {rev: Window.partitionBy(*keys, "_chunk").orderBy(*[(F.desc if rev else F.asc)(o) for o in order]) for rev in (False, True)}
    joined = keyed.join(carried, _matching(keyed, carried, keys, "_chunk"))
    return joined.select(*[F.col(f"`{c}`") for c in df.columns], *[_combine(kind, F.col(f"_b_{n}"), _AGG[kind](c).over(_FRAMES[fr](inside[rev]))).alias(n) for n, (kind, c, fr, rev) in full.items()])


def number_rows(df: DataFrame, order: Sequence[str], chunk: Column, name: str = "row_num", base: int = 0) -> DataFrame:
    """Consecutive arrival numbers in a total ``order``."""
    return chunked_scan(df, order, chunk, {"_n": ("count", F.lit(1))}, frame="before").withColumn(name, F.col("_n") + base).drop("_n")


def rank_rows(df: DataFrame, attr: str, chunk: Column, name: str = "rank", base: int = 0) -> DataFrame:
    """SQL rank of ``attr``, from ``base``: ties share the number of rows before them."""
    return chunked_scan(df, [attr], chunk, {"_n": ("count", F.lit(1), "below")}).withColumn(name, F.col("_n") + base).drop("_n")


def rank_in_key(df: DataFrame, key: str, order: Sequence[str], name: str = "rank", chunk: Column | None = None) -> DataFrame:
    """0-based number inside a key; with ``chunk`` a hot key is scanned in chunks instead of one task."""
    if chunk is not None:
        return chunked_scan(df, order, chunk, {name: ("count", F.lit(1))}, keys=[key], frame="before")
    return df.withColumn(name, (F.row_number().over(Window.partitionBy(key).orderBy(*order)) - 1).cast("long"))


def running_bound(df: DataFrame, order: Sequence[str], chunk: Column, attr: str, name: str = "bound", ahead: bool = False) -> DataFrame:
    """Before each arrival, the greatest ``attr`` so far; with ``ahead``, the least from this row on."""
    return chunked_scan(df, order, chunk, {name: ("min", attr, "through", True) if ahead else ("max", attr, "before")})


def with_halo(df: DataFrame, x: str, range_: int, chunk_size: int) -> DataFrame:
    """Rows copied to each chunk of ``x`` that a window of ``range_`` ending in it can reach; ``_owner`` marks a row's own chunk."""
    first, last = div(F.col(x), chunk_size), div(F.col(x) + F.lit(range_ - 1), chunk_size)
    return df.withColumn("_own", first).withColumn("_chunk", F.explode(F.sequence(first, last))).withColumn("_owner", F.col("_own") == F.col("_chunk")).drop("_own")
