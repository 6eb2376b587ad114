"""Disorder policies replayed over recorded arrivals: which (row, id) pairs count, and when each id is emitted."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import ids
from ..functions.ids import div
from ..spec import WindowSpec
from . import aggregates as A
from . import scan

POLICIES = ("exact", "strict", "consistent", "generous")


def closed_id(spec: WindowSpec, bound: Column) -> Column:
    """The first id still open; all are open without a bound."""
    return F.coalesce(ids.closed_before(spec, bound), F.lit(0).cast("long"))


def apply(df: DataFrame, spec: WindowSpec, policy: str, bound: str | Column = "bound") -> DataFrame:
    """Append lo and hi of the ids a row counts for; rows that count for none are dropped.

    *strict* drops a row behind the bound, *consistent* one that is late for any of its ids, *generous* only takes it from the ids already closed.
    """
    b = F.col(bound) if isinstance(bound, str) else bound
    x = F.col(spec.attr)
    lo, hi = ids.first_id(spec, x), ids.last_id(spec, x)
    closed = closed_id(spec, b)
    if policy == "strict":
        df = df.where(b.isNull() | (x >= b))
    elif policy == "consistent":
        df = df.where(lo >= closed)
    elif policy == "generous":
        lo = F.greatest(lo, closed)
    elif policy != "exact":
        raise ValueError(f"policy must be one of {POLICIES}")
    return df.withColumn("lo", lo).withColumn("hi", hi).where("lo <= hi")


def all_policies(df: DataFrame, spec: WindowSpec, bound: str | Column = "bound", policies: tuple[str, ...] = POLICIES) -> DataFrame:
    """One row for each policy that counts the row, in one pass: policy, lo, hi."""
    b = F.col(bound) if isinstance(bound, str) else bound
    x = F.col(spec.attr)
    first, hi, closed = ids.first_id(spec, x), ids.last_id(spec, x), closed_id(spec, b)
    lo = {"exact": first, "strict": F.when(b.isNull() | (x >= b), first), "consistent": F.when(first >= closed, first), "generous": F.greatest(first, closed)}
    options = F.array(*[F.struct(F.lit(p).alias("policy"), lo[p].alias("lo"), hi.alias("hi")) for p in policies])
    return df.withColumn("_p", F.explode(options)).select("*", "_p.policy", "_p.lo", "_p.hi").drop("_p").where("lo <= hi")


def fold_ranges(df: DataFrame, aggs: list[A.Agg], keys: list[str]) -> DataFrame:
    """The fold of rows whose ids are lo..hi already: rows of one range are aggregated before the range is written out."""
    ranges = df.groupBy(*keys, "lo", "hi").agg(*A.start(aggs))
    return ranges.withColumn("wid", F.explode(F.sequence("lo", "hi"))).groupBy(*keys, "wid").agg(*A.merge(aggs)).select(*keys, "wid", *A.finish(aggs))


def fold_sweep(df: DataFrame, spec: WindowSpec, slacks: list[int], aggs: list[A.Agg], policies: tuple[str, ...] = POLICIES[1:], most: str = "bound") -> DataFrame:
    """(slack, policy, wid, aggregates) for bounds ``slack`` behind ``most``, in one pass.

    Rows are copied for each slack only, and aggregated by their ids, by the ids already closed and by whether they are behind the bound; policies and ids are
    written out from these few groups.
    """
    x = F.col(spec.attr)
    first, hi = ids.first_id(spec, x), ids.last_id(spec, x)
    spread = df.withColumn("slack", F.explode(F.array(*[F.lit(s).cast("long") for s in slacks])))
    b = F.col(most) - F.col("slack")
    open_ = F.least(F.greatest(first, closed_id(spec, b)), hi + 1)  # the first of the row's ids still open
    groups = spread.select("slack", first.alias("_first"), hi.alias("hi"), open_.alias("_open"), (b.isNull() | (x >= b)).alias("_kept"), *[c.alias(n) for n, (_, c) in A.parts_of(aggs).items()]).groupBy("slack", "_first", "hi", "_open", "_kept").agg(*A.merge(aggs))
    lo = {"exact": F.col("_first"), "strict": F.when(F.col("_kept"), F.col("_first")), "consistent": F.when(F.col("_open") == F.col("_first"), F.col("_first")), "generous": F.col("_open")}
    cases = groups.withColumn("_p", F.explode(F.array(*[F.struct(F.lit(p).alias("policy"), lo[p].alias("lo")) for p in policies]))).select("*", "_p.*").where("lo <= hi")
    return cases.withColumn("wid", F.explode(F.sequence("lo", "hi"))).groupBy("slack", "policy", "wid").agg(*A.merge(aggs)).select("slack", "policy", "wid", *A.finish(aggs))


def emit_sweep(df: DataFrame, spec: WindowSpec, slacks: list[int], pos: str = "pos", before: str = "bound", through: str = "upto") -> DataFrame:
    """(slack, wid, emit_pos, emit_at) for bounds ``slack`` behind the greatest attribute before and through each arrival, which never fall: no scan is needed."""
    spread = df.select(pos, "arrival", before, through, F.explode(F.array(*[F.lit(s).cast("long") for s in slacks])).alias("slack"))
    grown = spread.select("slack", pos, "arrival", closed_id(spec, F.col(before) - F.col("slack")).alias("_before"), closed_id(spec, F.col(through) - F.col("slack")).alias("_upto")).where("_upto > _before")
    return grown.select("slack", F.explode(F.sequence(F.col("_before"), F.col("_upto") - 1)).alias("wid"), F.col(pos).alias("emit_pos"), F.col("arrival").alias("emit_at"))


def emit_times(df: DataFrame, spec: WindowSpec, keys: list[str] | None = None, pos: str = "pos", bound: str = "bound_after", chunk: int = 4096) -> DataFrame:
    """(keys, wid, emit_pos, emit_at): the arrival that closed each id, and its clock. Ids that only the stream's end closes are left out."""
    keys = list(keys or [])
    marked = df.select(*keys, pos, "arrival", closed_id(spec, F.col(bound)).alias("_closed"))
    c = div(F.col(pos), chunk)
    both = scan.chunked_scan(marked, [pos], c, {"_upto": ("max", "_closed"), "_before": ("max", "_closed", "before")}, keys)
    grown = both.withColumn("_before", F.coalesce("_before", F.lit(0).cast("long"))).where("_upto > _before")
    return grown.select(*keys, F.explode(F.sequence(F.col("_before"), F.col("_upto") - 1)).alias("wid"), F.col(pos).alias("emit_pos"), F.col("arrival").alias("emit_at"))
