"""Closers (punctuation): promises "no later row has x < bound", generated from whatever is known about order.

Each generator appends to every arrival the bound in force *before* it (``bound``; null: none yet), over an arrival position ``pos``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.ids import div
from . import scan

CHUNK, MOST_SOURCES = 4096, 1024


def _chunk(pos: str, size: int = CHUNK) -> Column:
    return div(F.col(pos), size)


def ordered(df: DataFrame, x: str = "x", pos: str = "pos") -> DataFrame:
    """Rows come in order of x: the greatest x so far."""
    return scan.running_bound(df, [pos], _chunk(pos), x)


def around(df: DataFrame, x: str = "x", pos: str = "pos") -> DataFrame:
    """``bound`` and ``upto``: the greatest x before and through each arrival, in one scan."""
    return scan.chunked_scan(df, [pos], _chunk(pos), {"bound": ("max", x, "before"), "upto": ("max", x)})


def slack_time(df: DataFrame, slack: int, x: str = "x", pos: str = "pos") -> DataFrame:
    """No row is later than ``slack`` behind the greatest x so far."""
    return ordered(df, x, pos).withColumn("bound", F.col("bound") - F.lit(slack))


def _top_before(tops: DataFrame, last: int, n: int) -> DataFrame:
    """(_chunk, _carried): the n + 1 greatest values of all earlier chunks, from the greatest values ``_top`` of each of the chunks up to ``last``.

    ``CHUNK`` chunks are one group; what comes before a group is found in the same way from the groups' own greatest values.
    """
    import heapq

    import pandas as pd

    keyed = tops.withColumn("_up", _chunk("_chunk"))
    if last < CHUNK:
        keyed = keyed.withColumn("_head", F.array().cast("array<long>"))
    else:

        def merge(pdf: pd.DataFrame) -> pd.DataFrame:
            best = heapq.nlargest(n + 1, (int(v) for t in pdf["_top"] for v in t))
            return pd.DataFrame({"_chunk": [pdf["_up"].iloc[0]], "_top": [best]})

        upper = _top_before(keyed.groupBy("_up").applyInPandas(merge, "_chunk long, _top array<long>"), last // CHUNK, n)
        keyed = keyed.join(upper.select(F.col("_chunk").alias("_up"), F.col("_carried").alias("_head")), "_up")

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("_chunk")
        best, carried = [int(v) for v in pdf["_head"].iloc[0]], []
        for t in pdf["_top"]:
            carried.append(best)
            best = heapq.nlargest(n + 1, [*best, *(int(v) for v in t)])
        return pd.DataFrame({"_chunk": pdf["_chunk"].to_numpy(), "_carried": carried})

    return keyed.groupBy("_up").applyInPandas(run, "_chunk long, _carried array<long>")


def slack_rows(df: DataFrame, n: int, x: str = "x", pos: str = "pos", size: int = CHUNK) -> DataFrame:
    """No row is more than n places out of order: ``bound`` is the (n+1)-th greatest x before the arrival, ``upto`` the same with it.
    Chunks of ``size`` places carry their n + 1 greatest values."""
    import heapq

    import pandas as pd

    last = df.agg(F.max(pos)).first()[0]
    keyed = df.withColumn("_chunk", _chunk(pos, size))
    top = keyed.select("_chunk", x).groupBy("_chunk").agg(F.slice(F.sort_array(F.collect_list(x), asc=False), 1, n + 1).alias("_top"))  # at most ``size`` values each
    joined = keyed.join(_top_before(top, (last or 0) // size, n), "_chunk")
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema) + ", bound long, upto long"

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(pos)
        heap = [int(v) for v in pdf["_carried"].iloc[0]]
        heapq.heapify(heap)
        bounds = [heap[0] if len(heap) > n else None]
        for v in pdf[x].tolist():
            heapq.heappush(heap, int(v))
            if len(heap) > n + 1:
                heapq.heappop(heap)
            bounds.append(heap[0] if len(heap) > n else None)
        return pdf.drop(columns=["_chunk", "_carried"]).assign(bound=pd.array(bounds[:-1], "Int64"), upto=pd.array(bounds[1:], "Int64"))

    return joined.groupBy("_chunk").applyInPandas(run, schema)


def per_source(df: DataFrame, source: str, step: int, x: str = "x", pos: str = "pos") -> DataFrame:
    """Each source sends its rows in order and a closer for itself whenever it passes a multiple of ``step``."""
    got = scan.chunked_scan(df, [pos], _chunk(pos), {"bound": ("max", x)}, keys=[source], frame="before")
    return got.withColumn("bound", div(F.col("bound"), step) * step)


def all_sources(df: DataFrame, source: str, sources: list, x: str = "x", pos: str = "pos") -> DataFrame:
    """An extent is complete once every source has passed it: the least of the sources' greatest x; null until all were seen. One column is
    scanned for each source, so at most ``MOST_SOURCES`` are taken."""
    if len(sources) > MOST_SOURCES:
        raise ValueError(f"{len(sources)} sources; merge some into one source of its own slack first")
    outs = {f"_b{i}": ("max", F.when(F.col(source) == s, F.col(x))) for i, s in enumerate(sources)}
    got = scan.chunked_scan(df, [pos], _chunk(pos), outs, frame="before")
    names = [F.col(n) for n in outs]
    seen = names[0].isNotNull()
    for c in names[1:]:
        seen = seen & c.isNotNull()
    return got.withColumn("bound", F.when(seen, F.least(*names) if len(names) > 1 else names[0])).drop(*outs)


def block_end(df: DataFrame, block: int, x: str = "x") -> DataFrame:
    """Blocks of x are flushed one after the other: all before the row's own block have ended."""
    return df.withColumn("bound", div(F.col(x), block) * block)


def exact(df: DataFrame, x: str = "x", pos: str = "pos") -> DataFrame:
    """Correct closers inserted by whoever has seen the data: the least x from this arrival on."""
    return scan.running_bound(df, [pos], _chunk(pos), x, ahead=True)


def after(df: DataFrame, kind: str, slack: int = 0, block: int = 0, x: str = "x", pos: str = "pos") -> DataFrame:
    """``bound_after``: the bound once the row has arrived, for emission times."""
    if kind == "exact":
        return scan.chunked_scan(df, [pos], _chunk(pos), {"bound_after": ("min", x)}, reverse=True, frame="before")
    if kind == "block":
        ahead = scan.chunked_scan(df, [pos], _chunk(pos), {"_next": ("min", x)}, reverse=True, frame="before")
        return ahead.withColumn("bound_after", F.greatest(div(F.col(x), block), div(F.col("_next"), block)) * block).drop("_next")
    got = scan.chunked_scan(df, [pos], _chunk(pos), {"bound_after": ("max", x)})
    return got.withColumn("bound_after", F.col("bound_after") - F.lit(slack))


def heartbeat(df: DataFrame, every: int, pos: str = "pos") -> DataFrame:
    """Closers only at each ``every``-th arrival: rows in between are under the bound of the last one."""
    thin = df.withColumn("_beat", F.when(F.pmod(F.col(pos), F.lit(every)) == 0, F.col("bound")))
    return scan.chunked_scan(thin, [pos], _chunk(pos), {"_kept": ("max", "_beat")}).withColumn("bound", F.col("_kept")).drop("_beat", "_kept")


def as_messages(df: DataFrame, source: str | None = None, every: int = 1, pos: str = "pos") -> DataFrame:
    """In-band form: a row of kind *closer* (pattern on the source, null for any) before an arrival whose bound rose."""
    grown = df.where(F.col("bound").isNotNull() & (F.pmod(F.col(pos), F.lit(every)) == 0))
    key = F.col(source) if source else F.lit(None)
    return grown.select(F.lit("closer").alias("kind"), key.cast("string").alias("source"), "bound", F.col(pos).alias("pos"))


def cl_filter(df: DataFrame, condition: Column) -> DataFrame:
    """A selection that lets closers pass."""
    return df.where((F.col("kind") == "closer") | condition)


def cl_union(a: DataFrame, b: DataFrame, pos: str = "pos") -> DataFrame:
    """The union of two inputs with bounds promises the lesser: null until both have one."""
    both = a.withColumn("_in", F.lit(0)).unionByName(b.withColumn("_in", F.lit(1)))
    outs = {"_b0": ("max", F.when(F.col("_in") == 0, F.col("bound"))), "_b1": ("max", F.when(F.col("_in") == 1, F.col("bound")))}
    got = scan.chunked_scan(both, [pos, "_in"], _chunk(pos), outs)
    return got.withColumn("bound", F.when(F.col("_b0").isNotNull() & F.col("_b1").isNotNull(), F.least("_b0", "_b1"))).drop("_in", "_b0", "_b1")


def cl_project(df: DataFrame, **columns: Column) -> DataFrame:
    """A projection of the rows; closers keep their pattern columns and get nulls."""
    return df.select("kind", "source", "bound", "pos", *[F.when(F.col("kind") == "row", c).alias(n) for n, c in columns.items()])


def cl_fold(messages: DataFrame, spec, aggs, source: str = "source") -> DataFrame:
    """Group-by over in-band messages (kind, source, bound, pos, x and values): (source, wid, aggregates, emit_pos), each id as it
    stood when the first closer above it came for its source or for all; rows behind it do not count for closed ids, and open ids are left out."""
    from ..functions import ids
    from . import aggregates as A

    rows = messages.where("kind = 'row'").withColumn("wid", F.explode(F.sequence(ids.first_id(spec, F.col(spec.attr)), ids.last_id(spec, F.col(spec.attr)))))
    marks = messages.where("kind = 'closer'").select(F.col(source).alias("_s"), F.col("pos").alias("_p"), ids.closed_before(spec, F.col("bound")).alias("_closed"))
    known = F.concat(rows.agg(F.collect_set(source)).scalar(), F.array(F.lit(None).cast("string")))  # what a wildcard stands for: one array of the sources
    for_all = marks.where("_s is null").select(F.explode(known).alias("_s"), "_p", "_closed")  # closers by sources
    own = marks.where("_s is not null").unionByName(for_all)
    c = div(F.col("_p"), CHUNK)
    fresh = scan.chunked_scan(own, ["_p"], c, {"_upto": ("max", "_closed"), "_before": ("max", "_closed", "before")}, ["_s"]).withColumn("_before", F.coalesce("_before", F.lit(0).cast("long"))).where("_upto > _before")
    emitted = fresh.select("_s", F.explode(F.sequence(F.col("_before"), F.col("_upto") - 1)).alias("_w"), F.col("_p").alias("emit_pos"))
    counted = rows.join(emitted, rows[source].eqNullSafe(emitted["_s"]) & (rows["wid"] == emitted["_w"])).where("pos < emit_pos")
    return counted.groupBy(source, "wid", "emit_pos").agg(*A.start(aggs)).select(source, "wid", *A.finish(aggs), "emit_pos")
