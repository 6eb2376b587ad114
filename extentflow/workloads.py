"""The experiment workloads and one query for each method, variant, baseline and measure, each beside the SQL that must give the same rows.

Durations are those of the running examples times 60 (experiments: times 3600 and 120), since ``events`` is sparser than a traffic
stream; all ratios are kept. Row counts are unscaled. Attributes are microseconds from the origin, values integer cents.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import spec as S
from .functions import ids
from .functions.ids import div
from .operators import aggregates as A
from .operators import buffered, cells, closers, disorder, measures, replay, scan, semantics, tagging
from .operators.fold import fold
from .sources import tables
from .sources.written import scratch

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}

SEC, HOUR = 1_000_000, 3_600_000_000
BASE = "SELECT event_id AS pos, user_id, event_type, epoch_us(ts) - 1704067200000000 AS x, CAST(round(value * 100) AS BIGINT) AS c FROM events"
ORDERS = "SELECT o_orderkey AS id, o_custkey AS customer, date_diff('day', DATE '1990-01-01', CAST(o_orderdate AS DATE)) AS x, CAST(round(o_totalprice * 100) AS BIGINT) AS c FROM orders"
LINES = "SELECT l_orderkey AS id, date_diff('day', DATE '1990-01-01', CAST(l_shipdate AS DATE)) AS ship, CAST(l_quantity AS BIGINT) AS q FROM lineitem"


def add(name: str, sql: str | None, *variants: str):
    """Register a query; ``variants`` are passed as its third argument, each as a query of its own against the same SQL."""

    def register(fn):
        for v in variants or (None,):
            full = f"{name}_{v}" if v else name
            QUERIES[full] = (lambda spark, d, v=v: fn(spark, d, v)) if v else fn
            if sql:
                ORACLES[full] = sql
        return fn

    return register


def pairs(base: str, r: int, s: int, x: str = "x") -> str:
    return f"(SELECT *, unnest(generate_series({x} // {s}, ({x} + {r}) // {s} - 1)) AS wid FROM ({base}))"


def folded(base: str, r: int, s: int, aggs: str, keys: str = "", x: str = "x") -> str:
    k = f"{keys}, " if keys else ""
    return f"SELECT {k}wid, {aggs} FROM {pairs(base, r, s, x)} GROUP BY {k}wid"


EXTREMES = [A.max_("c", "max_c"), A.min_("c", "min_c")]
EXTREMES_SQL = "max(c) AS max_c, min(c) AS min_c"
COUNTS = [A.count_("n"), A.sum_("c", "sum_c"), A.avg_("c", "avg_v", 100)]
COUNTS_SQL = "count(*) AS n, CAST(sum(c) AS BIGINT) AS sum_c, CAST(sum(c) AS BIGINT) / (count(*) * 100.0::DOUBLE) AS avg_v"
W1 = S.sliding(5 * HOUR, HOUR, "x")

# ---------------------------------------------------------------- W1: extremes for each segment, time sliding


@add("fold_w1_extremes", folded(BASE, 5 * HOUR, HOUR, EXTREMES_SQL, "user_id"), "rows", "range", "pane", "blocks", "native", "auto")
def _(spark, d, how):
    return fold(tables.events(spark, d), W1, EXTREMES, ["user_id"], how)


@add("baseline_h1_w1_buffered", folded(BASE, 5 * HOUR, HOUR, EXTREMES_SQL, "user_id"))
def _(spark, d):
    return buffered.buffered_fold(tables.events(spark, d), W1, EXTREMES, ["user_id"])


@add("fold_w1_counts", folded(BASE, 5 * HOUR, HOUR, COUNTS_SQL, "user_id"), "rows", "range", "delta", "pane", "native")
def _(spark, d, how):
    return fold(tables.events(spark, d), W1, COUNTS, ["user_id"], how)


@add("fold_w1_literal_300s_60s", folded(BASE, 300 * SEC, 60 * SEC, EXTREMES_SQL, "user_id"))
def _(spark, d):
    return fold(tables.events(spark, d), S.sliding("300 seconds", "60 seconds", "x"), EXTREMES, ["user_id"])


@add("fold_c13_stddev", folded(BASE, 5 * HOUR, HOUR, "sqrt(CAST(count(*) * sum(c * c) - sum(c) * sum(c) AS DOUBLE)) / (count(*) * 100.0::DOUBLE) AS dev", "event_type"))
def _(spark, d):
    return fold(tables.events(spark, d), W1, [A.stddev_("c", "dev", 100)], ["event_type"])


@add("fold_emit_empty", f"WITH f AS ({folded(BASE, 5 * HOUR, HOUR, 'count(*) AS n, max(c) AS max_c', 'event_type')}), t AS (SELECT DISTINCT event_type FROM f), w AS (SELECT unnest(generate_series(0, (SELECT max(wid) FROM f))) AS wid) SELECT t.event_type, w.wid, coalesce(n, 0) AS n, max_c FROM t CROSS JOIN w LEFT JOIN f ON f.event_type = t.event_type AND f.wid = w.wid")
def _(spark, d):
    return fold(tables.events(spark, d), W1, [A.count_("n"), A.max_("c", "max_c")], ["event_type"], emit_empty=True)


# ---------------------------------------------------------------- A: specifications

@add("spec_a3_tumbling", folded(BASE, HOUR, HOUR, COUNTS_SQL, "event_type"))
def _(spark, d):
    return fold(tables.events(spark, d), S.tumbling(HOUR, "x"), COUNTS, ["event_type"])


@add("spec_a4_landmark", f"""WITH s AS (SELECT event_type, x // {24 * HOUR} AS wid, count(*) AS n, CAST(sum(c) AS BIGINT) AS s, max(c) AS m FROM ({BASE}) GROUP BY ALL),
    w AS (SELECT DISTINCT event_type, unnest(generate_series(first, (SELECT max(wid) FROM s))) AS wid FROM (SELECT event_type, min(wid) AS first FROM s GROUP BY 1))
    SELECT w.event_type, w.wid, CAST(sum(s.n) AS BIGINT) AS n, CAST(sum(s.s) AS BIGINT) AS sum_c, max(s.m) AS max_c FROM w JOIN s ON s.event_type = w.event_type AND s.wid <= w.wid GROUP BY 1, 2""")
def _(spark, d):
    return fold(tables.events(spark, d), S.landmark("24 hours", "x"), [A.count_("n"), A.sum_("c", "sum_c"), A.max_("c", "max_c")], ["event_type"])


@add("spec_a5_gaps", folded(BASE, HOUR, 5 * HOUR, COUNTS_SQL, "event_type"), "rows", "delta", "pane")
def _(spark, d, how):
    return fold(tables.events(spark, d), S.sliding(HOUR, 5 * HOUR, "x"), COUNTS, ["event_type"], how)


@add("spec_a12_cents_attribute", folded(ORDERS, 5_000_000, 1_000_000, "count(*) AS n, min(x) AS first_day, max(x) AS last_day", x="c"))
def _(spark, d):
    return fold(tables.orders(spark, d), S.sliding(5_000_000, 1_000_000, "c"), [A.count_("n"), A.min_("x", "first_day"), A.max_("x", "last_day")])


@add("spec_a12_part_price", folded("SELECT CAST(round(p_retailprice * 100) AS BIGINT) AS x, p_size AS c FROM part", 10_000, 2_500, "count(*) AS n, CAST(max(c) AS BIGINT) AS max_c"))
def _(spark, d):
    rows = spark.read.parquet(f"{d}/part.parquet").select(F.round(F.col("p_retailprice") * 100).cast("long").alias("x"), F.col("p_size").cast("long").alias("c"))
    return fold(rows, S.sliding(10_000, 2_500, "x"), [A.count_("n"), A.max_("c", "max_c")])


@add("spec_a12_document_length", folded("SELECT n_chars AS x FROM documents", 2_000, 500, "count(*) AS n"))
def _(spark, d):
    return fold(spark.read.parquet(f"{d}/documents.parquet").select(F.col("n_chars").alias("x")), S.sliding(2_000, 500, "x"), [A.count_("n")])


@add("spec_a15_classes", "SELECT * FROM (VALUES ('sliding', 'CF', 'domain'), ('landmark', 'CF', 'domain'), ('partitioned', 'FCF', 'domain'), ('per_row', 'FCB', 'data'), ('every_rows', 'FCB', 'data'), ('every_ranks', 'FCU', 'data')) AS t(kind, class, driven)")
def _(spark, d):
    specs = [S.sliding(5, 1, "x"), S.landmark(1, "x"), S.partitioned(5, 1, "pos", "k"), S.per_row(5, "x"), S.every_n(5, "x", 2, "pos"), S.every_n(5, "x", 2, "rank(x)")]
    return spark.createDataFrame([(s.kind, S.classify(s).value, s.driven) for s in specs], "kind string, class string, driven string")


TEXTS = {
    "q2": "SELECT event_type, count(*) AS n FROM traffic [RANGE 1000 rows SLIDE 10 rows WATTR pos] GROUP BY event_type",
    "q3": "SELECT event_type, count(*) AS n FROM traffic [RANGE 5 hours RATTR x SLIDE 1 row SATTR pos]",
    "q4": "SELECT event_type, count(*) AS n FROM traffic [RANGE 1000 rows SLIDE 10 rows WATTR pos PATTR event_type]",
    "q5": "SELECT event_type, count(*) AS n FROM traffic [RANGE 5 hours RATTR x SLIDE 5 rows SATTR rank(x)]",
}


def text_sql(name: str) -> str:
    counted = f"(SELECT event_type, x AS wid, count(*) OVER (ORDER BY x RANGE BETWEEN {5 * HOUR - 1} PRECEDING AND CURRENT ROW) AS n, rank() OVER (ORDER BY x) - 1 AS r FROM ({BASE}))"
    return {
        "q2": lambda: folded(BASE, 1000, 10, "count(*) AS n", "event_type", "pos"), "q3": lambda: f"SELECT event_type, wid, n FROM {counted}",
        "q4": lambda: folded(numbered("event_type"), 1000, 10, "count(*) AS n", "event_type", "r"), "q5": lambda: f"SELECT event_type, wid, n FROM {counted} WHERE r % 5 = 0",
    }[name]()


@add("spec_a17_text", folded(BASE, 5 * HOUR, HOUR, EXTREMES_SQL, "user_id"))
def _(spark, d):
    from .dialect import run_text

    return run_text("SELECT user_id, max(c) AS max_c, min(c) AS min_c FROM traffic [RANGE 5 hours SLIDE 1 hour WATTR x] GROUP BY user_id", {"traffic": tables.events(spark, d)})


def numbered(key: str, base: str = BASE, order: str = "pos") -> str:
    return f"SELECT *, row_number() OVER (PARTITION BY {key} ORDER BY {order}) - 1 AS r FROM ({base})"


for _name, _text in TEXTS.items():

    @add(f"spec_a17_text_{_name}", text_sql(_name))
    def _(spark, d, text=_text):
        from .dialect import run_text

        return run_text(text, {"traffic": tables.events(spark, d)})


# ---------------------------------------------------------------- B: semantics

GRID = [(5 * HOUR, HOUR), (5 * HOUR, 2 * HOUR), (HOUR, 5 * HOUR)]


@add("ids_b1_domain", f"SELECT unnest(generate_series(0, (SELECT max((x + {5 * HOUR}) // {HOUR} - 1) FROM ({BASE})))) AS wid")
def _(spark, d):
    return semantics.domain_of(tables.events(spark, d), W1)


@add("ids_b2_domain_rows", f"SELECT DISTINCT x AS wid FROM ({ORDERS})")
def _(spark, d):
    return semantics.domain_of(tables.orders(spark, d), S.per_row(30, "x"))


@add("ids_b3_every_rows", f"SELECT DISTINCT x AS wid FROM ({BASE}) WHERE pos % 5 = 0")
def _(spark, d):
    return semantics.domain_of(tables.events(spark, d), S.every_n(5 * HOUR, "x", 5, "pos"))


@add("ids_b3_every_ranks", f"SELECT DISTINCT x AS wid FROM (SELECT x, rank() OVER (ORDER BY x) - 1 AS r FROM ({ORDERS})) WHERE r % 5 = 0")
def _(spark, d):
    return semantics.domain_of(tables.orders(spark, d), S.every_n(30, "x", 5, "rank(x)"), div(F.col("x"), 90))


@add("ids_b4_partitioned", f"SELECT user_id, unnest(generate_series(0, (max(r) + 20) // 5 - 1)) AS wid FROM (SELECT user_id, row_number() OVER (PARTITION BY user_id ORDER BY pos) - 1 AS r FROM ({BASE})) GROUP BY user_id")
def _(spark, d):
    return semantics.domain_of(tables.events(spark, d), S.partitioned(20, 5, "pos", "user_id"))


@add("ids_b5_members", f"SELECT pos, x FROM ({BASE}) WHERE x >= {6 * HOUR} AND x < {11 * HOUR}")
def _(spark, d):
    return semantics.members_of(tables.events(spark, d), W1, 10).select("pos", "x")


@add("ids_b6_members_row", f"SELECT id, x FROM ({ORDERS}) WHERE x > (SELECT max(x) FROM ({ORDERS})) - 30")
def _(spark, d):
    orders = tables.orders(spark, d)
    return semantics.members_of(orders, S.per_row(30, "x"), orders.agg(F.max("x")).first()[0]).select("id", "x")


@add("ids_b7_members_partition", f"SELECT pos FROM (SELECT pos, row_number() OVER (ORDER BY pos) - 1 AS r FROM ({BASE}) WHERE event_type = (SELECT min(event_type) FROM events)) WHERE r >= 20 AND r < 120")
def _(spark, d):
    ev = tables.events(spark, d)
    least = ev.agg(F.min("event_type")).first()[0]
    return semantics.members_of(ev, S.partitioned(100, 10, "pos", "event_type"), 11, least).select("pos")


@add("ids_b8_sliding", f"SELECT pos, x // {HOUR} AS lo, (x + {5 * HOUR}) // {HOUR} - 1 AS hi FROM ({BASE})")
def _(spark, d):
    return tagging.tag(tables.events(spark, d), W1).select("pos", "wid.lo", "wid.hi")


@add("ids_b9_per_row", f"SELECT a.pos, b.x AS wid FROM ({BASE}) a JOIN (SELECT DISTINCT x FROM ({BASE})) b ON b.x >= a.x AND b.x < a.x + {HOUR}")
def _(spark, d):
    return semantics.membership_by_row(tables.events(spark, d), S.per_row(HOUR, "x"), "pos")


@add("ids_b10_partitioned", f"SELECT pos, user_id, unnest(generate_series(r // 5, (r + 20) // 5 - 1)) AS wid FROM (SELECT *, row_number() OVER (PARTITION BY user_id ORDER BY pos) - 1 AS r FROM ({BASE}))")
def _(spark, d):
    return semantics.membership_by_row(tables.events(spark, d), S.partitioned(20, 5, "pos", "user_id"), "pos")


@add("ids_b11_membership", f"SELECT pos, wid FROM {pairs(BASE, 5 * HOUR, HOUR)}", "by_row", "by_extent")
def _(spark, d, side):
    return getattr(semantics, f"membership_{side}")(tables.events(spark, d), W1, "pos")


@add("ids_b12_inverse", "SELECT 0::BIGINT AS pos, 0::BIGINT AS wid, '' AS only, 0 AS grid WHERE false")
def _(spark, d):
    ev = tables.events(spark, d)
    out = None
    for i, (r, s) in enumerate(GRID):
        one = semantics.check_inverse(ev, S.sliding(r, s, "x"), "pos").withColumn("grid", F.lit(i))
        out = one if out is None else out.union(one)
    return out


@add("ids_b13_origin", f"WITH m AS (SELECT min(x) AS m FROM ({BASE})) {folded(f'SELECT b.x - m.m AS x, c FROM ({BASE}) b, m', 5 * HOUR, HOUR, 'count(*) AS n')}")
def _(spark, d):
    return fold(tables.events(spark, d), S.sliding(5 * HOUR, HOUR, "x", origin=None), [A.count_("n")])


@add("tag_c2_set", f"SELECT pos, generate_series(x // {HOUR}, (x + {5 * HOUR}) // {HOUR} - 1) AS wid FROM ({BASE})")
def _(spark, d):
    return tagging.tag(tables.events(spark, d), W1, "set").select("pos", "wid")


@add("tag_c5_closers", f"SELECT pos, bound, greatest(0, bound // {HOUR}) AS wid_bound FROM (SELECT pos, max(x) OVER (ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS bound FROM ({BASE})) WHERE bound IS NOT NULL")
def _(spark, d):
    got = closers.ordered(tables.events(spark, d)).where("bound is not null")
    return tagging.tag_closers(got, W1).select("pos", "bound", "wid_bound")


# ---------------------------------------------------------------- W2, W4, W20, W21: row counts and partitions

@add("fold_w2_rows_1000_10", folded(BASE, 1000, 10, "count(*) AS n", "event_type", "pos"), "rows", "range", "delta", "pane")
def _(spark, d, how):
    return fold(tables.events(spark, d), S.sliding("1000 rows", "10 rows", "pos"), [A.count_("n")], ["event_type"], how)


@add("fold_w4_partitioned_type", folded(numbered("event_type"), 1000, 10, COUNTS_SQL, "event_type", "r"))
def _(spark, d):
    return fold(tables.events(spark, d), S.partitioned("1000 rows", "10 rows", "pos", "event_type"), COUNTS)


@add("fold_w4_partitioned_user", folded(numbered("user_id"), 20, 5, EXTREMES_SQL, "user_id", "r"))
def _(spark, d):
    return fold(tables.events(spark, d), S.partitioned(20, 5, "pos", "user_id"), EXTREMES)


@add("fold_w4_conversations", folded(numbered("conv_id", "SELECT conv_id, turn AS pos, length(text) AS c FROM conversations"), 4, 1, "count(*) AS n, CAST(max(c) AS BIGINT) AS max_c", "conv_id", "r"))
def _(spark, d):
    rows = spark.read.parquet(f"{d}/conversations.parquet").select("conv_id", F.col("turn").alias("pos"), F.length("text").cast("long").alias("c"))
    return fold(rows, S.partitioned(4, 1, "pos", "conv_id"), [A.count_("n"), A.max_("c", "max_c")])


@add("tag_c4_counter", f"SELECT pos, r // 5 AS lo, (r + 20) // 5 - 1 AS hi FROM ({numbered('user_id')})", "window", "chunked")
def _(spark, d, how):
    chunk = div(F.col("pos"), 512) if how == "chunked" else None
    return tagging.tag(tables.events(spark, d), S.partitioned(20, 5, "pos", "user_id"), "range", chunk).select("pos", "wid.lo", "wid.hi")


@add("spec_w20_grouped_not_partitioned", f"SELECT count(*) AS differing FROM (({folded(BASE, 1000, 10, 'count(*) AS n', 'event_type', 'pos')}) EXCEPT ({folded(numbered('event_type'), 1000, 10, 'count(*) AS n', 'event_type', 'r')}))")
def _(spark, d):
    ev = tables.events(spark, d)
    grouped = fold(ev, S.sliding(1000, 10, "pos"), [A.count_("n")], ["event_type"])
    return grouped.exceptAll(fold(ev, S.partitioned(1000, 10, "pos", "event_type"), [A.count_("n")])).agg(F.count("*").alias("differing"))


@add("spec_w21_time_partition_is_group", "SELECT 0::BIGINT AS user_id, 0::BIGINT AS wid, 0::BIGINT AS max_c, 0::BIGINT AS min_c WHERE false")
def _(spark, d):
    ev = tables.events(spark, d)
    part = fold(ev, S.sliding(5 * HOUR, HOUR, "x", pattr="user_id"), EXTREMES)
    group = fold(ev, W1, EXTREMES, ["user_id"])
    return part.exceptAll(group).union(group.exceptAll(part))


# ---------------------------------------------------------------- W3, W5: extents that end at rows

def per_row_sql(base: str, r: int, aggs: str, keys: str = "", where: str = "true") -> str:
    part = f"PARTITION BY {keys} " if keys else ""
    k = f"{keys}, " if keys else ""
    return f"SELECT DISTINCT {k}x AS wid, {aggs} FROM (SELECT *, {where} AS keep FROM ({base})) WINDOW w AS ({part}ORDER BY x RANGE BETWEEN {r - 1} PRECEDING AND CURRENT ROW) QUALIFY keep"


ROW_COUNTS = "count(*) OVER w AS n, CAST(sum(c) OVER w AS BIGINT) AS sum_c, CAST(sum(c) OVER w AS BIGINT) / ((count(*) OVER w) * 100.0::DOUBLE) AS avg_v"
ROW_EXTREMES = "max(c) OVER w AS max_c, min(c) OVER w AS min_c"
W3 = S.per_row(5 * HOUR, "x")


@add("cell_w3_counts", per_row_sql(BASE, 5 * HOUR, ROW_COUNTS), "delta", "frame", "window")
def _(spark, d, how):
    return cells.edge_fold(tables.events(spark, d), W3, COUNTS, how)


@add("cell_w3_extremes", per_row_sql(BASE, 5 * HOUR, ROW_EXTREMES), "frame", "window")
def _(spark, d, how):
    return cells.edge_fold(tables.events(spark, d), W3, EXTREMES, how)


@add("cell_w3_cells", per_row_sql(BASE, 5 * HOUR, "count(*) OVER w AS n, CAST(sum(c) OVER w AS BIGINT) AS s, min(c) OVER w AS lo, max(c) OVER w AS hi"))
def _(spark, d):
    return cells.cell_fold(tables.events(spark, d), W3, "c")


@add("cell_w3_cells_by_user", per_row_sql(BASE, 50 * HOUR, "count(*) OVER w AS n, CAST(sum(c) OVER w AS BIGINT) AS s, min(c) OVER w AS lo, max(c) OVER w AS hi", "user_id"), "ordered", "shuffled")
def _(spark, d, order):
    ev = tables.events(spark, d)
    if order == "shuffled":
        ev = disorder.arrive(disorder.delay_bounded(ev, 11_520_000))
    return cells.cell_fold(ev, S.per_row(50 * HOUR, "x"), "c", key="user_id")


@add("cell_w3_day_ties", per_row_sql(ORDERS, 30, ROW_COUNTS), "delta", "frame")
def _(spark, d, how):
    return cells.edge_fold(tables.orders(spark, d), S.per_row(30, "x"), COUNTS, how)


@add("cell_w3_rows_joined", f"SELECT event_type, x AS wid, count(*) OVER (ORDER BY x RANGE BETWEEN {5 * HOUR - 1} PRECEDING AND CURRENT ROW) AS n FROM ({BASE})")
def _(spark, d):
    return cells.edge_fold(tables.events(spark, d), W3, [A.count_("n")], with_rows=["event_type"])


@add("cell_w3_by_user", per_row_sql(BASE, 50 * HOUR, ROW_EXTREMES, "user_id"))
def _(spark, d):
    return cells.edge_fold(tables.events(spark, d), S.per_row(50 * HOUR, "x", "user_id"), EXTREMES)


DELAYED = f"SELECT row_number() OVER (ORDER BY key, sent) - 1 AS pos, sent, user_id, event_type, x, c, key AS arrival FROM (SELECT pos AS sent, user_id, event_type, x, c, x + (((pos * 2654435761) % 4294967296) % 11520001) * 1000 AS key FROM ({BASE}))"


def delayed(spark, d, *columns: str) -> DataFrame:
    """Arrivals late by up to 11,520 s, numbered once and written, in the ``columns`` asked for or all."""
    arrivals = disorder.arrive(disorder.delay_bounded(tables.events(spark, d), 11_520_000))
    return scratch(arrivals.select(*columns) if columns else arrivals, "arrivals")


@add("cell_w5_every_5_ranks", per_row_sql(f"SELECT *, rank() OVER (ORDER BY x) - 1 AS r FROM ({DELAYED})", 5 * HOUR, "count(*) OVER w AS n", where="r % 5 = 0"))
def _(spark, d):
    return cells.edge_fold(delayed(spark, d), S.every_n(5 * HOUR, "x", 5, "rank(x)"), [A.count_("n")])


@add("cell_w5_every_5_arrivals", per_row_sql(DELAYED, 5 * HOUR, "count(*) OVER w AS n", where="pos % 5 = 0"), "delta", "cells")
def _(spark, d, how):
    spec = S.every_n(5 * HOUR, "x", 5, "pos")
    if how == "cells":
        return cells.cell_fold(delayed(spark, d, "pos", "x"), spec, None)
    return cells.edge_fold(delayed(spark, d), spec, [A.count_("n")])


@add("cell_w13_trace", "SELECT * FROM (VALUES " + ", ".join(f"({step}, '{kind}', {w}, {n})" for step, kind, w, n in [(4, k, w, n) for k, m in (("start", {10: 1, 40: 2, 80: 3, 130: 3}), ("expiry", {110: 2, 140: 2, 180: 1, 230: 0})) for w, n in m.items()] + [(5, k, w, n) for k, m in (("start", {10: 1, 20: 2, 40: 3, 80: 4, 130: 3}), ("expiry", {110: 3, 120: 2, 140: 2, 180: 1, 230: 0})) for w, n in m.items()]) + ") AS t(step, kind, wid, n)")
def _(spark, d):
    trace = cells.cell_trace([10, 40, 80, 130, 20], 100)
    rows = [(i, k, w, n) for i in (4, 5) for k, m in (("start", trace[i - 1][0]), ("expiry", trace[i - 1][1])) for w, n in m.items()]
    return spark.createDataFrame(rows, "step int, kind string, wid int, n int")


# ---------------------------------------------------------------- W6 .. W8

@add("fold_w6_mileposts", folded(f"SELECT * FROM ({BASE}) WHERE user_id BETWEEN 5 AND 40", 10 * HOUR, HOUR, "count(*) AS n"))
def _(spark, d):
    return fold(tables.events(spark, d).where(F.col("user_id").between(5, 40)), S.sliding("10 hours", "1 hour", "x"), [A.count_("n")])


@add("measure_w7_state", f"""WITH e AS (SELECT *, greatest(0, coalesce(max(x) OVER (ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) // {5 * HOUR}) AS closed FROM ({BASE})),
    lo AS (SELECT pos, wid FROM (SELECT event_type, wid, min(pos) AS pos FROM {pairs('SELECT * FROM e', 60 * HOUR, 5 * HOUR)} GROUP BY 1, 2)),
    ends AS (SELECT wid, min(pos) AS p FROM (SELECT pos, unnest(generate_series(coalesce(prev, 0), closed - 1)) AS wid FROM (SELECT pos, closed, max(closed) OVER (ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS prev FROM e)) GROUP BY wid),
    a AS (SELECT pos AS p, 1 AS d FROM lo UNION ALL SELECT ends.p, -1 FROM lo JOIN ends ON lo.wid = ends.wid),
    b AS (SELECT pos AS p, 1 AS d FROM e UNION ALL SELECT ends.p, -1 FROM e JOIN ends ON ends.wid = (e.x + {60 * HOUR}) // {5 * HOUR} - 1)
    SELECT (SELECT CAST(max(t) AS BIGINT) FROM (SELECT sum(sum(d)) OVER (ORDER BY p) AS t FROM a GROUP BY p)) AS most_partials, (SELECT CAST(max(t) AS BIGINT) FROM (SELECT sum(sum(d)) OVER (ORDER BY p) AS t FROM b GROUP BY p)) AS most_rows""")
def _(spark, d):
    return measures.state_profile(closers.ordered(tables.events(spark, d)), S.sliding("60 hours", "5 hours", "x"), ["event_type"])


SLIDES = [40, 100, 400, 1000, 2000, 4000]


def w8(spark: SparkSession, d: str, slide: int, strategy: str) -> DataFrame:
    """Experiment 1: max over 4000 rows, in order."""
    ev, spec = tables.events(spark, d), S.sliding(4000, slide, "pos")
    return buffered.buffered_fold(ev, spec, [A.max_("c", "max_c")]) if strategy == "buffered" else fold(ev, spec, [A.max_("c", "max_c")], [], strategy)


for _slide in (1, 4, 10, *SLIDES):
    for _how in ("auto", "blocks", "pane", "range", "rows", "buffered") if _slide >= 40 else ("auto", "blocks"):

        @add(f"exp1_w8_slide{_slide}_{_how}", folded(BASE, 4000, _slide, "max(c) AS max_c", x="pos"))
        def _(spark, d, slide=_slide, how=_how):
            return w8(spark, d, slide, how)


# ---------------------------------------------------------------- W9, W10: latency against accuracy

R9, S9 = 230_400 * SEC, 23_040 * SEC
R10, S10, BLOCK = 72_000 * SEC, 7_200 * SEC, 58_800 * SEC
SLACKS9 = [0, *[1_152 * SEC * i for i in range(1, 11)]]
SLACKS10 = [0, *[s * SEC for s in (14_400, 28_800, 43_200, 57_600, 58_800, 58_920, 60_000, 72_000)]]
BLOCKED = f"SELECT row_number() OVER (ORDER BY key, sent) - 1 AS pos, sent, user_id, event_type, x, c, arrival FROM (SELECT pos AS sent, user_id, event_type, x, c, (x // {BLOCK}) * 4294967296 + ((pos * 2654435761) % 4294967296) AS key, (x // {BLOCK} + 1) * {BLOCK} AS arrival FROM ({BASE}))"


def blocked(spark, d) -> DataFrame:
    """Arrivals in blocks, numbered once and written."""
    return scratch(disorder.arrive(disorder.shuffle_blocks(tables.events(spark, d), BLOCK)), "arrivals")


def with_bounds(base: str) -> str:
    return f"SELECT *, max(x) OVER (ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS most FROM ({base})"


POLICIES3 = ("strict", "consistent", "generous")


def sweep(arrivals: DataFrame, spec: S.WindowSpec, slacks: list[int], aggs, value: str, policies=POLICIES3) -> DataFrame:
    """Accuracy of each policy at each slack; ``arrivals`` have the greatest x before them as ``bound``."""
    got = replay.fold_sweep(arrivals, spec, slacks, aggs, policies)
    exact = fold(arrivals, spec, aggs)
    cases = F.explode(F.array(*[F.struct(F.lit(s).cast("long").alias("slack"), F.lit(p).alias("policy")) for s in slacks for p in policies]))
    truth = exact.withColumn("_c", cases).select("_c.slack", "_c.policy", "wid", value)
    return measures.accuracy(measures.compare(got, truth, value, ["slack", "policy"]), ["slack", "policy"])


LAGS = [f"{v}_{m}" for v in "abc" for m in ("mean", "p50", "max")]
ACCURACY = ["extents", "missing", "wrong", "zero_exact", "error_pct", "wrong_pct"]


def beside(one: DataFrame, other: DataFrame) -> DataFrame:
    """Two tables of one row each as one row, by a scalar subquery."""
    return one.withColumn("_other", other.select(F.struct("*").alias("s")).scalar()).select(*one.columns, "_other.*")


def curve(arrivals: DataFrame, spec: S.WindowSpec, slacks: list[int], aggs, value: str, block: int = 0) -> DataFrame:
    """(closing, slack, policy, accuracy, emitted, latency): every slack under every policy, beside closers inserted by a source that has seen all
    (*perfect*) and, with ``block``, closers that a source sends at the end of each block (*block_end*)."""
    around = scratch(closers.around(arrivals), "around")
    last = scratch(tagging.tag(around, spec, "rows").groupBy("wid").agg(F.max("pos").alias("last_pos"), F.max("arrival").alias("last_at")), "last")
    lag = measures.latency(replay.emit_sweep(around, spec, slacks), last, spec, by=["slack"])
    out = sweep(around, spec, slacks, aggs, value).join(lag, "slack", "left").select(F.lit("slack").alias("closing"), "slack", "policy", *ACCURACY, "emitted", *LAGS)
    plain = around.drop("bound", "upto")
    external = {"perfect": (closers.exact(plain), closers.after(plain, "exact"))} | ({"block_end": (closers.block_end(plain, block), closers.after(plain, "block", block=block))} if block else {})
    for name, (bound, after) in external.items():
        got = replay.fold_ranges(replay.apply(bound, spec, "consistent"), aggs, [])
        right = measures.accuracy(measures.compare(got, fold(around, spec, aggs), value))
        one = measures.latency(replay.emit_times(after, spec), last, spec)
        out = out.union(beside(right, one).select(F.lit(name), F.lit(0).cast("long"), F.lit("consistent"), *ACCURACY, "emitted", *LAGS))
    return out


def curve_sql(base: str, r: int, s: int, slacks: list[int], value: str, block: int = 0) -> str:
    lags = ", ".join(f"CAST(sum({v}) AS BIGINT) / CAST(count(*) AS DOUBLE) AS {v}_mean, quantile_cont(CAST({v} AS DOUBLE), 0.5) AS {v}_p50, max({v}) AS {v}_max" for v in "abc")
    behind = f"emit_at - (wid + 1) * {s} AS a, emit_at - last_at AS b, emit_pos - last_pos AS c"
    later = "min(x) OVER (ORDER BY pos ROWS BETWEEN 1 FOLLOWING AND UNBOUNDED FOLLOWING)"
    kinds = [("perfect", "min(x) OVER (ORDER BY pos ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING)", later)] + ([("block_end", f"x // {block} * {block}", f"greatest(x // {block}, ({later}) // {block}) * {block}")] if block else [])
    closed = lambda b: f"greatest(0, coalesce(({b}) // {s}, 0))"
    external = "".join(f"""
    UNION ALL SELECT '{k}', 0::BIGINT, 'consistent', n.*, l.* FROM (
        SELECT count(*) AS extents, count(*) FILTER (WHERE got IS NULL) AS missing, count(*) FILTER (WHERE got IS DISTINCT FROM v) AS wrong, count(*) FILTER (WHERE v = 0) AS zero_exact,
               coalesce(CAST(sum(CASE WHEN v = 0 THEN NULL WHEN got IS NULL THEN 1000000 ELSE CAST(round(abs(got - v) / abs(v) * 1000000) AS BIGINT) END) AS BIGINT), 0) / (greatest(count(*) FILTER (WHERE v <> 0), 1) * 10000.0::DOUBLE) AS error_pct,
               count(*) FILTER (WHERE got IS DISTINCT FROM v) * 100 / CAST(count(*) AS DOUBLE) AS wrong_pct
        FROM ({folded('SELECT * FROM a', r, s, value + ' AS v')}) e LEFT JOIN (SELECT wid, {value} AS got FROM (SELECT *, unnest(generate_series(x // {s}, (x + {r}) // {s} - 1)) AS wid FROM (SELECT *, {before} AS bound FROM a)) WHERE x // {s} >= {closed('bound')} GROUP BY wid) g USING (wid)) n,
        (SELECT count(*) AS emitted, {lags} FROM (SELECT {behind} FROM (
            SELECT unnest(generate_series(prev, now - 1)) AS wid, pos AS emit_pos, arrival AS emit_at FROM (SELECT pos, arrival, max(c) OVER (ORDER BY pos) AS now, coalesce(max(c) OVER (ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS prev FROM (SELECT pos, arrival, {closed(after)} AS c FROM a)) WHERE now > prev) JOIN l USING (wid))) l""" for k, before, after in kinds)
    return f"""WITH a AS MATERIALIZED ({base}), acc AS MATERIALIZED ({sweep_sql('SELECT * FROM a', r, s, slacks, value)}),
    l AS MATERIALIZED (SELECT wid, max(pos) AS last_pos, max(arrival) AS last_at FROM {pairs('SELECT * FROM a', r, s)} GROUP BY wid),
    z AS (SELECT pos, arrival, max(x) OVER (ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS mb, max(x) OVER (ORDER BY pos) AS mt FROM a),
    lat AS (SELECT slack, count(*) AS emitted, {lags} FROM (SELECT slack, {behind} FROM (
        SELECT slack, unnest(generate_series(lo, hi - 1)) AS wid, pos AS emit_pos, arrival AS emit_at FROM (SELECT slack, pos, arrival, {closed('mb - slack')} AS lo, {closed('mt - slack')} AS hi FROM z, (SELECT unnest({slacks}) AS slack)) WHERE hi > lo) JOIN l USING (wid)) GROUP BY slack)
    SELECT 'slack' AS closing, acc.slack, policy, extents, missing, wrong, zero_exact, error_pct, wrong_pct, lat.* EXCLUDE (slack) FROM acc LEFT JOIN lat ON acc.slack = lat.slack{external}"""


def sweep_sql(base: str, r: int, s: int, slacks: list[int], value: str) -> str:
    return f"""WITH b AS MATERIALIZED ({with_bounds(base)}), k AS (SELECT unnest({slacks}) AS slack),
    p AS (SELECT k.slack, x, c, most - k.slack AS bound, greatest(0, coalesce((most - k.slack) // {s}, 0)) AS closed, unnest(generate_series(x // {s}, (x + {r}) // {s} - 1)) AS wid FROM b, k),
    g AS (SELECT slack, 'strict' AS policy, wid, {value} AS v FROM p WHERE bound IS NULL OR x >= bound GROUP BY ALL
          UNION ALL SELECT slack, 'consistent', wid, {value} FROM p WHERE x // {s} >= closed GROUP BY ALL
          UNION ALL SELECT slack, 'generous', wid, {value} FROM p WHERE wid >= closed GROUP BY ALL),
    e AS (SELECT k.slack, q.policy, f.wid, f.v FROM ({folded(base, r, s, value + ' AS v')}) f, k, (VALUES ('strict'), ('consistent'), ('generous')) AS q(policy)),
    m AS (SELECT e.slack, e.policy, g.v AS got, e.v AS exact, CASE WHEN e.v = 0 THEN NULL WHEN g.v IS NULL THEN 1000000 ELSE CAST(round(abs(g.v - e.v) / abs(e.v) * 1000000) AS BIGINT) END AS ppm
          FROM e LEFT JOIN g ON g.slack = e.slack AND g.policy = e.policy AND g.wid = e.wid)
    SELECT slack, policy, count(*) AS extents, count(*) FILTER (WHERE got IS NULL) AS missing, count(*) FILTER (WHERE got IS DISTINCT FROM exact) AS wrong, count(*) FILTER (WHERE ppm IS NULL) AS zero_exact,
           coalesce(CAST(sum(ppm) AS BIGINT), 0) / (greatest(count(ppm), 1) * 10000.0::DOUBLE) AS error_pct, count(*) FILTER (WHERE got IS DISTINCT FROM exact) * 100 / CAST(count(*) AS DOUBLE) AS wrong_pct
    FROM m GROUP BY slack, policy"""


AVG_SQL = "CAST(sum(c) AS BIGINT) / (count(*) * 100.0::DOUBLE)"


@add("exp2_w9_accuracy", sweep_sql(DELAYED, R9, S9, SLACKS9, AVG_SQL))
def _(spark, d):
    return sweep(closers.ordered(delayed(spark, d)), S.sliding(R9, S9, "x"), SLACKS9, [A.avg_("c", "v", 100)], "v")


@add("exp2_w9_tumbling_accuracy", sweep_sql(DELAYED, R9, R9, SLACKS9, AVG_SQL))
def _(spark, d):
    return sweep(closers.ordered(delayed(spark, d)), S.sliding(R9, R9, "x"), SLACKS9, [A.avg_("c", "v", 100)], "v")


@add("exp3_w10_accuracy", sweep_sql(BLOCKED, R10, S10, SLACKS10, "count(*)"))
def _(spark, d):
    return sweep(closers.ordered(blocked(spark, d)), S.sliding(R10, S10, "x"), SLACKS10, [A.count_("v")], "v")


@add("exp2_w9_curve", curve_sql(DELAYED, R9, S9, SLACKS9, AVG_SQL))
def _(spark, d):
    return curve(delayed(spark, d), S.sliding(R9, S9, "x"), SLACKS9, [A.avg_("c", "v", 100)], "v")


CLOCKED = f"SELECT pos, sent, user_id, event_type, x, c, clock + {{}} AS arrival FROM (SELECT a.*, b.x AS clock FROM (SELECT *, row_number() OVER (PARTITION BY x // {BLOCK} ORDER BY pos) AS k, x // {BLOCK} AS blk FROM ({BLOCKED})) a JOIN (SELECT x, x // {BLOCK} AS blk, row_number() OVER (PARTITION BY x // {BLOCK} ORDER BY x, sent) AS k FROM ({BLOCKED})) b ON a.blk = b.blk AND a.k = b.k)"
CLOCKS = {"flush": (None, BLOCKED), "kth": (0, CLOCKED.format(0)), "kth_plus_block": (BLOCK, CLOCKED.format(BLOCK))}


def clocked(spark, d, plus: int | None) -> DataFrame:
    """Block arrivals under a clock: the block's end, or the k-th time of the block for its k-th arrival, plus a constant."""
    if plus is None:
        return blocked(spark, d)
    return scratch(disorder.arrive(disorder.block_clock(disorder.shuffle_blocks(tables.events(spark, d), BLOCK), BLOCK, plus)), "arrivals")


for _clock, (_plus, _base) in CLOCKS.items():

    @add(f"exp3_w10_curve_{_clock}", curve_sql(_base, R10, S10, SLACKS10, "count(*)", BLOCK))
    def _(spark, d, plus=_plus):
        return curve(clocked(spark, d, plus), S.sliding(R10, S10, "x"), SLACKS10, [A.count_("v")], "v", BLOCK)


def policy_sql(base: str, r: int, s: int, slack: int, policy: str, aggs: str, keys: str = "") -> str:
    k = f"{keys}, " if keys else ""
    keep = {"strict": f"most IS NULL OR x >= most - {slack}", "consistent": f"x // {s} >= greatest(0, coalesce((most - {slack}) // {s}, 0))", "generous": f"wid >= greatest(0, coalesce((most - {slack}) // {s}, 0))", "exact": "true"}[policy]
    return f"SELECT {k}wid, {aggs} FROM {pairs(with_bounds(base), r, s)} WHERE {keep} GROUP BY {k}wid"


for _policy in replay.POLICIES:

    @add(f"policy_w9_{_policy}", policy_sql(DELAYED, R9, S9, 4_608 * SEC, _policy, COUNTS_SQL))
    def _(spark, d, policy=_policy):
        bound = closers.slack_time(delayed(spark, d), 4_608 * SEC)
        return replay.fold_ranges(replay.apply(bound, S.sliding(R9, S9, "x"), policy), COUNTS, [])

    @add(f"policy_w10_{_policy}", policy_sql(BLOCKED, R10, S10, 43_200 * SEC, _policy, COUNTS_SQL))
    def _(spark, d, policy=_policy):
        bound = closers.slack_time(blocked(spark, d), 43_200 * SEC)
        return replay.fold_ranges(replay.apply(bound, S.sliding(R10, S10, "x"), policy), COUNTS, [])


for _name, _arrive, _base, _r, _s in (("w9", delayed, DELAYED, R9, S9), ("w10", blocked, BLOCKED, R10, S10)):

    @add(f"policy_{_name}_external", folded(_base, _r, _s, COUNTS_SQL))
    def _(spark, d, arrive=_arrive, r=_r, s=_s):
        return replay.fold_ranges(replay.apply(closers.exact(arrive(spark, d)), S.sliding(r, s, "x"), "consistent"), COUNTS, [])

    for _slack in (None, 0, _s // 2, _r // 4):
        _after = "min(x) OVER (ORDER BY pos ROWS BETWEEN 1 FOLLOWING AND UNBOUNDED FOLLOWING)" if _slack is None else f"max(x) OVER (ORDER BY pos) - {_slack}"

        @add(
            f"measure_m5_{_name}_latency_" + ("external" if _slack is None else f"slack{_slack // SEC}"),
            f"""WITH a AS MATERIALIZED ({_base}), b AS (SELECT *, greatest(0, coalesce(({_after}) // {_s}, 0)) AS closed FROM a),
            c AS (SELECT pos, arrival, max(closed) OVER (ORDER BY pos) AS upto, coalesce(max(closed) OVER (ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS prev FROM b),
            e AS (SELECT unnest(generate_series(prev, upto - 1)) AS wid, pos AS emit_pos, arrival AS emit_at FROM c WHERE upto > prev),
            l AS (SELECT wid, max(pos) AS last_pos, max(arrival) AS last_at FROM {pairs('SELECT * FROM a', _r, _s)} GROUP BY wid),
            m AS (SELECT emit_at - (wid + 1) * {_s} AS a, emit_at - last_at AS b, emit_pos - last_pos AS c FROM e JOIN l USING (wid))
            SELECT count(*) AS emitted, {', '.join(f'CAST(sum({v}) AS BIGINT) / CAST(count(*) AS DOUBLE) AS {v}_mean, quantile_cont(CAST({v} AS DOUBLE), 0.5) AS {v}_p50, max({v}) AS {v}_max' for v in 'abc')} FROM m""",
        )
        def _(spark, d, arrive=_arrive, r=_r, s=_s, slack=_slack):
            spec, arrivals = S.sliding(r, s, "x"), arrive(spark, d)
            after = closers.after(arrivals, "exact") if slack is None else closers.after(arrivals, "slack", slack)
            last = tagging.tag(arrivals, spec, "rows").groupBy("wid").agg(F.max("pos").alias("last_pos"), F.max("arrival").alias("last_at"))
            return measures.latency(replay.emit_times(after, spec), last, spec)


for _clock, _plus in (("kth", 0), ("kth_plus_block", BLOCK)):
    for _slack in (None, 43_200 * SEC, 58_920 * SEC):
        _after = "min(x) OVER (ORDER BY pos ROWS BETWEEN 1 FOLLOWING AND UNBOUNDED FOLLOWING)" if _slack is None else f"max(x) OVER (ORDER BY pos) - {_slack}"

        @add(
            f"measure_m5_w10_clock_{_clock}_" + ("external" if _slack is None else f"slack{_slack // SEC}"),
            f"""WITH a AS MATERIALIZED ({CLOCKED.format(_plus)}), b AS (SELECT *, greatest(0, coalesce(({_after}) // {S10}, 0)) AS closed FROM a),
            c AS (SELECT pos, arrival, max(closed) OVER (ORDER BY pos) AS upto, coalesce(max(closed) OVER (ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS prev FROM b)
            SELECT count(*) AS emitted, CAST(sum(emit_at - (wid + 1) * {S10}) AS BIGINT) / CAST(count(*) AS DOUBLE) AS a_mean FROM (SELECT unnest(generate_series(prev, upto - 1)) AS wid, arrival AS emit_at FROM c WHERE upto > prev)""",
        )
        def _(spark, d, plus=_plus, slack=_slack):
            spec = S.sliding(R10, S10, "x")
            arrivals = clocked(spark, d, plus)
            emits = replay.emit_times(closers.after(arrivals, "exact") if slack is None else closers.after(arrivals, "slack", slack), spec)
            return emits.agg(F.count("*").alias("emitted"), (F.sum(F.col("emit_at") - ids.extent_end(spec, F.col("wid"))) / F.count("*")).alias("a_mean"))


@add("measure_m9_dropped", f"""WITH p AS MATERIALIZED (SELECT *, most - {4_608 * SEC} AS bound, greatest(0, coalesce((most - {4_608 * SEC}) // {S9}, 0)) AS closed FROM {pairs(with_bounds(DELAYED), R9, S9)}),
    k AS (SELECT 'exact' AS policy, count(DISTINCT pos) AS r, count(*) AS n FROM p UNION ALL SELECT 'strict', count(DISTINCT pos), count(*) FROM p WHERE bound IS NULL OR x >= bound
          UNION ALL SELECT 'consistent', count(DISTINCT pos), count(*) FROM p WHERE x // {S9} >= closed UNION ALL SELECT 'generous', count(DISTINCT pos), count(*) FROM p WHERE wid >= closed)
    SELECT k.policy, e.r - k.r AS rows_lost, e.n - k.n AS pairs_lost FROM k, k e WHERE e.policy = 'exact' AND k.policy <> 'exact'""")
def _(spark, d):
    return measures.drop_profile(closers.slack_time(delayed(spark, d), 4_608 * SEC), S.sliding(R9, S9, "x"))


@add("measure_m7_work", f"SELECT CAST(sum(n) AS BIGINT) AS rows, CAST(sum(u) AS BIGINT) AS updates, CAST(sum(u) AS BIGINT) / CAST(sum(n) AS DOUBLE) AS ids_per_row, count(*) AS panes, CAST(sum(n) + sum(k) AS BIGINT) AS pane_updates FROM (SELECT x // {HOUR} AS pane, count(*) AS n, sum(k) AS u, max(k) AS k FROM (SELECT x, (x + {5 * HOUR}) // {HOUR} - x // {HOUR} AS k FROM ({BASE})) GROUP BY 1)")
def _(spark, d):
    return measures.work_profile(tables.events(spark, d), W1)


PROFILE_SQL = "SELECT count(*) AS rows, max(lateness) AS max_lateness, CAST(sum(lateness) AS BIGINT) / CAST(count(*) AS DOUBLE) AS mean_lateness, max(abs(displacement)) AS max_displacement, count(*) FILTER (WHERE lateness > 0) AS late_rows FROM (SELECT max(x) OVER (ORDER BY pos) - x AS lateness, pos - (row_number() OVER (ORDER BY x, pos) - 1) AS displacement FROM ({}))"


@add("measure_w11_blocks", PROFILE_SQL.format(BLOCKED))
def _(spark, d):
    return measures.disorder_summary(measures.disorder_profile(blocked(spark, d)))


@add("measure_w11_orders_by_key", PROFILE_SQL.format(f"SELECT row_number() OVER (ORDER BY id) - 1 AS pos, x FROM ({ORDERS})"))
def _(spark, d):
    rows = scan.number_rows(tables.orders(spark, d), ["id"], div(F.col("id"), 4096), "pos")
    return measures.disorder_summary(measures.disorder_profile(rows.select("pos", "x"), chunk=90))


@add("measure_w11_plot", f"SELECT pos, max(x) OVER (ORDER BY pos) - x AS lateness, pos - (row_number() OVER (ORDER BY x, pos) - 1) AS displacement FROM ({DELAYED})")
def _(spark, d):
    return measures.disorder_profile(delayed(spark, d)).select("pos", "lateness", "displacement")


# ---------------------------------------------------------------- F: closers

@add("closer_f1_ordered", f"SELECT pos, max(x) OVER (ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS bound FROM ({DELAYED})")
def _(spark, d):
    return closers.ordered(delayed(spark, d)).select("pos", "bound")


@add("closer_f2_per_source", f"SELECT pos, event_type, (max(x) OVER (PARTITION BY event_type ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)) // {HOUR} * {HOUR} AS bound FROM ({BASE})")
def _(spark, d):
    return closers.per_source(tables.events(spark, d), "event_type", HOUR).select("pos", "event_type", "bound")


def _types(ev: DataFrame) -> list[str]:
    return sorted(r.event_type for r in ev.select("event_type").distinct().collect())


@add("closer_f3_all_sources", f"SELECT pos, CASE WHEN count(DISTINCT event_type) = (SELECT count(DISTINCT event_type) FROM events) THEN min(m) END AS bound FROM (SELECT a.pos, t.event_type, max(a.x) AS m FROM (SELECT p.pos, e.event_type, e.x FROM (SELECT pos FROM ({BASE})) p LEFT JOIN (SELECT event_type, pos AS q, max(x) OVER (PARTITION BY event_type ORDER BY pos) AS x, lead(pos, 1, 9000000000) OVER (PARTITION BY event_type ORDER BY pos) AS nxt FROM ({BASE})) e ON e.q < p.pos AND e.nxt >= p.pos) a LEFT JOIN (SELECT DISTINCT event_type FROM events) t ON t.event_type = a.event_type GROUP BY 1, 2) GROUP BY pos")
def _(spark, d):
    ev = tables.events(spark, d)
    return closers.all_sources(ev, "event_type", _types(ev)).select("pos", "bound")


@add("closer_f4_slack_time", f"SELECT pos, (max(x) OVER (ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)) - {4_608 * SEC} AS bound FROM ({DELAYED})")
def _(spark, d):
    return closers.slack_time(delayed(spark, d), 4_608 * SEC).select("pos", "bound")


def greatest_sql(base: str, most: int) -> str:
    """(pos, before, tops): the greatest ``most`` values of x before and through each arrival, in falling order."""
    return f"""(WITH RECURSIVE xs AS MATERIALIZED (SELECT list(x ORDER BY pos) AS v FROM ({base})), t AS (
        SELECT 0::BIGINT AS pos, CAST([] AS BIGINT[]) AS before, [v[1]] AS tops FROM xs
        UNION ALL SELECT pos + 1, tops, list_slice(list_reverse_sort(list_append(tops, v[pos + 2])), 1, {most}) FROM t, xs WHERE pos + 1 < len(v)) SELECT * FROM t)"""


@add("closer_f5_slack_rows", f"SELECT pos, before[21] AS bound FROM {greatest_sql(DELAYED, 21)}")
def _(spark, d):
    return closers.slack_rows(delayed(spark, d).select("pos", "x"), 20).select("pos", "bound")


@add("closer_f7_block_end", f"SELECT pos, x // {BLOCK} * {BLOCK} AS bound FROM ({BLOCKED})")
def _(spark, d):
    return closers.block_end(blocked(spark, d), BLOCK).select("pos", "bound")


@add("closer_f8_exact", f"SELECT pos, min(x) OVER (ORDER BY pos ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS bound FROM ({DELAYED})")
def _(spark, d):
    return closers.exact(delayed(spark, d)).select("pos", "bound")


@add("closer_f9_heartbeat", f"SELECT pos, max(CASE WHEN pos % 50 = 0 THEN most END) OVER (ORDER BY pos) AS bound FROM ({with_bounds(DELAYED)})")
def _(spark, d):
    return closers.heartbeat(closers.ordered(delayed(spark, d)), 50).select("pos", "bound")


@add("closer_f11_filter_passes_closers", f"SELECT count(*) FILTER (WHERE kind = 'row') AS rows, count(*) FILTER (WHERE kind = 'closer') AS closers FROM (SELECT 'row' AS kind FROM ({BASE}) WHERE c > 5000 UNION ALL SELECT 'closer' FROM ({BASE}) WHERE pos > 0 AND pos % 10 = 0)")
def _(spark, d):
    ev = closers.ordered(tables.events(spark, d))
    both = ev.select(F.lit("row").alias("kind"), "c", "pos").unionByName(closers.as_messages(ev, every=10).select("kind", "pos"), allowMissingColumns=True)
    return closers.cl_filter(both, F.col("c") > 5000).agg(F.count(F.when(F.col("kind") == "row", 1)).alias("rows"), F.count(F.when(F.col("kind") == "closer", 1)).alias("closers"))


@add("closer_f11_union", f"SELECT pos, CASE WHEN b0 IS NOT NULL AND b1 IS NOT NULL THEN least(b0, b1) END AS bound FROM (SELECT pos, max(CASE WHEN g = 0 THEN bound END) OVER (ORDER BY pos) AS b0, max(CASE WHEN g = 1 THEN bound END) OVER (ORDER BY pos) AS b1 FROM (SELECT *, max(x) OVER (PARTITION BY g ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS bound FROM (SELECT pos, x, CASE WHEN event_type = 'click' THEN 0 ELSE 1 END AS g FROM ({BASE}))))")
def _(spark, d):
    ev = tables.events(spark, d)
    clicks, others = (closers.ordered(ev.where(c)) for c in (F.col("event_type") == "click", ~F.col("event_type").eqNullSafe("click")))
    return closers.cl_union(clicks, others).select("pos", "bound")


@add("closer_f11_project", f"SELECT 'row' AS kind, event_type AS source, NULL::BIGINT AS bound, pos, c * 2 AS twice FROM ({BASE}) UNION ALL SELECT 'closer', NULL, most, pos, NULL FROM ({with_bounds(BASE)}) WHERE most IS NOT NULL AND pos % 10 = 0")
def _(spark, d):
    ev = closers.ordered(tables.events(spark, d))
    rows = ev.select(F.lit("row").alias("kind"), F.col("event_type").alias("source"), F.lit(None).cast("long").alias("bound"), "pos", "c")
    return closers.cl_project(rows.unionByName(closers.as_messages(ev, every=10), allowMissingColumns=True), twice=F.col("c") * 2)


@add("closer_w12_per_source_emission", f"""WITH b AS (SELECT pos, event_type, x, greatest(0, coalesce(max(x) OVER (PARTITION BY event_type ORDER BY pos), 0) // {HOUR}) AS closed FROM ({BASE})),
    c AS (SELECT *, coalesce(max(closed) OVER (PARTITION BY event_type ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS prev FROM b)
    SELECT event_type, unnest(generate_series(prev, closed - 1)) AS wid, pos AS emit_pos, x AS emit_at FROM c WHERE closed > prev""")
def _(spark, d):
    ev = tables.events(spark, d).withColumn("arrival", F.col("x"))
    after = scan.chunked_scan(ev, ["pos"], div(F.col("pos"), 4096), {"bound_after": ("max", "x")}, ["event_type"])
    return replay.emit_times(after, W1, ["event_type"])


@add("closer_f11_fold", f"""WITH m AS (SELECT pos, event_type, x, c FROM ({BASE})), cl AS (SELECT pos, greatest(0, most // {HOUR}) AS closed FROM ({with_bounds(BASE)}) WHERE pos % 10 = 0 AND most IS NOT NULL),
    e AS (SELECT unnest(generate_series(coalesce(prev, 0), closed - 1)) AS wid, pos AS emit_pos FROM (SELECT pos, closed, max(closed) OVER (ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS prev FROM cl))
    SELECT event_type AS source, p.wid, count(*) AS n, max(c) AS max_c, e.emit_pos FROM {pairs('SELECT * FROM m', 5 * HOUR, HOUR)} p JOIN e ON p.wid = e.wid AND p.pos < e.emit_pos GROUP BY 1, 2, 5""")
def _(spark, d):
    ev = closers.ordered(tables.events(spark, d))
    rows = ev.select(F.lit("row").alias("kind"), F.col("event_type").alias("source"), "pos", "x", "c")
    both = rows.unionByName(closers.as_messages(ev, every=10), allowMissingColumns=True)
    return closers.cl_fold(both, W1, [A.count_("n"), A.max_("c", "max_c")])


# ---------------------------------------------------------------- E, G, H

@add("scan_e1_number_rows", f"SELECT id, row_number() OVER (ORDER BY id) - 1 AS row_num FROM ({ORDERS})")
def _(spark, d):
    return scan.number_rows(tables.orders(spark, d).select("id"), ["id"], div(F.col("id"), 1024))


@add("scan_e2_rank", f"SELECT id, rank() OVER (ORDER BY x) - 1 AS rank FROM ({ORDERS})")
def _(spark, d):
    return scan.rank_rows(tables.orders(spark, d).select("id", "x"), "x", div(F.col("x"), 90)).select("id", "rank")


@add("scan_e3_rank_in_key", f"SELECT pos, row_number() OVER (PARTITION BY user_id ORDER BY pos) - 1 AS rank FROM ({BASE})", "window", "chunked")
def _(spark, d, how):
    return scan.rank_in_key(tables.events(spark, d), "user_id", ["pos"], chunk=div(F.col("pos"), 512) if how == "chunked" else None).select("pos", "rank")


@add("scan_e5_running_sum", f"SELECT pos, CAST(sum(c) OVER (PARTITION BY event_type ORDER BY pos) AS BIGINT) AS total FROM ({BASE})")
def _(spark, d):
    return scan.chunked_scan(tables.events(spark, d), ["pos"], div(F.col("pos"), 512), {"total": ("sum", "c")}, ["event_type"]).select("pos", "total")


@add("scan_e6_halo", f"SELECT pos, unnest(generate_series(x // {10 * HOUR}, (x + {5 * HOUR - 1}) // {10 * HOUR})) AS chunk FROM ({BASE})")
def _(spark, d):
    return scan.with_halo(tables.events(spark, d), "x", 5 * HOUR, 10 * HOUR).select("pos", F.col("_chunk").alias("chunk"))


def _order_sql(key: str, base: str = BASE) -> str:
    return f"SELECT sent, row_number() OVER (ORDER BY key, sent) - 1 AS pos FROM (SELECT pos AS sent, {key} AS key FROM ({base}))"


H = "((pos * 2654435761) % 4294967296)"
MODELS = {
    "g1_in_order": ("pos", lambda ev: disorder.in_order(ev)),
    "g2_bounded_time": (f"x + ({H} % 11520001) * 1000", lambda ev: disorder.delay_bounded(ev, 11_520_000)),
    "g3_bounded_places": (f"pos + {H} % 51", lambda ev: disorder.shuffle_within(ev, 50)),
    "g4_tiled": ("pos + ((((pos % 200) + (((pos // 200) * 2654435761) % 4294967296) % 10 * 200) * 2654435761) % 4294967296) % 51", lambda ev: disorder.tile_patterns(ev, 200, 50)),
    "g5_blocks": (f"(x // {BLOCK}) * 4294967296 + {H}", lambda ev: disorder.shuffle_blocks(ev, BLOCK)),
    "g6_merged_sources": (f"x + (user_id % 3) * {HOUR}", lambda ev: disorder.merge_sources(ev, F.col("user_id") % 3, HOUR)),
    "g7_other_attribute": ("c", lambda ev: disorder.arrive_by(ev, "c")),
    "g9_prioritised": ("pos - CASE WHEN event_type = 'purchase' THEN 100 ELSE 0 END", lambda ev: disorder.prioritise(ev, F.col("event_type") == "purchase", 100)),
}
for _name, (_key, _model) in MODELS.items():

    @add(f"disorder_{_name}", _order_sql(_key))
    def _(spark, d, model=_model, name=_name):
        return disorder.arrive(model(tables.events(spark, d)), chunk=1 << 32 if name in ("g2_bounded_time", "g5_blocks", "g6_merged_sources") else 512).select("sent", "pos")


@add("disorder_g8_join", f"SELECT id, min(pos) AS first_pos, max(pos) AS last_pos, max(late) AS most_late FROM (SELECT id, row_number() OVER (ORDER BY x, id, ship, q) - 1 AS pos, max(ship) OVER (ORDER BY x, id, ship, q ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) - ship AS late FROM ({ORDERS}) o JOIN ({LINES}) l USING (id)) GROUP BY id")
def _(spark, d):
    """Lines come in the order of their orders' dates; how late they are by ship date. Lines equal in all of these are alike, so their order doesn't matter."""
    joined = disorder.arrive_by_join(tables.orders(spark, d).select("id", "x"), tables.lineitem(spark, d).select("id", "ship", "q"), "id", "x")
    came = scan.chunked_scan(joined, ["key", "id", "ship", "q"], div(F.col("key"), 30), {"pos": ("count", F.lit(1), "before"), "most": ("max", "ship")})
    return came.groupBy("id").agg(F.min("pos").alias("first_pos"), F.max("pos").alias("last_pos"), F.max(F.col("most") - F.col("ship")).alias("most_late"))


@add("disorder_g0_readings", f"SELECT i AS pos, h % 100 AS seg, i * 20000000 + h % 20000000 AS x, h // 7 % 12000 + 100 AS v_cents FROM (SELECT i, (i * {disorder.MULTIPLIER}) % {disorder.MODULUS} AS h FROM range(10000) AS t(i))")
def _(spark, d):
    return disorder.generate_readings(spark, 10_000)


FLOWS = f"""SELECT user_id, min(x) AS s, max(x) AS e, count(*) AS n, CAST(sum(c) AS BIGINT) AS c FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY x, pos) AS session FROM (SELECT *, CASE WHEN x - lag(x) OVER (PARTITION BY user_id ORDER BY x, pos) <= {12 * HOUR} THEN 0 ELSE 1 END AS fresh FROM ({BASE}))) GROUP BY user_id, session"""


def flows(spark, d) -> DataFrame:
    sessions = buffered.gaps_and_islands(tables.events(spark, d), "user_id", "x", 12 * HOUR)
    return sessions.groupBy("user_id", "session").agg(F.min("x").alias("s"), F.max("x").alias("e"), F.count("*").alias("n"), F.sum("c").alias("c")).drop("session")


@add("fold_w22_flows", folded(FLOWS, 60 * HOUR, 6 * HOUR, "count(*) AS flows, CAST(sum(n) AS BIGINT) AS packets, CAST(sum(c) AS BIGINT) AS sum_c", x="s"))
def _(spark, d):
    return fold(flows(spark, d), S.sliding("60 hours", "6 hours", "s"), [A.count_("flows"), A.sum_("n", "packets"), A.sum_("c", "sum_c")])


@add("disorder_g10_split_flows", f"SELECT user_id, greatest(s, b * {24 * HOUR}) AS s, least(e, (b + 1) * {24 * HOUR} - 1) AS e, b AS block FROM (SELECT *, unnest(generate_series(s // {24 * HOUR}, e // {24 * HOUR})) AS b FROM ({FLOWS}))")
def _(spark, d):
    return disorder.split_at_blocks(flows(spark, d), "s", "e", 24 * HOUR).select("user_id", "s", "e", "block")


SHUFFLED = f"SELECT row_number() OVER (ORDER BY key, sent) - 1 AS pos, sent, x, c, x AS arrival FROM (SELECT pos AS sent, x, c, pos + ((pos * 2654435761) % 4294967296) % 51 AS key FROM ({BASE}))"


@add("baseline_h2_reorder", f"WITH g AS (SELECT a.pos, x, coalesce(x < before[31], false) AS dropped FROM ({SHUFFLED}) a JOIN {greatest_sql(SHUFFLED, 31)} t ON a.pos = t.pos) SELECT pos, dropped, CASE WHEN NOT dropped THEN count(*) FILTER (WHERE NOT dropped) OVER (ORDER BY x, pos) - 1 END AS out_pos FROM g")
def _(spark, d):
    rows = disorder.arrive(disorder.shuffle_within(tables.events(spark, d), 50), chunk=512).select("pos", "x")
    return buffered.reorder_buffer(rows, 30).select("pos", "dropped", "out_pos")


PLACES = [0, 10, 30, 100]


@add("exp2_h2_reorder_curve", f"""WITH t AS MATERIALIZED (SELECT a.pos, x, c, arrival, before, tops FROM ({DELAYED}) a JOIN {greatest_sql(DELAYED, 101)} t ON a.pos = t.pos),
    k AS (SELECT places, pos, x, c, arrival, before[places + 1] AS b, tops[places + 1] AS u FROM t, (SELECT unnest({PLACES}) AS places)),
    e AS ({folded('SELECT x, c FROM t', R9, S9, AVG_SQL + ' AS v')}), l AS (SELECT wid, max(pos) AS last_pos, max(arrival) AS last_at FROM {pairs('SELECT * FROM t', R9, S9)} GROUP BY wid),
    g AS (SELECT places, wid, {AVG_SQL} AS got FROM {pairs('SELECT * FROM k WHERE b IS NULL OR x >= b', R9, S9)} GROUP BY ALL),
    n AS (SELECT p.places, count(*) AS extents, count(*) FILTER (WHERE got IS DISTINCT FROM v) AS wrong, coalesce(CAST(sum(CASE WHEN got IS NULL THEN 1000000 ELSE CAST(round(abs(got - v) / abs(v) * 1000000) AS BIGINT) END) AS BIGINT), 0) / (count(*) * 10000.0::DOUBLE) AS error_pct FROM e CROSS JOIN (SELECT unnest({PLACES}) AS places) p LEFT JOIN g ON g.places = p.places AND g.wid = e.wid GROUP BY p.places),
    m AS (SELECT places, wid, pos AS emit_pos, arrival AS emit_at FROM (SELECT places, pos, arrival, unnest(generate_series(lo, hi - 1)) AS wid FROM (SELECT *, greatest(0, coalesce(b // {S9}, 0)) AS lo, greatest(0, coalesce(u // {S9}, 0)) AS hi FROM k) WHERE hi > lo))
    SELECT n.places, n.places + 1 AS most_rows, (SELECT count(*) FROM k WHERE k.places = n.places AND x < b) AS dropped, extents, wrong, error_pct, x.emitted, x.a_mean, x.c_mean FROM n JOIN (SELECT places, count(*) AS emitted, CAST(sum(emit_at - (wid + 1) * {S9}) AS BIGINT) / CAST(count(*) AS DOUBLE) AS a_mean, CAST(sum(emit_pos - last_pos) AS BIGINT) / CAST(count(*) AS DOUBLE) AS c_mean FROM m JOIN l USING (wid) GROUP BY places) x ON x.places = n.places""")
def _(spark, d):
    """A buffer that sorts, then an operator that needs order: an extent closes when a later row leaves the buffer. Accuracy, latency, state and rows lost by size."""
    spec, aggs, out = S.sliding(R9, S9, "x"), [A.avg_("c", "v", 100)], None
    arrivals = delayed(spark, d).select("pos", "x", "c", "arrival")
    exact = fold(arrivals, spec, aggs)
    last = tagging.tag(arrivals, spec, "rows").groupBy("wid").agg(F.max("pos").alias("last_pos"), F.max("arrival").alias("last_at"))
    for places in PLACES:
        rows = scratch(buffered.reorder_buffer(arrivals, places), "reordered")
        right = measures.accuracy(measures.compare(fold(rows.where("not dropped"), spec, aggs), exact, "v"))
        lag = measures.latency(replay.emit_sweep(rows.withColumnsRenamed({"passed_before": "bound", "passed": "upto"}), spec, [0]), last, spec)
        lost = rows.agg(F.count(F.when(F.col("dropped"), 1)).alias("dropped"))
        one = beside(beside(right, lag), lost).select(F.lit(places).alias("places"), F.lit(places + 1).alias("most_rows"), "dropped", "extents", "wrong", "error_pct", "emitted", "a_mean", "c_mean")
        out = one if out is None else out.union(one)
    return out


@add("baseline_h3_sequential", policy_sql(DELAYED, R9, S9, 0, "strict", COUNTS_SQL))
def _(spark, d):
    return buffered.sequential_fold(delayed(spark, d), S.sliding(R9, S9, "x"), COUNTS)


@add("baseline_h7_scan", f"SELECT count(*) AS n, CAST(sum(x) AS BIGINT) AS sum_x, CAST(sum(c) AS BIGINT) AS sum_c FROM ({BASE})")
def _(spark, d):
    return tables.events(spark, d).agg(F.count("*").alias("n"), F.sum("x").alias("sum_x"), F.sum("c").alias("sum_c"))


# ---------------------------------------------------------------- W14 .. W19

@add("fold_w14_order_dates", folded(ORDERS, 30, 7, COUNTS_SQL))
def _(spark, d):
    return fold(tables.orders(spark, d), S.sliding(30, 7, "x"), COUNTS)


@add("fold_w14_ship_dates", folded(LINES, 30, 7, "count(*) AS n, CAST(sum(q) AS BIGINT) AS q", x="ship"))
def _(spark, d):
    return fold(tables.lineitem(spark, d), S.sliding(30, 7, "ship"), [A.count_("n"), A.sum_("q", "q")])


@add("fold_w16_two_timestamps", f"WITH j AS (SELECT o.x, l.ship, l.q FROM ({ORDERS}) o JOIN ({LINES}) l USING (id)) SELECT 'ordered' AS clock, * FROM ({folded('SELECT * FROM j', 30, 7, 'count(*) AS n, CAST(sum(q) AS BIGINT) AS q')}) UNION ALL SELECT 'shipped', * FROM ({folded('SELECT * FROM j', 30, 7, 'count(*) AS n, CAST(sum(q) AS BIGINT) AS q', x='ship')})")
def _(spark, d):
    joined = tables.orders(spark, d).select("id", "x").join(tables.lineitem(spark, d), "id")
    aggs = [A.count_("n"), A.sum_("q", "q")]
    return fold(joined, S.sliding(30, 7, "x"), aggs).select(F.lit("ordered").alias("clock"), "*").union(fold(joined, S.sliding(30, 7, "ship"), aggs).select(F.lit("shipped").alias("clock"), "*"))


@add("fold_w17_travel_time", f"WITH w AS ({folded(f'SELECT * FROM ({BASE}) WHERE c > 0', 5 * HOUR, HOUR, EXTREMES_SQL, 'user_id')}), p AS (SELECT p_partkey, CAST(p_size AS BIGINT) * 1000000 AS len FROM part), k AS (SELECT count(*) AS k FROM part) SELECT wid, CAST(sum(len // max_c) AS BIGINT) AS least, CAST(sum(len // min_c) AS BIGINT) AS most FROM w, k, p WHERE p.p_partkey = w.user_id % k.k GROUP BY wid")
def _(spark, d):
    part = spark.read.parquet(f"{d}/part.parquet").select("p_partkey", (F.col("p_size").cast("long") * 1_000_000).alias("len"))
    bounds = fold(tables.events(spark, d).where("c > 0"), W1, EXTREMES, ["user_id"])
    keyed = bounds.withColumn("p_partkey", F.col("user_id") % part.agg(F.count("*")).scalar())
    return keyed.join(part, "p_partkey").groupBy("wid").agg(F.sum(F.expr("len div max_c")).alias("least"), F.sum(F.expr("len div min_c")).alias("most"))


@add("ids_w18_partial_extents", f"SELECT wid, greatest(0, (wid + 1) * {HOUR} - {5 * HOUR}) AS first, (wid + 1) * {HOUR} AS behind, n FROM ({folded(BASE, 5 * HOUR, HOUR, 'count(*) AS n')}) WHERE wid < 6")
def _(spark, d):
    got = fold(tables.events(spark, d), W1, [A.count_("n")]).where("wid < 6")
    return got.select("wid", ids.extent_start(W1, F.col("wid")).alias("first"), ids.extent_end(W1, F.col("wid")).alias("behind"), "n")


@add("fold_w19_median", folded(BASE, 10 * HOUR, HOUR, "quantile_cont(CAST(c AS DOUBLE), 0.5) AS median_c", "event_type"), "holistic", "rows")
def _(spark, d, how):
    return fold(tables.events(spark, d), S.sliding("10 hours", "1 hour", "x"), [A.median_("c", "median_c")], ["event_type"], how)


@add("fold_c10_median_sketch", f"SELECT event_type, wid, true AS close FROM {pairs(BASE, 10 * HOUR, HOUR)} GROUP BY ALL")
def _(spark, d):
    """Whether the sketch's median has between 45 and 55 % of the extent's values on either side, values equal to it aside."""
    ev, spec = tables.events(spark, d), S.sliding("10 hours", "1 hour", "x")
    sketch = fold(ev, spec, [A.median_("c", "median_c")], ["event_type"], "sketch")
    rows = tagging.tag(ev, spec, "rows").join(sketch, ["event_type", "wid"])
    below, upto = F.count(F.when(F.col("c") < F.col("median_c"), 1)), F.count(F.when(F.col("c") <= F.col("median_c"), 1))
    return rows.groupBy("event_type", "wid").agg(((below <= 0.55 * F.count("*")) & (upto >= 0.45 * F.count("*"))).alias("close"))


@add("fold_c13_distinct_sketch", f"SELECT event_type, wid, true AS close FROM {pairs(BASE, 50 * HOUR, 10 * HOUR)} GROUP BY ALL", "rows", "pane")
def _(spark, d, how):
    """Whether the estimated number of users is within 5 % of the exact one."""
    ev, spec = tables.events(spark, d), S.sliding("50 hours", "10 hours", "x")
    got = fold(ev, spec, [A.approx_distinct_("user_id", "users")], ["event_type"], how)
    exact = tagging.tag(ev, spec, "rows").groupBy("event_type", "wid").agg(F.countDistinct("user_id").alias("exact"))
    return got.join(exact, ["event_type", "wid"]).select("event_type", "wid", (F.abs(F.col("users") - F.col("exact")) <= F.greatest(F.col("exact") * 0.05, F.lit(1.0))).alias("close"))


@add("fold_c13_bool", folded("SELECT *, c > 5000 AS big FROM (" + BASE + ")", 10 * HOUR, HOUR, "bool_or(big) AS any_big, bool_and(big) AS all_big", "event_type"), "rows", "pane", "blocks")
def _(spark, d, how):
    ev = tables.events(spark, d).withColumn("big", F.col("c") > 5000)
    return fold(ev, S.sliding("10 hours", "1 hour", "x"), [A.bool_or_("big", "any_big"), A.bool_and_("big", "all_big")], ["event_type"], how)


def cell_state_sql(r: int, keep: str) -> str:
    marks = lambda lives: f"(SELECT CAST(max(t) AS BIGINT) FROM (SELECT sum(sum(d)) OVER (ORDER BY p) AS t FROM (SELECT born AS p, 1 AS d FROM {lives} UNION ALL SELECT ev.p, -1 FROM {lives} l ASOF JOIN ev ON l.w < ev.b) GROUP BY p))"
    return f"""WITH a AS MATERIALIZED (SELECT *, rank() OVER (ORDER BY x) - 1 AS rk FROM ({with_bounds(DELAYED)})), ev AS MATERIALIZED (SELECT most - 11520000000 AS b, min(pos) AS p FROM a WHERE most IS NOT NULL GROUP BY 1),
    kept AS (SELECT DISTINCT x AS wid FROM a WHERE {keep}), cells AS MATERIALIZED (SELECT w, min(pos) AS born FROM (SELECT x AS w, pos FROM a UNION ALL SELECT x + {r}, pos FROM a) GROUP BY w),
    held AS MATERIALIZED (SELECT x + {r - 1} AS w, pos AS born FROM a), needed AS MATERIALIZED (SELECT k.wid AS w, h.born FROM (SELECT w, born, w - {r - 1} AS x FROM held) h ASOF JOIN kept k ON h.w >= k.wid WHERE k.wid >= h.x)
    SELECT {marks('cells')} AS most_cells, {marks('held')} AS most_rows, {marks('needed')} AS most_needed"""


for _name, _keep, _spec in (("every_row", "true", S.per_row(50 * HOUR, "x")), ("every_500_arrivals", "pos % 500 = 0", S.every_n(50 * HOUR, "x", 500, "pos")), ("every_500_ranks", "rk % 500 = 0", S.every_n(50 * HOUR, "x", 500, "rank(x)"))):

    @add(f"measure_d11_state_{_name}", cell_state_sql(50 * HOUR, _keep))
    def _(spark, d, spec=_spec):
        """Cells against buffered rows: with many rows between two extents, a buffer that knows the extents to come needs less."""
        return measures.cell_profile(closers.slack_time(delayed(spark, d), 11_520_000_000), spec)


@add("cell_d8_closer", "SELECT * FROM (VALUES ('out', 10, 1), ('out', 20, 2), ('out', 40, 3), ('carry', 0, 3), ('left', 80, 4), ('left', 130, 3)) AS t(what, wid, n)")
def _(spark, d):
    """A closer emits and purges what is below it; the value of the last purged cell is carried."""
    cell = cells.CellFold(100)
    for x in (10, 40, 80, 130, 20):
        cell.row(x)
    out = [("out", w, p[0]) for w, p in cell.close(41)]
    return spark.createDataFrame([*out, ("carry", 0, cell.carry[0]), *[("left", w, n) for w, n in cell.start_cells().items()]], "what string, wid int, n int")


@add("closer_c15_late", folded(DELAYED, R9, S9, COUNTS_SQL), "every_arrival", "every_20")
def _(spark, d, how):
    """Closers that come late or seldom change when results come, not what they are."""
    bound = closers.exact(delayed(spark, d))
    return replay.fold_ranges(replay.apply(closers.heartbeat(bound, 20) if how == "every_20" else bound, S.sliding(R9, S9, "x"), "consistent"), COUNTS, [])


# ---------------------------------------------------------------- streams

@add("stream_f4_slack_policies", f"WITH z AS (SELECT greatest(0, (max(x) - {4_608 * SEC}) // {S9}) AS closed FROM ({BASE})) " + " UNION ALL ".join(f"SELECT '{p}' AS policy, wid, n, s, lo, hi FROM ({policy_sql(DELAYED, R9, S9, 4_608 * SEC, p, 'count(*) AS n, CAST(sum(c) AS BIGINT) AS s, min(c) AS lo, max(c) AS hi')}), z WHERE wid < closed" for p in POLICIES3))
def _(spark, d):
    """The punctuating operator on a stream of recorded arrivals in four batches: slack in time, each policy as a key of its own; ids the stream's end leaves open don't come out."""
    import uuid

    from .sources.written import shared_dir
    from .streaming import closing, windows

    rows = delayed(spark, d).select("pos", "x", F.col("c").alias("v"))
    path = f"{shared_dir(spark)}/extentflow-stream-{uuid.uuid4().hex}"
    windows.write_slices(rows, f"{path}/in", -(-(rows.agg(F.max("pos")).first()[0] + 1) // 4))
    stream = windows.read_slices(spark, f"{path}/in", rows.schema).withColumn("key", F.explode(F.array(*map(F.lit, POLICIES3))))
    spec = S.sliding(R9, S9, "x")
    out = windows.run_to_table(closing.closing(stream, closing.ClosingProcessor(spec, "slack", 4_608 * SEC, None)), f"closing_{uuid.uuid4().hex}", f"{path}/check")
    return out.where("kind = 'extent'").select(F.col("key").alias("policy"), "wid", "n", "s", "lo", "hi")


# ---------------------------------------------------------------- around the windows

@add("around_rollup", f"SELECT event_type, wid, count(*) AS n, grouping(event_type, wid) AS level FROM {pairs(BASE, 5 * HOUR, 5 * HOUR)} GROUP BY ROLLUP (event_type, wid)")
def _(spark, d):
    return tagging.tag(tables.events(spark, d), S.tumbling(5 * HOUR, "x"), "rows").rollup("event_type", "wid").agg(F.count("*").alias("n"), F.grouping_id().alias("level"))


@add("around_top_segments", f"SELECT wid, user_id, n FROM (SELECT *, row_number() OVER (PARTITION BY wid ORDER BY n DESC, user_id) AS rn FROM ({folded(BASE, 50 * HOUR, 10 * HOUR, 'count(*) AS n', 'user_id')})) WHERE rn <= 3")
def _(spark, d):
    from pyspark.sql import Window

    got = fold(tables.events(spark, d), S.sliding("50 hours", "10 hours", "x"), [A.count_("n")], ["user_id"])
    return got.withColumn("rn", F.row_number().over(Window.partitionBy("wid").orderBy(F.desc("n"), "user_id"))).where("rn <= 3").drop("rn")


@add("around_cube", f"SELECT event_type, wid, count(*) AS n, grouping(event_type, wid) AS level FROM {pairs(BASE, 5 * HOUR, 5 * HOUR)} GROUP BY CUBE (event_type, wid)")
def _(spark, d):
    return tagging.tag(tables.events(spark, d), S.tumbling(5 * HOUR, "x"), "rows").cube("event_type", "wid").agg(F.count("*").alias("n"), F.grouping_id().alias("level"))


@add("around_grouping_sets", f"SELECT event_type, wid, count(*) AS n FROM {pairs(BASE, 5 * HOUR, 5 * HOUR)} GROUP BY GROUPING SETS ((event_type), (wid))")
def _(spark, d):
    rows = tagging.tag(tables.events(spark, d), S.tumbling(5 * HOUR, "x"), "rows")
    return rows.groupingSets([[F.col("event_type")], [F.col("wid")]], "event_type", "wid").agg(F.count("*").alias("n"))


@add("around_session_window", f"SELECT user_id, min(x) AS s, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY x, pos) AS session FROM (SELECT *, CASE WHEN x - lag(x) OVER (PARTITION BY user_id ORDER BY x, pos) <= {12 * HOUR} THEN 0 ELSE 1 END AS fresh FROM ({BASE}))) GROUP BY user_id, session")
def _(spark, d):
    """The engine's own sessions, half-open: a gap of up to 12 h and one microsecond does not end one."""
    ev = tables.events(spark, d).withColumn("ts", F.timestamp_micros("x"))
    got = ev.groupBy("user_id", F.session_window("ts", f"{12 * HOUR + 1} microseconds").alias("w")).agg(F.count("*").alias("n"))
    return got.select("user_id", F.unix_micros("w.start").alias("s"), "n")


@add("around_json_props", f"SELECT k, count(*) AS n, CAST(sum(c) AS BIGINT) AS sum_c FROM (SELECT CAST(json_extract(props, '$.k') AS BIGINT) AS k, CAST(round(value * 100) AS BIGINT) AS c FROM events) GROUP BY k")
def _(spark, d):
    rows = spark.read.parquet(f"{d}/events.parquet").select(F.from_json("props", "k long")["k"].alias("k"), F.round(F.col("value") * 100).cast("long").alias("c"))
    return rows.groupBy("k").agg(F.count("*").alias("n"), F.sum("c").alias("sum_c"))


@add("around_pivot", f"SELECT wid, count(*) FILTER (WHERE event_type = 'click') AS click, count(*) FILTER (WHERE event_type = 'view') AS view FROM {pairs(BASE, 5 * HOUR, 5 * HOUR)} GROUP BY wid")
def _(spark, d):
    tagged = tagging.tag(tables.events(spark, d), S.tumbling(5 * HOUR, "x"), "rows")
    return tagged.groupBy("wid").pivot("event_type", ["click", "view"]).agg(F.count(F.lit(1))).na.fill(0, ["click", "view"])


@add("around_as_of", f"SELECT o.pos, w.n FROM ({BASE}) o ASOF LEFT JOIN (SELECT (wid + 1) * {HOUR} AS x, n FROM ({folded(BASE, 5 * HOUR, HOUR, 'count(*) AS n')})) w ON o.x >= w.x")
def _(spark, d):
    ev = tables.events(spark, d)
    emitted = fold(ev, W1, [A.count_("n")]).select(ids.extent_end(W1, F.col("wid")).alias("x"), "n")
    return buffered.as_of(ev.select("pos", "x"), emitted, "x", "n").select("pos", "n")


@add("around_sessions", f"SELECT user_id, s, e, n FROM ({FLOWS})")
def _(spark, d):
    return flows(spark, d).select("user_id", "s", "e", "n")


@add("around_sql_functions", f"SELECT pos, x // {HOUR} AS lo, (x + {5 * HOUR}) // {HOUR} - 1 AS hi, {HOUR} * (x // {HOUR} + 1) AS first_end FROM ({BASE})")
def _(spark, d):
    from .functions.sql import register

    register(spark)
    tables.events(spark, d).createOrReplaceTempView("extentflow_events")
    return spark.sql(f"SELECT pos, wid_lo(x, {HOUR}) AS lo, wid_hi(x, {5 * HOUR}, {HOUR}) AS hi, extent_end(wid_lo(x, {HOUR}), {HOUR}) AS first_end FROM extentflow_events")
