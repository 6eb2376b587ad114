"""Worked examples, inverse mappings and agreement of strategies on small inputs."""

import random

import pytest
from pyspark.sql import functions as F

from extentflow import dialect
from extentflow import spec as S
from extentflow.functions import ids
from extentflow.operators import aggregates as A
from extentflow.operators import buffered, cells, closers, disorder, measures, replay, scan, semantics, tagging
from extentflow.operators.fold import fold
from extentflow.plans import planner


def frame(spark, rows, schema="pos long, x long, v long, k string"):
    return spark.createDataFrame(rows, schema)


def test_running_example_ids(spark):
    spec = S.sliding(300, 60, "x")
    got = tagging.tag(frame(spark, [(0, 610, 1, "a")]), spec).select("wid.*").first()
    assert (got.lo, got.hi) == (10, 14)
    ends = spark.range(12, numPartitions=1).select("id", ids.extent_start(spec, F.col("id")).alias("s"), ids.extent_end(spec, F.col("id")).alias("e")).collect()
    assert [(r.s, r.e) for r in ends][:5] == [(0, 60), (0, 120), (0, 180), (0, 240), (0, 300)]
    assert (ends[10].s, ends[10].e, ends[11].s, ends[11].e) == (360, 660, 420, 720)
    closed = tagging.tag_closers(spark.createDataFrame([(660,)], "bound long"), spec).first().wid_bound
    assert closed == 11  # ids up to 10


def test_gap_windows_have_no_ids(spark):
    spec = S.sliding(10, 100, "x")
    got = tagging.tag(frame(spark, [(0, 50, 1, "a"), (1, 95, 1, "a")]), spec, "rows").select("pos", "wid").collect()
    assert [tuple(r) for r in got] == [(1, 0)]


def test_cells_trace_and_closer():
    (_, _, _, four, five) = cells.cell_trace([10, 40, 80, 130, 20], 100)
    assert four == ({10: 1, 40: 2, 80: 3, 130: 3}, {110: 2, 140: 2, 180: 1, 230: 0})
    assert five == ({10: 1, 20: 2, 40: 3, 80: 4, 130: 3}, {110: 3, 120: 2, 140: 2, 180: 1, 230: 0})
    fold_ = cells.CellFold(100)
    for s in (10, 40, 80, 130, 20):
        fold_.row(s)
    assert [(w, p[0]) for w, p in fold_.close(41)] == [(10, 1), (20, 2), (40, 3)]
    assert fold_.carry[0] == 3 and list(fold_.start_cells()) == [80, 130]


def test_cells_left_open_and_carry():
    f = cells.CellFold(100)
    f.row(10)
    f.row(110)
    assert [(w, p[0]) for w, p in f.close(None)] == [(10, 1), (110, 1)]
    f = cells.CellFold(100)
    f.row(10)
    assert f.close(15) and f.row(20)
    assert [(w, p[0]) for w, p in f.close(None)] == [(20, 2)]
    assert not f.row(5) or f.bound is None
    f = cells.CellFold(100)
    for s in (10, 10, 20):
        f.row(s)
    assert [(w, p[0]) for w, p in f.close(None)] == [(10, 2), (20, 3)]


@pytest.mark.parametrize("seed", range(30))
def test_cells_against_definition(seed):
    rng = random.Random(seed)
    r, n = rng.randrange(1, 12), rng.randrange(1, 30)
    rows = [(rng.randrange(25), rng.randrange(9)) for _ in range(n)]
    f, out, done = cells.CellFold(r), [], []
    pending = rows[:]
    while pending:
        s, v = pending.pop(0)
        f.row(s, v)
        done.append((s, v))
        if rng.random() < 0.3:
            out += f.close(min([q for q, _ in pending], default=99))
    out += f.close(None)
    want = {}
    for w in {s for s, _ in rows}:
        inside = [v for s, v in rows if w - r < s <= w]
        want[w] = (len(inside), sum(inside), min(inside), max(inside))
    assert dict(out) == want


@pytest.mark.parametrize(("policy", "bound", "lo"), [("strict", 130, None), ("consistent", 130, None), ("generous", 130, 2), ("strict", 119, None), ("consistent", 119, 1), ("generous", 119, 1)])
def test_policies(spark, policy, bound, lo):
    spec = S.sliding(120, 60, "x")
    rows = frame(spark, [(0, 115, 1, "a")]).withColumn("bound", F.lit(bound).cast("long"))
    got = replay.apply(rows, spec, policy).select("lo", "hi").collect()
    assert [tuple(r) for r in got] == ([] if lo is None else [(lo, 2)])


@pytest.mark.parametrize(("r", "s", "m"), [(7, 3, 0), (3, 7, 0), (10, 5, 2), (1, 1, 0), (12, 5, 1)])
def test_inverse_on_a_grid(spark, r, s, m):
    rng = random.Random(r * 100 + s)
    rows = frame(spark, [(i, m + rng.randrange(60), 1, "a") for i in range(40)])
    assert semantics.check_inverse(rows, S.sliding(r, s, "x", origin=m), "pos").count() == 0


@pytest.mark.parametrize("rows", [[], [(0, 5, None, None)], [(0, None, 1, "a"), (1, 3, 2, None)], [(i, 7, i, "a") for i in range(5)]])
def test_strategies_agree_on_edge_cases(spark, rows):
    df = frame(spark, rows)
    for spec in (S.sliding(12, 3, "x"), S.sliding(5, 5, "x"), S.sliding(2, 5, "x"), S.sliding(7, 2, "x")):
        extremes = [A.max_("v", "hi"), A.min_("v", "lo")]
        counts = [A.count_("n"), A.sum_("v", "s")]
        want = {tuple(r) for r in fold(df, spec, extremes, ["k"], "rows").where("hi is not null").collect()}
        for how in ("pane", "blocks", "range"):
            assert {tuple(r) for r in fold(df, spec, extremes, ["k"], how).where("hi is not null").collect()} == want, (how, spec)
        want = {(r.k, r.wid, r.n, r.s or 0) for r in fold(df, spec, counts, ["k"], "rows").collect()}
        for how in ("pane", "delta", "range"):
            assert {(r.k, r.wid, r.n, r.s or 0) for r in fold(df, spec, counts, ["k"], how).collect()} == want, (how, spec)


def test_arrival_order_does_not_matter(spark, sf):
    from extentflow.sources import tables

    ev, spec = tables.events(spark, sf), S.sliding(18_000_000_000, 3_600_000_000, "x")
    exact = fold(ev, spec, [A.max_("c", "m")], ["event_type"])
    for model in (disorder.delay_bounded(ev, 11_520_000), disorder.shuffle_within(ev, 50), disorder.shuffle_blocks(ev, 58_800_000_000)):
        assert fold(disorder.arrive(model), spec, [A.max_("c", "m")], ["event_type"]).exceptAll(exact).count() == 0


def test_policies_are_nested_and_slack_heals(spark, sf):
    from extentflow import workloads as W

    got = {(r.slack // W.SEC, r.policy): r for r in W.QUERIES["exp2_w9_accuracy"](spark, sf).collect()}
    for slack in {s for s, _ in got}:
        wrong = [got[slack, p].wrong for p in ("generous", "consistent", "strict")]
        assert wrong == sorted(wrong)
    assert all(got[11_520, p].wrong == 0 for p in ("generous", "consistent", "strict"))
    assert got[0, "consistent"].error_pct > got[0, "generous"].error_pct > 0


def test_thinned_closers_change_nothing_but_time(spark, sf):
    from extentflow import workloads as W

    rows, spec = W.delayed(spark, sf), S.sliding(W.R9, W.S9, "x")
    full = replay.fold_ranges(replay.apply(closers.exact(rows), spec, "consistent"), [A.count_("n")], [])
    thin = replay.fold_ranges(replay.apply(closers.heartbeat(closers.exact(rows), 20), spec, "consistent"), [A.count_("n")], [])
    assert full.exceptAll(thin).count() == 0 and thin.exceptAll(full).count() == 0


def test_external_closers_beat_every_error_free_slack(spark, sf):
    from extentflow import workloads as W

    lag = {n: W.QUERIES[f"measure_m5_w9_latency_{n}"](spark, sf).first().a_mean for n in ("external", "slack11520", "slack57600")}
    assert lag["external"] < lag["slack11520"] < lag["slack57600"]


def test_chunked_scan_against_global_window(spark):
    from pyspark.sql import Window

    rng = random.Random(3)
    df = frame(spark, [(i, rng.randrange(50), rng.randrange(100), rng.choice("ab")) for i in range(200)])
    got = scan.chunked_scan(df, ["pos"], ids.div(F.col("pos"), 7), {"t": ("sum", "v"), "m": ("max", "x")}, ["k"], reverse=True)
    w = Window.partitionBy("k").orderBy(F.col("pos").desc()).rowsBetween(Window.unboundedPreceding, 0)
    want = df.select("*", F.sum("v").over(w).alias("t"), F.max("x").over(w).alias("m"))
    assert got.exceptAll(want).count() == 0 and want.exceptAll(got).count() == 0


def test_reorder_buffer_drops_only_what_is_too_late(spark):
    df = frame(spark, [(i, x, 0, "a") for i, x in enumerate([5, 3, 9, 8, 1, 10])])
    got = {r.x: r.dropped for r in buffered.reorder_buffer(df, 2).collect()}
    assert got == {5: False, 3: False, 9: False, 8: False, 1: True, 10: False}


def test_dialect(spark):
    df = frame(spark, [(i, i * 10, i, "ab"[i % 2]) for i in range(30)])
    got = dialect.run_text("SELECT k, count(*) AS n FROM t [RANGE 100 rows SLIDE 10 rows WATTR pos] GROUP BY k", {"t": df})
    assert got.exceptAll(fold(df, S.sliding(100, 10, "pos"), [A.count_("n")], ["k"])).count() == 0
    parsed = dialect.parse_clause("RANGE 300 seconds RATTR ts SLIDE 5 rows SATTR rank(ts)")
    assert (parsed.kind, parsed.slide, S.classify(parsed)) == (S.EVERY_RANKS, 5, S.ContextClass.FORWARD_UNBOUNDED)
    assert dialect.parse_clause("RANGE 1000 rows SLIDE 10 rows WATTR row_num PATTR seg").kind == S.PARTITIONED
    assert dialect.parse_clause("RANGE 300 seconds RATTR ts SLIDE 1 row SATTR row_num").kind == S.PER_ROW
    with pytest.raises(ValueError):
        dialect.run_text("SELECT 1", {"t": df})


def test_validation(spark):
    from pyspark.sql import types as T

    schema = T.StructType([T.StructField("d", T.DoubleType()), T.StructField("x", T.LongType())])
    for bad in (S.sliding(0, 1, "x"), S.sliding(5, 0, "x"), S.sliding(5, 1, "d"), S.sliding(5, 1, "missing")):
        with pytest.raises(ValueError):
            S.validate(bad, schema)
    with pytest.raises(ValueError):
        S.every_n(5, "x", 2, "rank(y)")


def test_plans(spark, sf):
    from extentflow.sources import tables

    ev = tables.events(spark, sf)
    spec = S.sliding(4000, 1, "pos")
    for aggs, how in (([A.count_("n")], "delta"), ([A.max_("c", "m")], "blocks")):
        assert planner.choose(spec, aggs) == how
        df = fold(ev, spec, aggs)
        text = planner.physical(df)
        assert "CartesianProduct" not in text and "BroadcastNestedLoop" not in text and "Python" not in text and "Arrow" not in text
    assert "props" not in planner.physical(fold(ev, S.tumbling(10, "pos"), [A.count_("n")]))
    pushed = planner.physical(semantics.members_of(spark.read.parquet(f"{sf}/events.parquet"), S.sliding(100, 10, "event_id"), 12))
    assert "PushedFilters: [IsNotNull(event_id), GreaterThanOrEqual(event_id,30), LessThan(event_id,130)]" in pushed


def test_measures_count_missing_as_wrong(spark):
    exact = spark.createDataFrame([(0, 10), (1, 20), (2, 0)], "wid long, n long")
    got = spark.createDataFrame([(0, 10), (2, 1)], "wid long, n long")
    r = measures.accuracy(measures.compare(got, exact, "n")).first()
    assert (r.extents, r.missing, r.wrong, r.zero_exact) == (3, 1, 2, 1)
    assert r.error_pct == 50.0


def heap_bounds(values, n):
    best, out = [], []
    for v in values:
        out.append(best[n] if len(best) > n else None)
        best = sorted([*best, v], reverse=True)[: n + 1]
    return out


def test_slack_rows_in_many_chunks(spark, monkeypatch):
    rng = random.Random(3)
    xs = [i + rng.randrange(40) for i in range(900)]
    df = spark.createDataFrame(list(enumerate(xs)), "pos long, x long")
    monkeypatch.setattr(closers, "CHUNK", 8)  # three levels of groups
    got = {r.pos: r.bound for r in closers.slack_rows(df, 20, size=7).collect()}
    assert [got[i] for i in range(900)] == heap_bounds(xs, 20)


def test_slack_rows_query_covers_every_arrival(spark):
    from extentflow import workloads

    d = "/root/testdata/sf0.01"
    rows = sorted((r.pos, r.x) for r in workloads.delayed(spark, d).select("pos", "x").collect())
    got = {r.pos: r.bound for r in workloads.QUERIES["closer_f5_slack_rows"](spark, d).collect()}
    assert len(rows) > 2000 and [got[p] for p, _ in rows] == heap_bounds([x for _, x in rows], 20)


@pytest.mark.parametrize("places", [0, 1, 5, 40])
def test_reorder_buffer_against_the_heap(spark, places):
    rng = random.Random(places)
    df = spark.createDataFrame([(i, i // 2 + rng.randrange(30)) for i in range(400)], "pos long, x long")
    want = sorted(map(tuple, buffered.reorder_heap(df, places).select("pos", "out_pos", "dropped").collect()))
    got = sorted(map(tuple, buffered.reorder_buffer(df, places, size=37).select("pos", "out_pos", "dropped").collect()))
    assert got == want and (places > 30 or any(r[2] for r in got))


def test_one_scan_gives_all_frames_and_directions(spark, monkeypatch):
    from pyspark.sql import Window

    monkeypatch.setattr(scan, "FAN", 3)  # many groups of chunks
    rng = random.Random(4)
    df = frame(spark, [(i, rng.randrange(60), rng.randrange(100) if i % 9 else None, rng.choice(["a", "b", None])) for i in range(300)])
    outs = {"a": ("sum", "v"), "b": ("max", "v", "before"), "c": ("min", "pos", "before", True), "d": ("count", "v", "through", True)}
    got = scan.chunked_scan(df, ["pos"], ids.div(F.col("pos"), 5), outs, ["k"])
    up, down = Window.partitionBy("k").orderBy("pos"), Window.partitionBy("k").orderBy(F.desc("pos"))
    all_, before = (Window.unboundedPreceding, 0), (Window.unboundedPreceding, -1)
    want = df.select("*", F.coalesce(F.sum("v").over(up.rowsBetween(*all_)), F.lit(0)), F.max("v").over(up.rowsBetween(*before)), F.min("pos").over(down.rowsBetween(*before)), F.count("v").over(down.rowsBetween(*all_)))
    assert got.exceptAll(want).count() == 0 and want.exceptAll(got).count() == 0
    ranks = scan.rank_rows(df, "x", ids.div(F.col("x"), 4)).select("pos", "rank")
    exact = df.select("pos", (F.rank().over(Window.orderBy("x")) - 1).cast("long"))
    assert ranks.exceptAll(exact).count() == 0 and ranks.count() == 300


def test_scans_read_little_and_order_only_totals_of_totals(spark, sf):
    from extentflow import workloads as W

    for name, reads in (("exp2_w9_accuracy", 0), ("exp2_w9_curve", 0), ("exp3_w10_curve_flush", 0), ("scan_e5_running_sum", 2), ("closer_f8_exact", 0), ("cell_w3_counts_delta", 2), ("closer_f11_fold", 6)):
        df = W.QUERIES[name](spark, sf)
        assert planner.faults(df) == [], name
        df.collect()
        ran = planner.physical(df).split("== Initial Plan ==")[0]  # equal exchanges run once
        assert ran.count("events.parquet") <= reads, (name, ran.count("events.parquet"))
    bad = spark.range(10).selectExpr("sum(id) OVER (ORDER BY id) AS s")
    assert planner.faults(bad) == ["single-partition window"]


def test_standard_deviation_of_many_large_values(spark):
    """Sums whose products leave the range of longs (sums of squares themselves must stay inside it)."""
    df = spark.range(1_000_000).selectExpr("id AS pos", "id % 10 AS x", "5000 + id % 2 AS v", "'a' AS k")
    got = fold(df, S.tumbling(10, "x"), [A.stddev_("v", "dev")]).collect()
    assert len(got) == 1 and got[0].dev == 0.5


@pytest.mark.parametrize("seed", range(20))
def test_ranged_extremes(seed):
    import numpy as np
    from extentflow.operators.fold import covered, ranged_extreme, ranged_sum

    rng = np.random.default_rng(seed)
    first = rng.integers(0, 40, 25)
    behind = first + rng.integers(1, 2 if seed == 0 else 30, 25)
    v, size = rng.integers(-99, 99, 25), int(behind.max())
    inside = [[int(v[i]) for i in range(25) if first[i] <= w < behind[i]] for w in range(size)]
    assert covered(first, behind).tolist() == [len(m) for m in inside] and ranged_sum(first, behind, v, size).tolist() == [sum(m) for m in inside]
    for kind, fn in (("min", min), ("max", max)):
        got = ranged_extreme(first, behind, v, size, kind)
        assert all(got[w] == fn(m) for w, m in enumerate(inside) if m)


def test_curves_reproduce_what_is_reported(spark):
    """Error falls and lag rises with slack, closers from outside have no error at the least lag of all without error."""
    from extentflow import workloads as W

    for name, healed in (("exp2_w9_curve", 11_520), ("exp3_w10_curve_flush", 58_800)):
        rows = W.QUERIES[name](spark, "/root/testdata/sf0.01").collect()
        by = {p: sorted((r for r in rows if r.closing == "slack" and r.policy == p), key=lambda r: r.slack) for p in W.POLICIES3}
        for p, line in by.items():
            assert [r.wrong for r in line] == sorted((r.wrong for r in line), reverse=True) and [r.a_mean for r in line] == sorted(r.a_mean for r in line), (name, p)
            assert all(r.wrong == 0 for r in line if r.slack >= healed * W.SEC)
        for g, c, s in zip(by["generous"], by["consistent"], by["strict"], strict=True):
            assert g.wrong <= c.wrong <= s.wrong
        outside = [r for r in rows if r.closing != "slack"]
        free = min(r.a_mean for line in by.values() for r in line if r.wrong == 0)
        assert outside and all(r.wrong == 0 and r.a_mean <= free for r in outside)


def test_all_sources_waits_for_every_type(spark):
    from extentflow import workloads

    ev = spark.createDataFrame([(i, 10 * i, f"s{i % 70:02d}") for i in range(75)], "pos long, x long, event_type string")
    types = workloads._types(ev)
    assert len(types) == 70
    got = {r.pos: r.bound for r in closers.all_sources(ev, "event_type", types).collect()}
    assert [got[i] for i in (0, 69, 70, 71, 74)] == [None, None, 0, 10, 40]


@pytest.mark.parametrize("seed", range(6))
def test_all_cells_against_cells_row_by_row(seed):
    import numpy as np

    rng = random.Random(seed)
    r = rng.randrange(1, 12)
    rows = [(rng.randrange(40), rng.choice([None, rng.randrange(-9, 9)])) for _ in range(30)]
    f = cells.CellFold(r)
    for s, v in rows:
        f.row(s, v)
    at, n, values, total, least, most = cells.all_cells(np.array([s for s, _ in rows]), np.array([v is not None for _, v in rows]), np.array([v or 0 for _, v in rows]), r)
    got = {int(w): (int(a), int(b), int(c) if k else None, int(d) if k else None) for w, a, k, b, c, d in zip(at, n, values, total, least, most, strict=True)}
    assert got == {w: f.value[w] for w in f.at}


def test_cells_of_a_crowded_extent(spark):
    """30,000 rows in each other's extents: no row may touch every cell. Extents without a value have no sum, as in SQL."""
    import time

    began = time.time()
    dense = spark.range(30_000).selectExpr("id AS pos", "id AS x", "id % 1000 AS v")
    got = cells.cell_fold(dense, S.per_row(100_000, "x"), "v").selectExpr("count(*)", "sum(n)", "sum(s)", "max(lo)", "sum(hi)").first()
    assert tuple(got) == (30_000, 30_000 * 30_001 // 2, sum((30_000 - i) * (i % 1000) for i in range(30_000)), 0, sum(min(i, 999) for i in range(30_000)))
    assert time.time() - began < 60
    none = cells.cell_fold(frame(spark, [(0, 5, None, "a"), (1, 25, 3, "a")]), S.per_row(10, "x"), "v")
    assert sorted(map(tuple, none.collect())) == [(5, 1, None, None, None), (25, 1, 3, 3, 3)]


def test_cells_of_every_few_arrivals_of_a_crowded_extent(spark):
    """Every third arrival defines an extent; a place is kept if any of its rows does, and a row without a number never does."""
    rows = [(p if p % 11 else None, p * 7919 % 20_011, 1, "a") for p in range(20_000)] + [(30_000, 4, 1, "a")]
    got = {r.wid: r.n for r in cells.cell_fold(frame(spark, rows), S.every_n(50_000, "x", 3, "pos"), "v").collect()}
    places = sorted(x for _, x, _, _ in rows)
    rank = {x: i + 1 for i, x in enumerate(places)}
    assert got == {x: rank[x] for p, x, _, _ in rows if p is not None and p % 3 == 0}


def test_cells_without_a_value_carry_none(spark, sf, monkeypatch):
    """Counts of cells need places and arrival numbers: nothing else is written with the arrivals, and no extremes are looked for."""
    from extentflow import workloads

    rows = [(p if p % 11 else None, p * 7919 % 2_011, None if p % 3 else 1, "ab"[p % 2]) for p in range(3_000)]
    for spec, key in ((S.every_n(500, "x", 3, "pos"), None), (S.every_n(500, "x", 3, "rank(x)"), "k")):
        full = cells.cell_fold(frame(spark, rows), spec, "v", key)
        counts = cells.cell_fold(frame(spark, rows), spec, None, key)
        assert counts.columns == [*([key] if key else []), "wid", "n"] and sorted(map(tuple, counts.collect())) == sorted(map(tuple, full.select(*counts.columns).collect()))
    written = []
    monkeypatch.setattr(workloads, "scratch", lambda df, name, put=workloads.scratch: written.append(df.columns) or put(df, name))
    got = workloads.QUERIES["cell_w5_every_5_arrivals_cells"](spark, sf)
    assert written == [["pos", "x"]] and sorted(map(tuple, got.collect())) == sorted(map(tuple, workloads.QUERIES["cell_w5_every_5_arrivals_delta"](spark, sf).collect()))


def by_definition(rows, r):
    """(k, wid) -> (n, sum, least, greatest) over the rows (x, v, k) with wid - r < x <= wid."""
    out = {}
    for x, _, k in rows:
        inside = [v for y, v, own in rows if own == k and x - r < y <= x]
        known = [v for v in inside if v is not None]
        out[k, x] = (len(inside), sum(known) if known else None, min(known, default=None), max(known, default=None))
    return out


ALL = [A.count_("n"), A.sum_("v", "s"), A.min_("v", "lo"), A.max_("v", "hi")]


def against_definition(spark, how, r):
    rng = random.Random(r)
    rows = [(rng.randrange(-30, 60), rng.choice([None, rng.randrange(-9, 9)]), rng.choice(["a", "b", None])) for _ in range(150)]
    got = cells.edge_fold(frame(spark, [(i, *row) for i, row in enumerate(rows)]), S.per_row(r, "x", "k"), ALL, how).collect()
    assert {(g.k, g.wid): tuple(g)[2:] for g in got} == by_definition(rows, r) and len(got) == len({(x, k) for x, _, k in rows})


def crowded(spark, how, aggs):
    """80,000 rows in each other's extents, in at most a minute: frames that are gathered anew for each row take 3.2 billion steps."""
    import time

    began = time.time()
    got = cells.edge_fold(spark.range(80_000).selectExpr("id AS pos", "id AS x", "id % 1000 AS v"), S.per_row(100_000, "x"), aggs, how)
    got = got.selectExpr("count(*)", *[f"sum({a.name})" for a in aggs]).first()
    assert time.time() - began < 60
    return tuple(got)


@pytest.mark.parametrize("r", [1, 2, 7, 40, 500])
def test_window_clause_against_definition(spark, r):
    against_definition(spark, "window", r)


def test_window_clause_counts_of_a_crowded_extent(spark):
    assert crowded(spark, "window", ALL[:2]) == (80_000, 80_000 * 80_001 // 2, sum((80_000 - i) * (i % 1000) for i in range(80_000)))


def test_window_clause_extremes_of_a_crowded_extent(spark):
    assert crowded(spark, "window", ALL[2:]) == (80_000, 0, sum(min(i, 999) for i in range(80_000)))


def shuffled_once_by_chunk(spark, how, exchanges):
    """Rows are shuffled in chunks with a halo, and copied into the next block behind the last shuffle, not before it; extents are whole where chunks meet."""
    rng = random.Random(5)
    rows = [(rng.randrange(-30, 60), rng.choice([None, rng.randrange(-9, 9)]), rng.choice(["a", "b", None])) for _ in range(150)]
    df, spec = frame(spark, [(i, *row) for i, row in enumerate(rows)]), S.per_row(7, "x", "k")
    for chunk_size in (1, 7, 20, 1000):
        got = cells.edge_fold(df, spec, ALL, how, chunk_size).collect()
        assert {(g.k, g.wid): tuple(g)[2:] for g in got} == by_definition(rows, 7) and len(got) == len({(x, k) for x, _, k in rows})
    plan = cells.edge_fold(df, spec, ALL, how)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") == exchanges and plan.index("Generate inline") < plan.index("Exchange")


def test_window_clause_is_shuffled_once(spark):
    shuffled_once_by_chunk(spark, "window", 1)


@pytest.mark.parametrize("r", [1, 2, 7, 40, 500])
def test_frames_against_definition(spark, r):
    against_definition(spark, "frame", r)


def test_frame_counts_of_a_crowded_extent(spark):
    assert crowded(spark, "frame", ALL[:2]) == (80_000, 80_000 * 80_001 // 2, sum((80_000 - i) * (i % 1000) for i in range(80_000)))


def test_frame_extremes_of_a_crowded_extent(spark):
    assert crowded(spark, "frame", ALL[2:]) == (80_000, 0, sum(min(i, 999) for i in range(80_000)))


def test_frames_are_shuffled_by_chunk(spark):
    shuffled_once_by_chunk(spark, "frame", 2)


def test_membership_by_row_writes_ids_in_order(spark):
    """Where extents end at rows, a row's ids come in order inside a bucket of R, each once however many peers define it: unordered, the same pairs take more disk."""
    rng = random.Random(3)
    rows = [(i, rng.randrange(-100, 400), 1, "a") for i in range(400)]
    was = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        got = [tuple(r) for r in semantics.membership_by_row(frame(spark, rows), S.per_row(50, "x"), "pos").collect()]
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", was)
    ends = {x for _, x, _, _ in rows}
    assert sorted(got) == sorted((p, w) for p, x, _, _ in rows for w in ends if x <= w < x + 50)
    met = {}
    for p, w in got:
        met.setdefault((p, w // 50), []).append(w)
    assert all(ws == sorted(ws) for ws in met.values())
