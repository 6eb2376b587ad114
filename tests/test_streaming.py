"""Streams against the batch fold on closed ids; per-key closers; restarts."""

import pytest
from pyspark.sql import functions as F

from extentflow import spec as S
from extentflow.operators import aggregates as A
from extentflow.operators import cells, closers, disorder, measures, replay
from extentflow.operators.fold import fold
from extentflow.sources import tables
from extentflow.streaming import closing, state, windows

HOUR = 3_600_000_000
SPEC = S.sliding(10 * HOUR, HOUR, "x")


@pytest.fixture(scope="module")
def slices(spark, sf, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("slices") / "events")
    windows.write_slices(tables.events(spark, sf), path, 250)
    return path


def test_watermark_fold_equals_batch_on_closed_ids(spark, sf, slices, tmp_path):
    ev = tables.events(spark, sf)
    stream = windows.read_slices(spark, slices, ev.schema)
    aggs = [A.count_("n"), A.max_("c", "m")]
    got = windows.run_to_table(windows.fold_stream(stream, SPEC, aggs, [], HOUR), "sliding_out", str(tmp_path))
    exact = fold(ev, SPEC, aggs)
    assert got.count() > 650
    assert got.exceptAll(exact).count() == 0


def test_row_count_windows_by_pseudo_time(spark, sf, slices, tmp_path):
    ev = tables.events(spark, sf)
    spec = S.sliding(100, 10, "pos")
    stream = windows.read_slices(spark, slices, ev.schema)
    got = windows.run_to_table(windows.fold_stream(stream, spec, [A.count_("n")], [], 0, "rows"), "rows_out", str(tmp_path))
    assert got.count() > 80
    assert got.exceptAll(fold(ev, spec, [A.count_("n")])).count() == 0


def _messages(spark, sf, path, per_slice):
    ev = tables.events(spark, sf)
    rows = ev.select(F.col("event_type").alias("key"), "pos", "x", F.col("c").alias("v"))
    closers = rows.where("pos % 100 = 99").select(F.col("key"), (F.col("pos") + 1).alias("pos"), (F.col("x") + 1).alias("bound"))
    both = state.messages(rows, closers)
    windows.write_slices(both, path, per_slice)
    return rows, both.schema


@pytest.mark.parametrize("kind", ["closer", "buffer"])
def test_keyed_closers_release_only_their_group(spark, sf, tmp_path, kind):
    rows, schema = _messages(spark, sf, str(tmp_path / "in"), 700)
    processor = state.KeyedCloserProcessor(SPEC) if kind == "closer" else state.BufferingProcessor(SPEC)
    stream = windows.read_slices(spark, str(tmp_path / "in"), schema)
    got = windows.run_to_table(state.keyed(stream, processor), f"keyed_{kind}", str(tmp_path / "check"))
    exact = fold(rows, SPEC, [A.count_("n"), A.sum_("v", "s"), A.min_("v", "lo"), A.max_("v", "hi")], ["key"])
    assert got.count() > 100
    assert got.exceptAll(exact.select(*got.columns)).count() == 0


def test_cells_in_state_equal_the_batch(spark, sf, tmp_path):
    rows, schema = _messages(spark, sf, str(tmp_path / "in"), 700)
    spec = S.per_row(50 * HOUR, "x", "key")
    stream = windows.read_slices(spark, str(tmp_path / "in"), schema)
    got = windows.run_to_table(state.keyed(stream, state.CellProcessor(spec)), "cells_out", str(tmp_path / "check"))
    exact = cells.edge_fold(rows, spec, [A.count_("n"), A.sum_("v", "s"), A.min_("v", "lo"), A.max_("v", "hi")], "frame")
    assert got.count() > 100
    assert got.exceptAll(exact.select(*got.columns)).count() == 0


def test_partition_counters(spark, sf, tmp_path):
    from extentflow.operators import tagging

    rows, schema = _messages(spark, sf, str(tmp_path / "in"), 700)
    spec = S.partitioned(20, 5, "pos", "key")
    stream = windows.read_slices(spark, str(tmp_path / "in"), schema)
    got = windows.run_to_table(state.keyed(stream, state.CounterProcessor(spec), "key string, pos long, lo long, hi long"), "counter_out", str(tmp_path / "check"))
    exact = tagging.tag(rows, spec).select("key", (F.col("pos") * 2 + 1).alias("pos"), "wid.lo", "wid.hi")
    assert got.count() == 1000
    assert got.exceptAll(exact).count() == 0


BOUNDS = {
    "ordered": (0, closers.ordered), "slack": (2 * HOUR, lambda df: closers.slack_time(df, 2 * HOUR)), "slack_rows": (20, lambda df: closers.slack_rows(df, 20).drop("upto")),
    "block": (8 * HOUR, lambda df: closers.block_end(df, 8 * HOUR)), "heartbeat": (25, lambda df: closers.heartbeat(closers.ordered(df), 25)),
}


@pytest.mark.parametrize("kind", BOUNDS)
def test_streams_that_make_their_own_closers(spark, sf, tmp_path, kind):
    """Each generator under each policy in a stream of five batches gives the extents and the losses of the batch replay, for the ids it closes."""
    amount, batch = BOUNDS[kind]
    ev = tables.events(spark, sf)
    model = disorder.shuffle_blocks(ev, amount) if kind == "block" else disorder.delay_bounded(ev, 14_400_000)
    arrivals = disorder.arrive(model).select("pos", "x", F.col("c").alias("v")).cache()
    windows.write_slices(arrivals, str(tmp_path / "in"), 200)
    policies = ["strict", "consistent", "generous"]
    stream = windows.read_slices(spark, str(tmp_path / "in"), arrivals.schema).withColumn("key", F.explode(F.array(*map(F.lit, policies))))
    out = windows.run_to_table(closing.closing(stream, closing.ClosingProcessor(SPEC, kind, amount, None)), f"made_{kind}", str(tmp_path / "check")).cache()
    bound = batch(arrivals).cache()
    aggs = [A.count_("n"), A.sum_("v", "s"), A.min_("v", "lo"), A.max_("v", "hi")]
    lost = {r.policy: (r.rows_lost, r.pairs_lost) for r in measures.drop_profile(bound, SPEC).collect()}
    told = {r.key: (r.rows_lost, r.pairs_lost) for r in closing.lost_at_end(out).collect()}
    for p in policies:
        mine = out.where(f"kind = 'extent' and key = '{p}'").select("wid", "n", "s", "lo", "hi")
        exact = replay.fold_ranges(replay.apply(bound, SPEC, p), aggs, [])
        last = mine.agg(F.max("wid")).first()[0]
        assert last > 500 and mine.exceptAll(exact).count() == 0 and exact.where(F.col("wid") <= last).exceptAll(mine).count() == 0, p
        assert told.get(p, (0, 0)) == lost[p]


def test_streams_close_by_source_and_by_all_sources(spark, sf, tmp_path):
    ev = tables.events(spark, sf).select("pos", "x", F.col("c").alias("v"), F.col("event_type").alias("source"))
    windows.write_slices(ev, str(tmp_path / "in"), 300)
    aggs = [A.count_("n"), A.sum_("v", "s"), A.min_("v", "lo"), A.max_("v", "hi")]
    stream = windows.read_slices(spark, str(tmp_path / "in"), ev.schema)
    own = windows.run_to_table(closing.closing(stream.withColumn("key", F.col("source")), closing.ClosingProcessor(SPEC, "step", HOUR, "consistent")), "made_step", str(tmp_path / "a"))
    exact = fold(ev, SPEC, aggs, ["source"]).select(F.col("source").alias("key"), "wid", "n", "s", "lo", "hi")
    assert own.count() > 500 and own.select(*exact.columns).exceptAll(exact).count() == 0 and own.where("kind = 'lost'").count() == 0
    types = sorted(r.source for r in ev.select("source").distinct().collect())
    both = windows.run_to_table(closing.closing(stream.withColumn("key", F.lit("all")), closing.ClosingProcessor(SPEC, "all_sources", len(types), "generous")), "made_all", str(tmp_path / "b"))
    bound = closers.all_sources(ev, "source", types)
    want = replay.fold_ranges(replay.apply(bound, SPEC, "generous"), aggs, []).select("wid", "n", "s", "lo", "hi")
    got = both.where("kind = 'extent'").select("wid", "n", "s", "lo", "hi")
    assert got.count() > 500 and got.exceptAll(want).count() == 0
