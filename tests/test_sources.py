"""Readers, sinks, SQL functions, generated inputs and closers as messages."""

import pytest
from pyspark.sql import functions as F

from extentflow import spec as S
from extentflow.functions import canon, sql
from extentflow.operators import aggregates as A
from extentflow.operators import disorder
from extentflow.operators.fold import fold
from extentflow.sources import readers, tables
from extentflow.streaming import windows

HOUR = 3_600_000_000


@pytest.mark.parametrize("fmt", readers.FORMATS)
def test_formats(spark, sf, tmp_path, fmt):
    ev = tables.events(spark, sf).limit(50)
    ev.write.format(fmt).option("header", True).save(str(tmp_path / fmt))
    got = readers.read(spark, str(tmp_path / fmt), "pos bigint, user_id bigint, event_type string, x bigint, c bigint", fmt)
    assert got.exceptAll(ev).count() == 0 and got.count() == 50


def test_results_by_day_prune(spark, sf, tmp_path):
    spec = S.sliding(5 * HOUR, HOUR, "x")
    result = fold(tables.events(spark, sf), spec, [A.count_("n")])
    readers.write_by_day(result, spec, str(tmp_path / "out"))
    got = readers.read_ids(spark, spec, str(tmp_path / "out"), 30, 40)
    assert got.exceptAll(result.where("wid between 30 and 40")).count() == 0 and got.count() > 0
    assert "PartitionFilters: [isnotnull(end_day" in got._jdf.queryExecution().executedPlan().toString()


def test_sql_functions(spark):
    sql.register(spark)
    sql.register_table_function(spark)
    spark.createDataFrame([(610,)], "x bigint").createOrReplaceTempView("one_row")
    for f in ("window_ids", "window_ids_py"):
        got = [r.wid for r in spark.sql(f"SELECT w.wid FROM one_row, LATERAL {f}(x, 300, 60) AS w").collect()]
        assert sorted(got) == [10, 11, 12, 13, 14]


def test_canonical_longs(spark):
    df = spark.sql("SELECT DATE'2024-01-03' AS d, TIMESTAMP_NTZ'2024-01-02 00:00:01.5' AS n, TIMESTAMP'2024-01-02 00:00:01.5' AS t, CAST(1.25 AS DECIMAL(9,2)) AS m, 2.5D AS f, 7 AS i")
    got = df.select(*[canon.to_long(c, df.schema[c].dataType, scale=2).alias(c) for c in df.columns]).first()
    assert tuple(got) == (2, 86_401_500_000, 86_401_500_000, 125, 250, 7)
    with pytest.raises(TypeError):
        canon.to_long("f", df.schema["f"].dataType)


def test_time_zone_does_not_matter(spark, sf):
    want = tables.events(spark, sf).agg(F.sum("x")).first()[0]
    spark.conf.set("spark.sql.session.timeZone", "America/New_York")
    try:
        assert tables.events(spark, sf).agg(F.sum("x")).first()[0] == want
    finally:
        spark.conf.set("spark.sql.session.timeZone", "UTC")


def test_generated_readings(spark):
    got = disorder.generate_readings(spark, 1000, 7)
    assert got.count() == 1000 and got.agg(F.countDistinct("seg")).first()[0] == 7
    assert got.exceptAll(disorder.generate_readings(spark, 1000, 7).repartition(3)).count() == 0


def test_sketch_is_close(spark, sf):
    ev, spec = tables.events(spark, sf), S.sliding(60 * HOUR, 6 * HOUR, "x")
    exact = {r.wid: r.m for r in fold(ev, spec, [A.median_("c", "m")], [], "holistic").collect()}
    got = {r.wid: r.m for r in fold(ev, spec, [A.median_("c", "m")], [], "sketch").collect()}
    assert got.keys() == exact.keys() and all(abs(got[w] - exact[w]) < 0.2 * exact[w] + 500 for w in exact)


def test_update_mode_and_upsert(spark, sf, tmp_path):
    ev = tables.events(spark, sf)
    windows.write_slices(ev, str(tmp_path / "in"), 400)
    spec = S.sliding(10 * HOUR, HOUR, "x")
    stream = windows.fold_stream(windows.read_slices(spark, str(tmp_path / "in"), ev.schema), spec, [A.count_("n")], [], HOUR)
    query = stream.writeStream.outputMode("update").foreachBatch(windows.upsert(str(tmp_path / "out"), [])).option("checkpointLocation", str(tmp_path / "check")).trigger(availableNow=True).start()
    query.awaitTermination()
    got = windows.latest(spark, str(tmp_path / "out"), [])
    assert got.exceptAll(fold(ev, spec, [A.count_("n")])).count() == 0 and got.count() > 700


def test_stream_dedup_and_interval_join_plan(spark, sf, tmp_path):
    ev = tables.events(spark, sf).withColumn("t", F.timestamp_micros("x"))
    ev.union(ev).write.parquet(str(tmp_path / "in"))
    stream = readers.read_stream(spark, str(tmp_path / "in"), ev.schema, files=100)
    got = windows.run_to_table(readers.without_repeats(stream, ["pos"], "t", "40 days"), "unique_out", str(tmp_path / "c1"))
    assert got.count() == 1000
    other = readers.read_stream(spark, str(tmp_path / "in"), ev.schema, files=100)
    joined = readers.interval_join(readers.without_repeats(stream, ["pos"], "t", "40 days"), other, "pos", "t", "t", "1 HOUR", "1 HOUR")
    assert joined.isStreaming


def test_slices_are_taken_in_order_of_arrival(spark, tmp_path):
    from pathlib import Path

    path = str(tmp_path / "in")
    rows = spark.range(1000).selectExpr("IF(id = 77, NULL, id) AS pos", "pmod(hash(id), 100) AS v").where("pos IS NULL OR pos < 300 OR pos >= 500").orderBy("v")
    windows.write_slices(rows, path, 100)
    windows.write_slices(rows.selectExpr("pos + 1000 AS pos", "v"), path, 100)
    files = sorted(Path(path).glob("*.parquet"), key=lambda f: f.stat().st_mtime)
    got = [[r.pos for r in spark.read.parquet(str(f)).collect()] for f in files]
    assert [p for batch in got for p in batch] == [p + add for add in (0, 1000) for p in range(1000) if (p < 300 or p >= 500) and p != 77]
    assert len(files) == 16 and not list(tmp_path.glob("*staged*"))
    assert len({f.stat().st_mtime for f in files}) == len(files)
    windows.write_slices(rows.where("false"), str(tmp_path / "none"), 100)
    assert windows.read_slices(spark, str(tmp_path / "none"), rows.schema).isStreaming
