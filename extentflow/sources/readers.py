"""Readers with explicit schemas, sinks laid out by the day of an extent's end, and the stream helpers around windows."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import ids
from ..spec import WindowSpec

FORMATS = ("parquet", "orc", "csv", "json")
DAY = 86_400_000_000


def read(spark: SparkSession, path: str, schema: str, fmt: str = "parquet", **options) -> DataFrame:
    """A table by its schema; nothing is inferred, so nothing is read twice. CSV files have a header line."""
    if fmt not in FORMATS:
        raise ValueError(f"format must be one of {FORMATS}")
    return spark.read.schema(schema).options(**({"header": True} if fmt == "csv" else {}), **options).format(fmt).load(path)


def read_stream(spark: SparkSession, path: str, schema: str, fmt: str = "parquet", files: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).format(fmt).load(path)


def rate(spark: SparkSession, rows_per_second: int) -> DataFrame:
    """A stream for smoke tests: pos, x (microseconds) and v."""
    rows = spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()
    return rows.select(F.col("value").alias("pos"), F.unix_micros("timestamp").alias("x"), (F.col("value") % 100).alias("v"))


def write_by_day(result: DataFrame, spec: WindowSpec, path: str, mode: str = "overwrite") -> None:
    """Results as Parquet, partitioned by the day in which extents end: later reads of a span of ids prune folders."""
    day = ids.div(ids.extent_end(spec, F.col("wid")), DAY)
    result.withColumn("end_day", day).repartition("end_day").write.mode(mode).partitionBy("end_day").parquet(path)


def read_ids(spark: SparkSession, spec: WindowSpec, path: str, first: int, last: int) -> DataFrame:
    """Results of the ids first..last, with their days as partition filters."""
    m = spec.origin or 0
    days = [((w + 1) * spec.slide + m) // DAY for w in (first, last)]
    return spark.read.parquet(path).where(F.col("end_day").between(*days) & F.col("wid").between(first, last)).drop("end_day")


def without_repeats(stream: DataFrame, keys: list[str], time: str, within: str) -> DataFrame:
    """Retransmitted rows dropped, as far as they come within a watermark of each other."""
    return stream.withWatermark(time, within).dropDuplicatesWithinWatermark(keys)


def interval_join(left: DataFrame, right: DataFrame, on: str, left_time: str, right_time: str, within: str, delay: str) -> DataFrame:
    """Rows of two streams with one key and times at most ``within`` apart, later right rows first; state ends with the watermarks."""
    a = left.withWatermark(left_time, delay).alias("a")
    b = right.withWatermark(right_time, delay).alias("b")
    span = F.expr(f"b.{right_time} >= a.{left_time} AND b.{right_time} <= a.{left_time} + INTERVAL {within}")
    return a.join(b, (F.col(f"a.{on}") == F.col(f"b.{on}")) & span)
