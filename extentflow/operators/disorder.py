"""Disorder models: arrival order and clock from integer arithmetic, the same in any engine. Each returns ``df`` with
``key`` (sort key of the arrival) and, where the model has one, ``arrival`` (clock); ``arrive`` numbers the arrivals."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.ids import div
from . import scan

MULTIPLIER, MODULUS = 2654435761, 4294967296


def hashed(id_: str) -> Column:
    return F.pmod(F.col(id_) * F.lit(MULTIPLIER), F.lit(MODULUS))


def arrive(df: DataFrame, key: str = "key", id_: str = "pos", chunk: int = 1 << 32) -> DataFrame:
    """Renumber ``pos`` by (key, id); the old position is kept as ``sent``."""
    sent = df.withColumnRenamed(id_, "sent")
    return scan.number_rows(sent, [key, "sent"], div(F.col(key), chunk), id_)


def in_order(df: DataFrame) -> DataFrame:
    return df.withColumn("key", F.col("pos")).withColumn("arrival", F.col("x"))


def delay_bounded(df: DataFrame, most_ms: int) -> DataFrame:
    """Each row is late by up to ``most_ms``, a hash of its id."""
    delayed = F.col("x") + F.pmod(hashed("pos"), F.lit(most_ms + 1)) * 1000
    return df.withColumn("key", delayed).withColumn("arrival", delayed)


def shuffle_within(df: DataFrame, places: int) -> DataFrame:
    return df.withColumn("key", F.col("pos") + F.pmod(hashed("pos"), F.lit(places + 1)))


def tile_patterns(df: DataFrame, length: int, places: int, patterns: int = 10) -> DataFrame:
    """One of ten displacement patterns for each stretch of ``length`` rows, chosen by a hash of the stretch."""
    stretch = div(F.col("pos"), length)
    pattern = F.pmod(F.pmod(stretch * F.lit(MULTIPLIER), F.lit(MODULUS)), F.lit(patterns))
    inside = F.pmod(F.col("pos"), F.lit(length))
    return df.withColumn("key", F.col("pos") + F.pmod(F.pmod((inside + pattern * length) * F.lit(MULTIPLIER), F.lit(MODULUS)), F.lit(places + 1)))


def shuffle_blocks(df: DataFrame, block: int) -> DataFrame:
    """Rows of a block of x come in hash order; the block arrives when it ends."""
    b = div(F.col("x"), block)
    return df.withColumn("key", b * F.lit(MODULUS) + hashed("pos")).withColumn("arrival", (b + 1) * block)


def block_clock(df: DataFrame, block: int, plus: int = 0) -> DataFrame:
    """For rows dealt by ``shuffle_blocks``: the k-th arrival of a block gets the k-th smallest x of the block, plus ``plus``, as its clock."""
    b = div(F.col("x"), block)
    marked = df.withColumn("_b", b)
    came = marked.withColumn("_k", F.row_number().over(Window.partitionBy("_b").orderBy("key", "pos"))).drop("arrival")
    clock = marked.select("_b", F.row_number().over(Window.partitionBy("_b").orderBy("x", "pos")).alias("_k"), (F.col("x") + F.lit(plus)).alias("arrival"))
    return came.join(clock, ["_b", "_k"]).drop("_b", "_k")


def merge_sources(df: DataFrame, source: Column, skew: int) -> DataFrame:
    """Sources with a constant delay each: ``source`` (an integer) times ``skew``."""
    delayed = F.col("x") + source * F.lit(skew)
    return df.withColumn("key", delayed).withColumn("arrival", delayed)


def arrive_by(df: DataFrame, other: str) -> DataFrame:
    """Arrival in the order of another attribute."""
    return df.withColumn("key", F.col(other))


def arrive_by_join(left: DataFrame, right: DataFrame, on: str, order: str) -> DataFrame:
    """Rows of a join come in the order of one input and are windowed on an attribute of the other."""
    return left.join(right, on).withColumn("key", F.col(order))


def prioritise(df: DataFrame, predicate: Column, boost: int) -> DataFrame:
    return df.withColumn("key", F.col("pos") - F.when(predicate, boost).otherwise(0))


def split_at_blocks(df: DataFrame, start: str, end: str, block: int) -> DataFrame:
    """A record that spans a block boundary becomes one record for each block."""
    b = F.explode(F.sequence(div(F.col(start), block), div(F.col(end), block)))
    cut = df.withColumn("block", b)
    return cut.withColumn(start, F.greatest(F.col(start), F.col("block") * block)).withColumn(end, F.least(F.col(end), (F.col("block") + 1) * block - 1))


def generate_readings(spark: SparkSession, n: int, segments: int = 100, step_us: int = 20_000_000) -> DataFrame:
    """pos, seg, x, v_cents: rising times and hashed segments and speeds, for inputs beyond the given tables."""
    rows = spark.range(n).withColumnRenamed("id", "pos")
    h = hashed("pos")
    return rows.select("pos", F.pmod(h, F.lit(segments)).alias("seg"), (F.col("pos") * step_us + F.pmod(h, F.lit(step_us))).alias("x"), (F.pmod(div(h, 7), F.lit(12_000)) + 100).alias("v_cents"))
