"""The given tables in canonical form. Schemas are fixed; only the columns that are asked for are read."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import canon

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """pos (arrival number), user_id, event_type, x (microseconds since 2024-01-01) and c (value in cents)."""
    rows = spark.read.schema(EVENTS).parquet(f"{sf_dir}/events.parquet")
    return rows.select(F.col("event_id").alias("pos"), "user_id", "event_type", canon.micros(F.col("ts")).alias("x"), canon.cents(F.col("value")).alias("c"))


def orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """id, customer, x (days since 1990-01-01), cents. Keys and dates are independent: disorder without bound, and ties."""
    rows = spark.read.parquet(f"{sf_dir}/orders.parquet")
    return rows.select(F.col("o_orderkey").alias("id"), F.col("o_custkey").alias("customer"), canon.days(F.col("o_orderdate"), "1990-01-01").alias("x"), canon.cents(F.col("o_totalprice")).alias("c"))


def lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = spark.read.parquet(f"{sf_dir}/lineitem.parquet")
    return rows.select(F.col("l_orderkey").alias("id"), canon.days(F.col("l_shipdate"), "1990-01-01").alias("ship"), F.col("l_quantity").cast("long").alias("q"))
