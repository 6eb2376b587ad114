"""Shared helpers: scratch tables that outlive a lost executor, and the tables of a folder."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..sources.written import discard, scratch, shared_dir

__all__ = ["discard", "scratch", "shared_dir", "table"]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
