"""Sliding windows on streams by the engine's own watermark, for any attribute through pseudo-time, and slices as a replayable source."""

from __future__ import annotations

import time
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.ids import div
from ..operators import aggregates as A
from ..spec import SLIDING, WindowSpec


def fold_stream(stream: DataFrame, spec: WindowSpec, aggs: list[A.Agg], keys: list[str], slack: int, unit: str = "microseconds") -> DataFrame:
    """Append-mode fold of a sliding spec: ids come out once the watermark, ``slack`` behind the greatest attribute, has passed them.

    Attributes that are no times (``unit`` "rows") become milliseconds since 1970, the grain of watermarks. Gaps (S > R) become tumbling windows
    of S over the rows that are in an extent. Late rows count for the ids still open (the generous policy).
    """
    if spec.kind != SLIDING:
        raise ValueError("other kinds need a processor (streaming.state)")
    x = F.col(spec.attr) - F.lit(spec.origin or 0)
    per = 1000 if unit == "rows" else 1
    stamp = F.timestamp_micros(x * per)
    size, step = spec.range_ * per, spec.slide * per
    rows = stream.withColumn("_time", stamp).withWatermark("_time", f"{max(slack * per // 1000, 0)} milliseconds")
    if spec.slide > spec.range_:
        rows = rows.where(F.pmod(x, F.lit(spec.slide)) >= spec.slide - spec.range_)
        size = step
    got = rows.groupBy(*keys, F.window("_time", f"{size} microseconds", f"{step} microseconds").alias("_w")).agg(*A.start(aggs))
    return got.select(*keys, (div(F.unix_micros(F.col("_w.end")), step) - 1).alias("wid"), *A.finish(aggs)).where("wid >= 0")


def write_slices(df: DataFrame, path: str, per_slice: int, pos: str = "pos") -> None:
    """Arrival-ordered Parquet files, one for each ``per_slice`` arrivals, that a file stream takes one for each micro-batch.

    All slices are written in one pass over ``df``, a slice in one task, and then moved into ``path`` in order: a file stream takes the oldest file first,
    so each gets a time after the one before. Where a store keeps no times of its own the moves are in order too. Slices without rows have no
    file, and rows without a position are in none. A second call adds its slices behind those that are there.
    """
    spark = df.sparkSession
    staged = f"{path.rstrip('/')}-staged-{uuid.uuid4().hex}"
    sliced = df.where(F.col(pos).isNotNull()).withColumn("_slice", div(F.col(pos), per_slice))
    sliced.repartition("_slice").sortWithinPartitions("_slice", pos).write.partitionBy("_slice").parquet(staged)
    jvm = spark.sparkContext._jvm
    here, there = jvm.org.apache.hadoop.fs.Path(staged), jvm.org.apache.hadoop.fs.Path(path)
    fs = here.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    fs.mkdirs(there)
    folders = {int(f.getPath().getName().partition("=")[2]): f.getPath() for f in fs.listStatus(here) if f.getPath().getName().startswith("_slice=")}
    newest = max((f.getModificationTime() for f in fs.listStatus(there)), default=0)
    start = max(int(time.time() * 1000) - 1000 * len(folders), newest + 1000)
    files = [(k, f.getPath()) for k in sorted(folders) for f in fs.listStatus(folders[k]) if f.getPath().getName().endswith(".parquet")]
    for place, (k, file) in enumerate(files):
        target = jvm.org.apache.hadoop.fs.Path(there, f"slice-{k:012d}-{file.getName()}")
        if not fs.rename(file, target):
            raise OSError(f"could not move {file} to {target}")
        fs.setTimes(target, start + 1000 * place, -1)
    fs.delete(here, True)


def read_slices(spark: SparkSession, path: str, schema, files: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(path)


def upsert(path: str, keys: list[str]):
    """A foreachBatch sink for update mode: the newest row of each (keys, wid) wins; batches are partitioned by their id."""

    def write(batch: DataFrame, number: int) -> None:
        batch.withColumn("_batch", F.lit(number)).write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("_batch").parquet(path)

    return write


def latest(spark: SparkSession, path: str, keys: list[str]) -> DataFrame:
    rows = spark.read.parquet(path)
    values = [c for c in rows.columns if c not in (*keys, "wid", "_batch")]
    newest = rows.groupBy(*keys, "wid").agg(F.max_by(F.struct(*values), "_batch").alias("_v"))
    return newest.select(*keys, "wid", "_v.*")


STORE = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


def run_to_table(stream: DataFrame, name: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """Drain all that is there into a memory table. State is kept in the store that processors need, for this query only."""
    conf, key = stream.sparkSession.conf, "spark.sql.streaming.stateStore.providerClass"
    before = conf.get(key, None)
    conf.set(key, STORE)
    try:
        query = stream.writeStream.outputMode(mode).format("memory").queryName(name).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
        query.awaitTermination()
    finally:
        conf.set(key, before) if before else conf.unset(key)
    return stream.sparkSession.table(name)
