"""Tables written between steps: they cut the lineage, survive a lost executor, and are read as often as needed without the steps before."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The folder every executor can read: ``spark.checkpoint.dir`` of the session.

    Where it is unset, a session with a local master (tests) gets a folder of its own; any other is refused, since executors would write to
    disks that the rest of the cluster can't see, and a later read would miss their files without an error.
    """
    where = spark.conf.get("spark.checkpoint.dir", None)
    if not where:
        master = spark.sparkContext.master
        if not (master == "local" or master.startswith("local[")):
            raise ValueError(f"set spark.checkpoint.dir to a folder that all executors share (master {master})")
        where = getattr(spark.sparkContext, "_extentflow_dir", None) or tempfile.mkdtemp(prefix="extentflow-")
        spark.sparkContext._extentflow_dir = where
    return where


def scratch(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` as Parquet into the shared folder and read it back; deleted by ``discard``, or when the driver's Python ends."""
    spark = df.sparkSession
    path = f"{shared_dir(spark).rstrip('/')}/extentflow-{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    atexit.register(_remove, spark, path)
    back = spark.read.schema(df.schema).parquet(path)
    back._extentflow_path = path
    return back


def discard(*tables: DataFrame) -> None:
    """Delete scratch tables whose last reader has been written."""
    for t in tables:
        _remove(t.sparkSession, t._extentflow_path)


def _remove(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    if jvm is None:  # the session has ended; the folder goes with the cluster's
        return
    try:
        p = jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)
    except Exception:  # the gateway may close while Python shuts down
        pass
