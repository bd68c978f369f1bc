"""Intermediate tables in the folder that driver and executors share."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


_MADE: list[str] = []


def release(spark: SparkSession) -> None:
    """Deletes what this process has written under the shared folder. Results that still read it must be done with."""
    while _MADE:
        at = spark._jvm.org.apache.hadoop.fs.Path(_MADE.pop())
        at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def scratch(spark: SparkSession) -> str:
    """A new folder in the shared directory of the session; a temporary one until exit where it is unset, on a single machine."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if base:
        _MADE.append(f"{base.rstrip('/')}/heavyfreq-{uuid.uuid4().hex}")
        return _MADE[-1]
    if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    at = tempfile.mkdtemp(prefix="heavyfreq-")
    atexit.register(shutil.rmtree, at, ignore_errors=True)
    return f"file://{at}/data"


#: Rows and bytes that go to Python at once while a table is written: small rows in few batches, wide ones in small batches.
BATCHES = {"spark.sql.execution.arrow.maxRecordsPerBatch": str(1 << 16), "spark.sql.execution.arrow.maxBytesPerBatch": str(32 << 20)}


#: The same where rows are numbers or short lists: Spark adds up the bytes of a batch after each of its rows, unless they have no limit.
NARROW = {"spark.sql.execution.arrow.maxRecordsPerBatch": str(1 << 14), "spark.sql.execution.arrow.maxBytesPerBatch": str((1 << 31) - 1)}


def settled(df: DataFrame, narrow: bool = False) -> DataFrame:
    """``df`` written and read back: its plan ends there, and a lost executor loses nothing of it. ``narrow`` tells that
    the rows that Python gets are small, however many."""
    path, conf = scratch(df.sparkSession), df.sparkSession.conf
    before = {name: conf.get(name, None) for name in BATCHES}
    try:
        for name, value in (NARROW if narrow else BATCHES).items():
            conf.set(name, value)
        df.write.parquet(path)
    finally:
        for name, value in before.items():
            conf.unset(name) if value is None else conf.set(name, value)
    return df.sparkSession.read.schema(df.schema).parquet(path)
