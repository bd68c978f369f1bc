"""Intermediate tables in the folder that driver and executors share."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_OWN: list[str] = []
_WRITTEN: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir`` of the session. Where it is unset, as in tests, a temporary folder until exit; a cluster must set it."""
    at = spark.conf.get("spark.checkpoint.dir", None)
    if at:
        return at.rstrip("/")
    if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    if not _OWN:
        _OWN.append(tempfile.mkdtemp(prefix="heavyfreq-"))
        atexit.register(shutil.rmtree, _OWN[0], ignore_errors=True)
    return "file://" + _OWN[0]


def written(df: DataFrame, name: str) -> DataFrame:
    """Writes ``df`` as Parquet to the shared folder and reads it back: lineage ends there, on storage that all executors share."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _WRITTEN.append(path)
    return spark.read.schema(df.schema).parquet(path)


def mark() -> int:
    """How many tables ``written`` has made and not yet deleted: for ``release``."""
    return len(_WRITTEN)


def release(spark: SparkSession, since: int = 0, keep: str | None = None) -> None:
    """Deletes the tables that ``written`` has made from number ``since`` on, but for those whose path holds ``keep``.
    Results that still read them must be done with."""
    for at in _WRITTEN[since:]:
        if keep is None or keep not in at:
            path = spark._jvm.org.apache.hadoop.fs.Path(at)
            path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
            _WRITTEN.remove(at)


def small_batches(spark: SparkSession) -> None:
    """Rows reach Python two megabytes at a time, however long their texts: bounds the memory of every operator here.
    Spark has no other place for these two settings than the session; they change no result."""
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "500")
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(2 << 20))


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    small_batches(spark)
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def shuffled(df: DataFrame) -> DataFrame:
    """``df`` as a side of a join that is sorted and merged even where it turns out small. Adaptive execution would
    otherwise collect each such side, after its shuffle, to the driver, which hashes and keeps it until it collects its garbage."""
    return df.hint("merge")


def parts(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def fold(modulus: int):
    """crc32 of the id as text, modulo; a null id counts as empty text."""
    return F.pmod(F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")), F.lit(modulus))
