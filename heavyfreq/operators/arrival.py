"""Arrival positions and the bucket clock, without sorting everything in one task."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def with_position(df: DataFrame, order_by: list[str], coarse: Column) -> DataFrame:
    """``df`` with ``pos``: its place from 1 on in the order of ``order_by``.

    ``coarse`` must not decrease along that order (days of a time, blocks of an
    id). Rows are counted a slice, the small slice table is summed up, and rows
    are numbered inside their slice: one shuffle by slice, no global sort.
    Slices should number some thousands at most.
    """
    cut = df.withColumn("_slice", coarse)
    counts = cut.groupBy("_slice").agg(F.count("*").alias("_n"))
    a, b = counts.alias("a"), counts.alias("b")
    before = a.join(F.broadcast(b), F.expr("b._slice < a._slice or (b._slice is null and a._slice is not null)"), "left")
    offset = before.groupBy("a._slice").agg(F.coalesce(F.sum("b._n"), F.lit(0)).alias("_before")).withColumnRenamed("_slice", "_at")
    inside = W.partitionBy("_slice").orderBy(*order_by)
    joined = cut.join(F.broadcast(offset), F.col("_slice").eqNullSafe(F.col("_at")))
    return joined.withColumn("pos", (F.col("_before") + F.row_number().over(inside)).cast("long")).drop("_slice", "_at", "_before")


def bucket(width: int, pos: str | Column = "pos") -> Column:
    """Bucket id of a position, from 1 on."""
    column = F.col(pos) if isinstance(pos, str) else pos
    return (F.floor((column - 1) / width) + 1).cast("long") if width > 1 else column.cast("long")


def total(stream: DataFrame) -> DataFrame:
    """One row: the number of arrivals."""
    return stream.agg(F.count("*").alias("n_total"))
