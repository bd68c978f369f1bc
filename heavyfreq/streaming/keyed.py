"""Entries as keyed state of a stream: each arrival carries its position, and with it its bucket."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.arrival import bucket
from ..params import Params


def keyed_counts(source: DataFrame, params: Params, path: str, checkpoint: str) -> StreamingQuery:
    """Starts a query that keeps ``f, delta`` of each item of ``source`` (``pos, item``) as state, and appends the entries
    that a micro-batch has touched to a table of versions at ``path``.

    All arrivals of an item meet in its state: use ``landmark.stream_counts``, which adds up before it shuffles, where items
    are very frequent. Buckets must not go back from one micro-batch to the next. An item without arrivals keeps its state and is judged when it is read.
    """
    kind = source.schema["item"].dataType.simpleString()

    def touch(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        f, delta = state.get if state.exists else (0, 0)
        for b, c in pd.concat(list(parts)).groupby("bucket")["c"].sum().sort_index().items():
            # an entry that the buckets in between have tested and dropped begins anew
            f, delta = (f + int(c), delta) if f and f + delta > b - 1 else (int(c), int(b) - 1)
        state.update((f, delta))
        yield pd.DataFrame({"item": [key[0]], "f": [f], "delta": [delta]})

    rows = source.filter("item is not null").select("item", bucket(params.width).alias("bucket"), F.lit(1).cast("long").alias("c"))
    entries = rows.groupBy("item").applyInPandasWithState(touch, f"item {kind}, f long, delta long", "f long, delta long", "update", GroupStateTimeout.NoTimeout)

    def write(batch: DataFrame, number: int) -> None:
        batch.withColumn("version", F.lit(number).cast("long")).write.mode("overwrite").parquet(f"{path}/part={number}")

    return entries.writeStream.outputMode("update").foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def current(versions: DataFrame, n: DataFrame, params: Params) -> DataFrame:
    """``item, f, delta`` of the entries alive after all arrivals, from the versions that the query has written."""
    last = versions.groupBy("item").agg(F.max_by(F.struct("f", "delta"), "version").alias("e"))
    return last.crossJoin(F.broadcast(n)).filter(F.expr(f"e.f + e.delta > n_total div {params.width}")).select("item", F.col("e.f").alias("f"), F.col("e.delta").alias("delta"))
