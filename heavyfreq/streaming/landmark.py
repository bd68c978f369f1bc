"""Synopses of everything that has arrived so far, and of windows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..operators.arrival import with_position
from ..operators.lossy import lossy_counts_sharded, merge_synopses
from ..params import Params
from ..state import ItemsetState, SynopsisState


def stream_counts(source: DataFrame, item: str, state: SynopsisState, checkpoint: str, order_by: list[str], available_now: bool = True) -> StreamingQuery:
    """Starts a query that folds each micro-batch into ``state``, as the version of the batch's number.

    A batch that runs again after a failure rewrites its own version from the
    one before it, so each arrival counts once. Arrivals of one batch are
    numbered in the order of ``order_by``; late rows count when they arrive.
    """

    def fold(batch: DataFrame, number: int) -> None:
        rows = batch.filter(F.col(item).isNotNull())
        # a micro-batch is small by construction: its rows are numbered a hash block at a time, blocks in order
        numbered = rows.withColumn("_d", F.to_date(order_by[0]) if dict(rows.dtypes)[order_by[0]].startswith("timestamp") else F.lit(0))
        counts = numbered.groupBy("_d").agg(F.count("*").alias("_n"))
        before = counts.alias("a").join(F.broadcast(counts.alias("b")), F.expr("b._d < a._d"), "left").groupBy("a._d").agg(F.coalesce(F.sum("b._n"), F.lit(0)).alias("_before"))
        placed = numbered.join(F.broadcast(before.withColumnRenamed("_d", "_e")), F.col("_d") == F.col("_e"))
        pos = F.col("_before") + F.row_number().over(W.partitionBy("_d").orderBy(*order_by))
        state.advance(number + 1, placed.select(pos.cast("long").alias("pos"), F.col(item).alias("item")))

    writer = source.writeStream.foreachBatch(fold).option("checkpointLocation", checkpoint)
    return (writer.trigger(availableNow=True) if available_now else writer).start()


def stream_itemsets(source: DataFrame, state: ItemsetState, checkpoint: str, available_now: bool = True) -> StreamingQuery:
    """Starts a query that folds each micro-batch of baskets (``tid, items``; ``tid`` gives their order) into ``state``, as the
    version of the batch's number: a batch that runs again counts once."""

    def fold(batch: DataFrame, number: int) -> None:
        state.advance(number + 1, with_position(batch, ["tid"], F.floor(F.col("tid") / 4096)).select(F.col("pos").alias("tid"), "items"))

    writer = source.writeStream.foreachBatch(fold).option("checkpointLocation", checkpoint)
    return (writer.trigger(availableNow=True) if available_now else writer).start()


def exact_stream_counts(source: DataFrame, item: str, name: str, checkpoint: str) -> StreamingQuery:
    """The exact rival: all counts as streaming state, kept in a memory table."""
    counted = source.groupBy(F.col(item).alias("item")).agg(F.count("*").alias("n"))
    return counted.writeStream.outputMode("complete").format("memory").queryName(name).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def _timed(source: DataFrame, time: str) -> DataFrame:
    """Watermarks want times with a zone; a stream's times without one are read in the session's."""
    return source.withColumn(time, F.col(time).cast("timestamp")) if source.isStreaming else source


def windowed_counts(source: DataFrame, item: str, time: str, width: str, late: str, slide: str | None = None) -> DataFrame:
    """Exact counts of event-time windows behind a watermark: input of window synopses; later rows are dropped."""
    window = F.window(time, width, slide) if slide else F.window(time, width)
    return _timed(source, time).withWatermark(time, late).groupBy(window.alias("window"), F.col(item).alias("item")).agg(F.count("*").alias("n"))


def late_rows(query: StreamingQuery) -> int:
    """Rows that a query has dropped behind its watermark, as far as its recent progress tells."""
    return sum(op["numRowsDroppedByWatermark"] for p in query.recentProgress for op in p["stateOperators"])


def deduplicated(source: DataFrame, key: str, time: str, late: str) -> DataFrame:
    """Each key once within the watermark."""
    return _timed(source, time).withWatermark(time, late).dropDuplicatesWithinWatermark([key])


def sessions(source: DataFrame, user: str, item: str, time: str, gap: str) -> DataFrame:
    """A user's session as a basket of items (batch or stream)."""
    return source.groupBy(F.session_window(time, gap).alias("session"), F.col(user).alias("user")).agg(F.array_sort(F.collect_set(item)).alias("items"))


def pane_synopses(stream: DataFrame, pane, params: Params) -> tuple[DataFrame, DataFrame]:
    """One synopsis a pane of time (``pos, item`` and the columns of ``pane``)."""
    return lossy_counts_sharded(stream, params, pane)


def sliding_synopsis(parts: DataFrame, totals: DataFrame, first, last) -> tuple[DataFrame, DataFrame]:
    """The merged synopsis of the panes from ``first`` to ``last``, and its number of arrivals."""
    inside = F.col("shard").between(first, last)
    held = totals.filter(inside)
    return merge_synopses(parts.filter(inside), held), held.agg(F.sum("n_rows").alias("n_total"))


def enriched(source: DataFrame, dimension: DataFrame, key: str) -> DataFrame:
    """A stream with the columns of a static table, read again for each micro-batch."""
    return source.join(dimension, key, "left")


def matched(left: DataFrame, right: DataFrame, key: str, left_time: str, right_time: str, within: str, late: str) -> DataFrame:
    """Pairs of two streams' rows with one key and at most ``within`` between their times (state is dropped behind the watermarks)."""
    a, b = _timed(left, left_time).withWatermark(left_time, late).alias("a"), _timed(right, right_time).withWatermark(right_time, late).alias("b")
    return a.join(b, F.expr(f"a.{key} = b.{key} and b.{right_time} between a.{left_time} and a.{left_time} + interval {within}"))
