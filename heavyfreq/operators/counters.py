"""A fixed number of counters with decrements, its merge, and its exact second pass."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.sets import combinations
from .exact import exact_counts
from .lossy import value_counts


class Counters:
    """At most ``k`` counters. A new item takes a free counter; else all sink until one is free.

    All decrements are one offset, and counters are held by value, so that an
    arrival costs constant time.
    """

    def __init__(self, k: int):
        self.k, self.base, self.at = k, 0, {}
        self.by_value: dict[int, set] = {}

    def add(self, key) -> None:
        v = self.at.get(key)
        if v is not None:
            self._leave(key, v)
            self._enter(key, v + 1)
            return
        if len(self.at) >= self.k:
            self.base = min(self.by_value)
            for free in self.by_value.pop(self.base):
                del self.at[free]
        self._enter(key, self.base + 1)

    def _leave(self, key, v: int) -> None:
        group = self.by_value[v]
        group.discard(key)
        if not group:
            del self.by_value[v]

    def _enter(self, key, v: int) -> None:
        self.at[key] = v
        self.by_value.setdefault(v, set()).add(key)

    def items(self):
        return [(key, v - self.base) for key, v in self.at.items()]


def fixed_counters(stream: DataFrame, k: int, item: str = "item") -> DataFrame:
    """``item, f`` of at most ``k`` items: each task counts its rows, and the tasks' counters are merged.

    Undercounts add up to at most N/k over tasks and merge. Any item that
    occurs more than N/k times is among the results.
    """
    kind = stream.schema[item].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, field = {}, None
        for b in batches:
            field = b.schema.field(0).type
            # a batch is counted exactly and merged like any other counters
            for x, c in value_counts(b.column(0).drop_null()):
                held[x] = held.get(x, 0) + c
            if len(held) > k:
                cut = sorted(held.values(), reverse=True)[k]
                held = {x: c - cut for x, c in held.items() if c > cut}
        if field is not None:
            rows = list(held.items())
            yield pa.RecordBatch.from_arrays([pa.array([list(r[0]) if isinstance(r[0], tuple) else r[0] for r in rows], field), pa.array([r[1] for r in rows], pa.int64())], ["item", "f"])

    parts = stream.select(F.col(item)).mapInArrow(run, f"item {kind}, f long")
    return merge_counters(parts, k)


def merge_counters(parts: DataFrame, k: int) -> DataFrame:
    """Sums the counters and takes the (k+1)-th largest sum off all of them."""
    summed = parts.groupBy("item").agg(F.sum("f").alias("f"))
    # k + 1 rows at most
    cut = summed.orderBy(F.desc("f")).limit(k + 1).agg(F.when(F.count("*") > k, F.min("f")).otherwise(0).alias("cut"))
    return summed.crossJoin(F.broadcast(cut)).select("item", (F.col("f") - F.col("cut")).alias("f")).filter("f > 0")


def fixed_counters_exact(stream: DataFrame, k: int) -> DataFrame:
    """Items above N/k with exact counts: candidates in the first pass, counts in the second."""
    candidates = fixed_counters(stream, k)
    n = stream.agg(F.count("*").alias("n_total"))
    counted = exact_counts(stream.join(candidates.select("item"), "item", "left_semi"))
    return counted.crossJoin(F.broadcast(n)).filter(F.col("n") * k > F.col("n_total")).select("item", "n")


def fixed_counters_subsets(baskets: DataFrame, k: int, size: int) -> DataFrame:
    """The same over all subsets of one size of each basket (the rival needs counters for all of them)."""
    subsets = baskets.select(F.explode(combinations(F.col("items"), size)).alias("item"))
    return fixed_counters(subsets, k)
