"""Deterministic bucketed counting of items.

An entry's life depends on its own arrivals and on the bucket clock alone. With
the item's count in each bucket it occurs in, its last birth is the latest
bucket that minimises (arrivals before it) - (bucket id); everything else
follows.  So the sequential rule is one aggregation by item and bucket, and one window by item.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..params import Params
from ..scratch import settled
from .arrival import bucket, total


def _survivors(counts: DataFrame, by: list[str]) -> DataFrame:
    """``f, delta`` of each key since its last birth, from its ``bucket, c``."""
    w = W.partitionBy(*by).orderBy("bucket").rowsBetween(W.unboundedPreceding, W.currentRow)
    run = counts.withColumn("before", F.sum("c").over(w) - F.col("c"))
    born = F.min(F.struct((F.col("before") - F.col("bucket")).alias("v"), (-F.col("bucket")).alias("b")))
    entry = run.groupBy(*by).agg(F.sum("c").alias("all"), born.alias("x"))
    return entry.select(*by, (F.col("all") - F.col("x.v") + F.col("x.b")).alias("f"), (-F.col("x.b") - 1).alias("delta"))


def lossy_counts(stream: DataFrame, params: Params) -> DataFrame:
    """``item, f, delta`` after the whole stream (``pos, item``), exactly as the sequential rule leaves them.

    Null items do not arrive: give positions after leaving them out, or they count in N.
    """
    w = params.width
    # arrivals are added up by item and bucket before they travel: of a frequent item one row a task and bucket
    counts = stream.filter("item is not null").groupBy("item", bucket(w).alias("bucket")).agg(F.count("*").alias("c"))
    placed = _survivors(counts, ["item"])
    n = total(stream)
    return placed.crossJoin(F.broadcast(n)).filter(F.expr(f"f + delta > n_total div {w}")).select("item", "f", "delta")


def lossy_counts_batched(stream: DataFrame, params: Params, beta: int, admit: str = "ge", final_prune: bool = False) -> DataFrame:
    """The same with the clock of batches of ``beta`` buckets, and the admission rule of itemsets.

    ``admit`` "ge" admits at ``beta`` arrivals in a batch, "gt" above. With
    ``final_prune`` the last batch drops what cannot exceed the support; the
    result then answers thresholds from the support on and is not to be advanced.
    """
    w = params.width
    wide = w * beta
    rows = stream.filter("item is not null").select("item", bucket(wide).alias("batch"))
    counted = rows.groupBy("item", "batch").agg(F.count("*").alias("c"))
    folded = counted.groupBy("item").agg(F.array_sort(F.collect_list(F.struct("batch", "c"))).alias("x"))
    at = folded.crossJoin(F.broadcast(total(stream)))
    num, den = params.support.numerator, params.support.denominator
    last = F.expr(f"(n_total - 1) div {wide} + 1")

    def step(s, x):
        first = (x["batch"] - 1) * beta  # buckets before the batch
        here = F.least(x["batch"] * beta, F.expr(f"n_total div {w}"))  # complete buckets up to its end
        started = F.least(x["batch"] * beta, F.expr(f"(n_total + {w - 1}) div {w}")) - first
        # batches without arrivals in between have tested the entry; the one before tested it or has just admitted it
        alive = (s["f"] > 0) & ((s["b"] == x["batch"] - 1) | (s["f"] + s["d"] > first))
        f = F.when(alive, s["f"] + x["c"]).otherwise(x["c"])
        d = F.when(alive, s["d"]).otherwise(first)
        ends = F.when((x["batch"] == last) & F.lit(final_prune), F.expr(f"{num} * n_total div {den}")).otherwise(here)
        enter = (x["c"] >= started) if admit == "ge" else (x["c"] > started)
        if final_prune:
            enter = enter & ((x["batch"] < last) | (f + d > ends))
        keep = F.when(alive, f + d > ends).otherwise(enter)
        return F.struct(F.when(keep, f).otherwise(F.lit(0).cast("long")).alias("f"), F.when(keep, d).otherwise(F.lit(0).cast("long")).alias("d"), x["batch"].alias("b"))

    zero = F.struct(F.lit(0).cast("long").alias("f"), F.lit(0).cast("long").alias("d"), F.lit(0).cast("long").alias("b"))
    out = at.withColumn("s", F.aggregate("x", zero, step))
    # an entry without arrivals in the last batches is still tested at their ends
    rest = F.expr(f"{num} * n_total div {den}") if final_prune else F.expr(f"n_total div {w}")
    seen_last = F.col("s.b") == last
    return out.filter((F.col("s.f") > 0) & (seen_last | (F.col("s.f") + F.col("s.d") > rest))).select("item", F.col("s.f").alias("f"), F.col("s.d").alias("delta"))


def lossy_counts_sharded(stream: DataFrame, params: Params, shard) -> tuple[DataFrame, DataFrame]:
    """One synopsis a shard, each with its own clock: ``shard, item, f, delta`` and ``shard, n_rows, buckets``."""
    w = params.width
    local = stream.filter("item is not null").withColumn("shard", shard)
    local = local.withColumn("lpos", F.row_number().over(W.partitionBy("shard").orderBy("pos")))
    counts = local.groupBy("shard", "item", bucket(w, "lpos").alias("bucket")).agg(F.count("*").alias("c"))
    placed = _survivors(counts, ["shard", "item"])
    totals = local.groupBy("shard").agg(F.count("*").alias("n_rows")).withColumn("buckets", F.expr(f"n_rows div {w}"))
    alive = placed.join(F.broadcast(totals.select("shard", "buckets")), "shard").filter("f + delta > buckets").drop("buckets")
    return alive, totals


def merge_synopses(parts: DataFrame, totals: DataFrame) -> DataFrame:
    """``item, f, delta`` of the union of shards; an item that a shard lacks may have occurred there once a bucket."""
    joined = parts.join(F.broadcast(totals), "shard")
    every = totals.agg(F.coalesce(F.sum("buckets"), F.lit(0)).alias("all_buckets"))
    summed = joined.groupBy("item").agg(F.sum("f").alias("f"), F.sum(F.col("delta") - F.col("buckets")).alias("d"))
    return summed.crossJoin(F.broadcast(every)).select("item", "f", (F.col("d") + F.col("all_buckets")).alias("delta"))


def value_counts(column: pa.Array) -> list[tuple]:
    """Values and their numbers; structs as tuples of field and value, lists as tuples."""
    if pa.types.is_struct(column.type):
        return list(Counter(tuple(x.items()) for x in column.to_pylist()).items())
    if pa.types.is_list(column.type):
        return list(Counter(map(tuple, column.to_pylist())).items())
    return [(x["values"], x["counts"]) for x in column.value_counts().to_pylist()]


def partial_synopses(df: DataFrame, item: str, params: Params) -> tuple[DataFrame, DataFrame]:
    """One synopsis a task, in one pass without positions or shuffles: the form for very long streams.

    The rows of a task are a stream of their own. Returns the parts and totals
    that ``merge_synopses`` takes; read from files, so that a task repeats alike.
    """
    w = params.width
    kind = df.schema[item].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict = {}
        n = 0
        for b in batches:
            column = b.column(0).drop_null()
            at = 0
            while at < len(column):
                take = min(w - n % w, len(column) - at)
                born = n // w
                for key, c in value_counts(column.slice(at, take)):
                    f, d = held.get(key, (0, born))
                    held[key] = (f + c, d)
                n, at = n + take, at + take
                if n % w == 0:
                    held = {k: v for k, v in held.items() if v[0] + v[1] > n // w}
        shard = TaskContext.get().partitionId()
        keys = [k if not isinstance(k, tuple) else dict(k) for k in held]
        rows = len(keys)
        yield pa.RecordBatch.from_arrays(
            [
                pa.array([shard] * (rows + 1), pa.int64()), pa.array([*keys, None], b.schema.field(0).type if n or rows else None),
                pa.array([*[v[0] for v in held.values()], n], pa.int64()), pa.array([*[v[1] for v in held.values()], n // w], pa.int64()), pa.array([True] * rows + [False]),
            ],
            ["shard", "item", "f", "delta", "entry"],
        )

    # one run of the tasks, whose entries and totals belong together
    found = settled(df.select(F.col(item)).mapInArrow(run, f"shard long, item {kind}, f long, delta long, entry boolean"))
    return found.filter("entry").drop("entry"), found.filter("not entry").select("shard", F.col("f").alias("n_rows"), F.col("delta").alias("buckets"))


def report(synopsis: DataFrame, n: DataFrame | int, params: Params, support=None) -> DataFrame:
    """Entries with f >= (s - eps) N, for any support above the error."""
    s = params.support if support is None else type(params.support)(str(support))
    if s <= params.error:
        raise ValueError("a synopsis answers only thresholds above its error")
    gap = s - params.error
    if isinstance(n, int):
        return synopsis.filter(F.col("f") >= params.report_at(n, s))
    return synopsis.crossJoin(F.broadcast(n)).filter(F.expr(f"f * {gap.denominator} >= {gap.numerator} * n_total")).drop("n_total")


def estimate(synopsis: DataFrame, items: DataFrame, n: DataFrame, params: Params) -> DataFrame:
    """``item, low, high`` of any items: [f, f + delta], or [0, floor(eps N)] where there is no entry."""
    num, den = params.error.numerator, params.error.denominator
    joined = items.select("item").join(synopsis, "item", "left").crossJoin(F.broadcast(n))
    return joined.select("item", F.coalesce("f", F.lit(0)).cast("long").alias("low"), F.coalesce(F.col("f") + F.col("delta"), F.expr(f"{num} * n_total div {den}")).alias("high"))


def entries_trace(stream: DataFrame, params: Params, at: list[int]) -> DataFrame:
    """``pos, entries``: the number of entries right after each probe position, from births and deaths of entries."""
    w = params.width
    hits = stream.filter("item is not null").select("item", "pos", bucket(w).alias("bucket"))
    first = hits.groupBy("item", "bucket").agg(F.count("*").alias("c"), F.min("pos").alias("p"))
    over = W.partitionBy("item").orderBy("bucket")
    run = first.withColumn("before", F.sum("c").over(over.rowsBetween(W.unboundedPreceding, W.currentRow)) - F.col("c"))
    # a life begins where (before - bucket) reaches a new minimum, ties included
    low = F.min(F.col("before") - F.col("bucket")).over(over.rowsBetween(W.unboundedPreceding, -1))
    lives = run.withColumn("birth", (low.isNull()) | (F.col("before") - F.col("bucket") <= low))
    lives = lives.withColumn("life", F.sum(F.col("birth").cast("int")).over(over.rowsBetween(W.unboundedPreceding, W.currentRow)))
    spans = lives.groupBy("item", "life").agg(F.min("p").alias("born"), F.min("bucket").alias("b"), F.sum("c").alias("f"))
    # it ends at the first bucket end that f + delta does not exceed
    spans = spans.select("born", ((F.col("f") + F.col("b") - 1) * w).alias("died"))
    probes = stream.sparkSession.createDataFrame([(int(p),) for p in at], "pos long")
    # a position beyond the end sees what the end saw
    probes = probes.crossJoin(F.broadcast(total(stream))).select("pos", F.least("pos", "n_total").alias("seen"))
    hit = F.broadcast(probes).join(spans, F.expr("born <= seen and seen < died"), "left")
    return hit.groupBy("pos").agg(F.count("born").alias("entries"))
