"""The experiments, re-expressed on the given tables: each returns a small table of measures."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import exact, iceberg, itemset_rivals, itemsets, lossy, sticky, word_pairs
from ..params import Params
from ..scratch import settled
from ..sources import tables
from . import bounds, measures


def _n(df: DataFrame) -> DataFrame:
    return df.agg(F.count("*").alias("n_total"))


def synopsis_sizes(spark: SparkSession, streams: dict[str, DataFrame], supports: list[str], delta: str = "0.0001") -> DataFrame:
    """Entries of both item methods against their worst cases, by support and stream (error a tenth of the support)."""
    rows = []
    for name, stream in streams.items():
        # positions are given once a stream, not once a method and support
        s = settled(stream)
        n = s.count()
        for support in supports:
            p = Params(support, None, delta)
            det, prob = lossy.lossy_counts(s, p).count(), sticky.sticky_counts(s, p).count()
            rows.append((name, support, n, det, prob, int(bounds.deterministic_entries(p, n)), int(bounds.sampling_entries(p))))
    return spark.createDataFrame(rows, "stream string, support string, n long, deterministic long, sticky long, deterministic_bound long, sticky_bound long")


def sizes_over_time(spark: SparkSession, stream: DataFrame, params: Params, points: list[int]) -> DataFrame:
    """``pos, deterministic, sticky``: entries after so many arrivals."""
    trace = lossy.entries_trace(stream, params, points)
    rows = [(p, sticky.sticky_counts(stream.filter(F.col("pos") <= p), params).count()) for p in points]
    return trace.join(spark.createDataFrame(rows, "pos long, sticky long"), "pos").withColumnRenamed("entries", "deterministic")


def itemset_times(baskets: DataFrame, settings: list[tuple[float, str, int]], max_len: int | None = None) -> DataFrame:
    """Seconds, sets and peak entries for each share of the stream, support and buffer bytes."""
    n, rows = baskets.count(), []
    for share, support, size in settings:
        part = baskets.filter(F.col("tid") <= int(n * share))
        p = Params(support)
        began = time.perf_counter()
        sets, trace = itemsets.traced_itemsets(part, p, buffer_bytes=size, max_len=max_len, final_prune=True)
        found = sets.count()
        took = time.perf_counter() - began
        # entries by batch are added up from what the pass has written, after its time was taken
        peak = trace.agg(F.max("entries")).first()[0]
        rows.append((share, support, size, round(took, 3), found, peak or 0, 16 * (peak or 0)))
    return baskets.sparkSession.createDataFrame(rows, "share double, support string, buffer long, seconds double, sets long, peak_entries long, peak_bytes long")


def pairs_by_support(baskets: DataFrame, percents: list[int]) -> DataFrame:
    """``percent, pairs``: word pairs in at least so many of a hundred baskets; one count of the pairs above the least support serves all."""
    n = baskets.count()
    found = word_pairs.frequent_word_pairs(baskets, -(-min(percents) * n // 100))
    counts = found.agg(*[F.count_if(F.col("n") * 100 >= s * n).alias(str(s)) for s in percents])
    return counts.select(F.explode(F.array(*[F.struct(F.lit(s).alias("percent"), F.col(str(s)).alias("pairs")) for s in percents])).alias("row")).select("row.*")


def against_candidates(spark: SparkSession, baskets: DataFrame, supports: list[str], beta: int = 5) -> DataFrame:
    """``support, exact_sets, missed``: sets of candidate generation, and those that the one-pass method does not report."""
    n = baskets.count()
    out = None
    for support in supports:
        p = Params(support)
        truth = itemset_rivals.apriori(baskets, -(-p.support.numerator * n // p.support.denominator)).select("itemset")
        found = lossy.report(itemsets.lossy_itemsets(baskets, p, beta=beta, final_prune=True), n, p).select("itemset", F.lit(1).alias("hit"))
        row = truth.join(found, "itemset", "left").agg(F.count("*").alias("exact_sets"), F.count_if(F.col("hit").isNull()).alias("missed")).select(F.lit(support).alias("support"), "exact_sets", "missed")
        out = row if out is None else out.unionByName(row)
    return out


def times_against_candidates(baskets: DataFrame, supports: list[str], small: int, large: int) -> list[dict]:
    """Seconds of candidate generation, and of the one-pass method with a small and a large buffer; for ``bench.py``."""
    n = baskets.count()
    rows = []
    for support in supports:
        p = Params(support)
        least = -(-p.support.numerator * n // p.support.denominator)
        took = {"support": support, "candidates_s": measures.timed(lambda least=least: itemset_rivals.apriori(baskets, least))[0]}
        for name, size in (("small_s", small), ("large_s", large)):
            took[name] = measures.timed(lambda p=p, size=size: itemsets.lossy_itemsets(baskets, p, buffer_bytes=size, final_prune=True))[0]
        rows.append({k: v if isinstance(v, str) else round(v, 3) for k, v in took.items()})
    return rows


def passes(spark: SparkSession, baskets: DataFrame, params: Params, buffers: list[int]) -> DataFrame:
    """``buffer_bytes, batches, passes`` of the one-pass method."""
    rows = [itemsets.plan_batches(baskets, params, buffer_bytes=b).agg(F.count("*").alias("batches")).select(F.lit(b).cast("long").alias("buffer_bytes"), "batches", F.lit(1).cast("long").alias("passes")) for b in buffers]
    out = rows[0]
    for r in rows[1:]:
        out = out.unionByName(r)
    return out


def failures(stream: DataFrame, params: Params, seeds: list[int]) -> DataFrame:
    """``seed, missed, reported`` of the sampling method."""
    truth, n, out = exact.exact_counts(stream), _n(stream), None
    for seed in seeds:
        got = lossy.report(sticky.sticky_counts(stream, params, seed), n, params)
        row = measures.guarantee_report(got, truth, n, params).select(F.lit(seed).cast("long").alias("seed"), "missed", "reported")
        out = row if out is None else out.unionByName(row)
    return out


def itemset_errors(spark: SparkSession, baskets: DataFrame, params: Params, beta: int, max_len: int | None = None) -> DataFrame:
    """Undercounts of reported sets, in the given order and sorted by first item."""
    key = lambda df: df.withColumn("item", F.array_join(F.col("itemset").cast("array<string>"), ","))
    truth = settled(key(itemset_rivals.apriori(baskets, 1, max_len)))
    ordered = settled(tables.numbered(baskets.filter(F.size("items") > 0).withColumn("first", F.get("items", 0)), ["first", "tid"], F.col("first")))
    out = None
    for name, b in (("given", baskets), ("sorted", ordered)):
        reported = lossy.report(itemsets.lossy_itemsets(b, params, beta=beta, max_len=max_len), _n(b), params)
        row = measures.error_report(key(reported), truth).withColumn("order", F.lit(name))
        out = row if out is None else out.unionByName(row)
    return out


def pairs_head_to_head(spark: SparkSession, baskets: DataFrame, least: int, params: Params, beta: int) -> DataFrame:
    """``method, pairs``: pairs above the support, and those that the one-pass method and hashing in two passes find."""
    found = {
        "one pass": lossy.report(word_pairs.approximate_word_pairs(baskets, params, beta=beta, final_prune=True), _n(baskets), params).filter("level = 1").select(F.get("itemset", 0).alias("a"), F.get("itemset", 1).alias("b")),
        "hashed": iceberg.pairs_hash_filtered(baskets, least),
    }
    truth = settled(word_pairs.frequent_word_pairs(baskets, least).select("a", "b"))
    out = truth.agg(F.count("*").alias("pairs")).select(F.lit("exact").alias("method"), "pairs")
    for name, df in found.items():
        out = out.unionByName(truth.join(df, ["a", "b"], "left_semi").agg(F.count("*").alias("pairs")).select(F.lit(name).alias("method"), "pairs"))
    return out


def counter_occupancy(stream: DataFrame, params: Params) -> DataFrame:
    """One row: entries of the deterministic synopsis beside the slots that fixed counters reserve, and items above the error."""
    held = lossy.lossy_counts(stream, params).agg(F.count("*").alias("entries"))
    n, e = _n(stream), params.error
    above = exact.exact_counts(stream).crossJoin(F.broadcast(n)).agg(F.count_if(F.expr(f"n * {e.denominator} > {e.numerator} * n_total")).alias("above"))
    return held.crossJoin(above).withColumn("slots", F.lit(params.width))
