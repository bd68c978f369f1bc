"""Exact counts: the truth that all methods are measured against."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def exact_counts(stream: DataFrame) -> DataFrame:
    return stream.filter("item is not null").groupBy("item").agg(F.count("*").alias("n"))


def verify_exact(stream: DataFrame, candidates: DataFrame, at_least: DataFrame | None = None, share=None) -> DataFrame:
    """Exact counts of candidate items in a second pass; with ``share`` only those above that part of the stream."""
    counted = exact_counts(stream.join(candidates.select("item"), "item", "left_semi"))
    if share is None:
        return counted
    n = stream.agg(F.count("*").alias("n_total"))
    return counted.crossJoin(F.broadcast(n)).filter(F.expr(f"n * {share.denominator} > {share.numerator} * n_total")).select("item", "n")


def top_k(stream: DataFrame, k: int) -> DataFrame:
    """The k most frequent items; ties go to the smaller item."""
    return exact_counts(stream).orderBy(F.desc("n"), F.asc("item")).limit(k)


def top_k_of_synopsis(synopsis: DataFrame, k: int) -> DataFrame:
    """The k entries with the largest estimates; ``certain`` where no entry left out can have occurred as often."""
    kept = synopsis.orderBy(F.desc("f"), F.asc("item")).limit(k)
    rest = synopsis.join(kept.select("item"), "item", "left_anti").agg(F.coalesce(F.max(F.col("f") + F.col("delta")), F.lit(0)).alias("most"))
    return kept.crossJoin(F.broadcast(rest)).select("item", "f", "delta", (F.col("f") >= F.col("most")).alias("certain"))
