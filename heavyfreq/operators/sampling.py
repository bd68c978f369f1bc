"""Uniform samples of a stream: the rivals that forget most arrivals."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import u32
from ..params import Params


def sample_size(params: Params, constant: float = 1.0) -> int:
    return math.ceil(constant / float(params.error) ** 2 * math.log(1 / float(params.delta)))


def reservoir(stream: DataFrame, size: int, seed: int = 42) -> DataFrame:
    """A uniform sample of fixed size: the arrivals with the smallest hashed priorities (mergeable, any order)."""
    return stream.filter("item is not null").withColumn("u", u32(seed, F.col("pos"))).orderBy("u", "pos").limit(size)


def reservoir_counts(stream: DataFrame, size: int, seed: int = 42) -> DataFrame:
    """``item, f``: counts inside the sample."""
    return reservoir(stream, size, seed).groupBy("item").agg(F.count("*").alias("f"))


def sampled_counts(stream: DataFrame, size: int, seed: int = 42) -> DataFrame:
    """``item, f, estimate``: counts scaled up to the stream (rounded down)."""
    n = stream.agg(F.count("*").alias("n_total"))
    got = reservoir_counts(stream, size, seed)
    held = got.agg(F.sum("f").alias("held"))
    return got.crossJoin(F.broadcast(n)).crossJoin(F.broadcast(held)).select("item", "f", F.expr("f * n_total div held").alias("estimate"))


def concise_counts(stream: DataFrame, entries: int, seed: int = 42) -> DataFrame:
    """A sample kept as (item, count) pairs: the highest halving of the rate that leaves at most ``entries`` items.

    ``item, f, level``; arrivals count whose uniform lies below 2**(32 - level).
    """
    rows = stream.filter("item is not null").select("item", u32(seed, F.col("pos")).alias("u"))
    # an item belongs to all levels up to that of its smallest uniform
    lowest = rows.groupBy("item").agg(F.min("u").alias("u")).select((F.lit(32) - F.when(F.col("u") == 0, 0).otherwise(F.length(F.bin("u")))).alias("top"))
    tops = lowest.groupBy("top").agg(F.count("*").alias("m"))
    levels = tops.sparkSession.range(0, 33).select(F.col("id").cast("int").alias("level"))
    fits = levels.join(F.broadcast(tops), F.expr("top >= level"), "left").groupBy("level").agg(F.coalesce(F.sum("m"), F.lit(0)).alias("held")).filter(F.col("held") <= entries)
    level = fits.agg(F.min("level").alias("level"))
    kept = rows.crossJoin(F.broadcast(level)).filter("shiftleft(u, level) < 4294967296")
    return kept.groupBy("item", "level").agg(F.count("*").alias("f")).select("item", "f", "level")


def stratified(df: DataFrame, column: str, fractions: dict, seed: int = 42) -> DataFrame:
    return df.sampleBy(column, fractions, seed)
