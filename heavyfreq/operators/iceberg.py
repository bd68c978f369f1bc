"""Iceberg queries: groups of at least a given size, exactly and approximately."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import cell
from ..params import Params
from .lossy import merge_synopses, partial_synopses, report


def iceberg_exact(df: DataFrame, keys: list[str], least: int, count: str | None = None) -> DataFrame:
    """``keys, n``: groups with at least ``least`` non-null values of ``count`` (rows without it)."""
    return df.groupBy(*keys).agg(F.count(count or F.lit(1)).alias("n")).filter(F.col("n") >= least)


def iceberg_approx(df: DataFrame, keys: list[str], params: Params) -> DataFrame:
    """``keys, f, delta`` of all groups above the support (none below support - error), in one pass of one task-local synopsis each."""
    keyed = df.select(F.struct(*keys).alias("item"))
    parts, totals = partial_synopses(keyed, "item", params)
    n = totals.agg(F.sum("n_rows").alias("n_total"))
    return report(merge_synopses(parts, totals), n, params).select("item.*", "f", "delta")


def _key_text(keys: list[str]) -> Column:
    return F.concat_ws("|", *[F.col(k).cast("string") for k in keys])


def heavy_cells(df: DataFrame, keys: list[str], least: int, cells: int, seed: int) -> DataFrame:
    """``cell``: hash cells that at least ``least`` rows fall into. At most rows/least of them."""
    return df.groupBy(cell(seed, _key_text(keys), cells).alias("cell")).agg(F.count("*").alias("_n")).filter(F.col("_n") >= least).select("cell")


def iceberg_hash_two_pass(df: DataFrame, keys: list[str], least: int, cells: int = 1 << 16, rounds: int = 1) -> DataFrame:
    """``keys, n``, exactly: coarse counters of hash cells in a first pass, exact counts of what passes in the second.

    With more rounds a group must fall into heavy cells under each of several hashes.
    """
    passing = df
    for r in range(rounds):
        # the bitmap of the classical method: no more rows than there are cells
        heavy = heavy_cells(df, keys, least, cells, r + 1)
        passing = passing.withColumn("cell", cell(r + 1, _key_text(keys), cells)).join(F.broadcast(heavy), "cell", "left_semi").drop("cell")
    return iceberg_exact(passing, keys, least)


def multistage_filter(df: DataFrame, keys: list[str], least: int, cells: int = 1 << 8, stages: int = 2) -> DataFrame:
    """``keys``: groups whose hashed counters reach ``least`` in all stages (a superset of the heavy ones)."""
    distinct = df.select(*keys).distinct()
    for r in range(stages):
        heavy = heavy_cells(df, keys, least, cells, r + 1)
        distinct = distinct.withColumn("cell", cell(r + 1, _key_text(keys), cells)).join(F.broadcast(heavy), "cell", "left_semi").drop("cell")
    return distinct


def pairs_hash_filtered(baskets: DataFrame, least: int, cells: int = 1 << 16) -> DataFrame:
    """``a, b, n``: pairs in at least ``least`` baskets. Pairs are hashed while single items are counted;
    in the second pass only pairs of frequent items in heavy cells are counted."""
    single = baskets.select(F.explode("items").alias("item")).groupBy("item").agg(F.count("*").alias("n")).filter(F.col("n") >= least).select("item")
    pairs = item_pairs(baskets)
    hashed = pairs.withColumn("cell", cell(1, F.concat_ws("|", "a", "b"), cells))
    heavy = hashed.groupBy("cell").agg(F.count("*").alias("_n")).filter(F.col("_n") >= least).select("cell")
    passing = hashed.join(F.broadcast(heavy), "cell", "left_semi")
    passing = passing.join(single.withColumnRenamed("item", "a"), "a", "left_semi").join(single.withColumnRenamed("item", "b"), "b", "left_semi")
    return passing.groupBy("a", "b").agg(F.count("*").alias("n")).filter(F.col("n") >= least)


def item_pairs(baskets: DataFrame) -> DataFrame:
    """``a, b`` of every pair of items of every basket, a before b."""
    first = baskets.select("items", F.posexplode("items").alias("i", "a"))
    return first.select("a", F.explode(F.slice("items", F.col("i") + 2, F.size("items"))).alias("b"))


def heavy_flows(df: DataFrame, src: str, dst: str, params: Params) -> DataFrame:
    """``src, dst, f, delta``: pairs that make up the support's share of the traffic."""
    return iceberg_approx(df.select(F.col(src).alias("src"), F.col(dst).alias("dst")), ["src", "dst"], params)
