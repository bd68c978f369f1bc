"""Pairs of words that occur together in many documents."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.text import without_stop_words
from ..params import Params
from .iceberg import item_pairs
from .itemsets import lossy_itemsets


def frequent_word_pairs(baskets: DataFrame, least: int, languages: list[str] | None = None) -> DataFrame:
    """``a, b, n``, exactly: words in too few documents are taken out before pairs are formed."""
    if languages is not None:
        baskets = baskets.withColumn("items", without_stop_words(F.col("items"), *languages))
    words = baskets.select("tid", F.explode("items").alias("w"))
    kept = words.groupBy("w").agg(F.count("*").alias("n")).filter(F.col("n") >= least).select("w")
    thin = words.join(kept, "w").groupBy("tid").agg(F.array_sort(F.collect_list("w")).alias("items"))
    return item_pairs(thin).groupBy("a", "b").agg(F.count("*").alias("n")).filter(F.col("n") >= least)


def approximate_word_pairs(baskets: DataFrame, params: Params, beta: int | None = None, buffer_bytes: int | None = None, **options) -> DataFrame:
    """``itemset, f, delta, level`` of words and pairs, in one pass (``tid`` must be positions)."""
    return lossy_itemsets(baskets, params, beta=beta, buffer_bytes=buffer_bytes, max_len=2, **options)
