"""A training corpus from ``documents``: language, copies, near copies, benchmark leaks, token ids.

Each stage takes what its predecessor kept, as a table, and returns the columns
of ``documents``; the last one returns token ids and decoded text in place of
the text.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from heavyfreq.llm import language_id
from heavyfreq.llm.content_sort import kept_rows
from heavyfreq.llm.decontamination import contaminated_spans
from heavyfreq.llm.prefix_groups import similar_components
from heavyfreq.llm.queries import vocabulary
from heavyfreq.llm.shared import mark, release, shuffled, table, written
from heavyfreq.llm.word_bpe import encode_texts


def _whole(docs: DataFrame, *more: Column) -> DataFrame:
    """Rows as one column beside what an operator needs, so that no name of theirs meets one of its own."""
    return docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_row"), "text", *more)


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language is recognised; models are learned from the documents' own language labels.

    Documents whose text is null or has no letter go. Without any labelled text nothing can be told, and all documents
    with a letter stay. Rows that repeat are judged alike; an empty table gives an empty one.
    """
    models = language_id.fit(docs)
    if models is None:
        return docs.filter(F.col("text").cast("string").rlike(r"\p{L}"))
    return language_id.predict(_whole(docs), models).filter("not rejected").select("_row.*")


def exact_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts the row with the largest id; a null text counts as empty, a null id as the smallest.

    Rows equal in id and text stay or go together.
    """
    return kept_rows(docs)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near copies the document with the smallest id; texts without words have no copies.

    Rows are told apart by a hash of id and text, so a row does not stay because another one with its id does. A null id
    is the smallest; rows equal in id and text stay or go together.
    """
    row = F.xxhash64(F.coalesce(F.col("doc_id").cast("string"), F.lit("")), F.coalesce(F.col("text").cast("string"), F.lit("")))
    found = similar_components(docs.select(row.alias("doc_id"), "text"))
    named = docs.groupBy(row.alias("_node")).agg(F.min(F.coalesce(F.col("doc_id").cast("long"), F.lit(-(2**63)))).alias("_id"))
    groups = found.select(F.col("doc_id").alias("_node"), F.col("component_id").alias("_group")).join(shuffled(named), "_node")
    first = groups.groupBy("_group").agg(F.min(F.struct(F.col("_id").alias("i"), F.col("_node").alias("n"))).alias("first"))
    return docs.withColumn("_stay", row).join(shuffled(first.select(F.col("first.n").alias("_stay"))), "_stay", "left_semi").drop("_stay").select(*[F.col(f"`{c}`") for c in docs.columns])


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without any window of a benchmark item. A null text has no words and stays; without benchmark all stay."""
    found = contaminated_spans(_whole(docs), table(spark, sf_dir, "benchmark", "item_id", "text"))
    return found.filter(F.size("spans") == 0).select("_row.*")


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of each text (little-endian unsigned 32-bit), and the text that they decode to; a null text has none."""
    return encode_texts(docs, vocabulary())


STAGES = [("language_id", language), ("exact_dedup", exact_dedup), ("jaccard_join", near_dedup), ("decontamination", decontaminate), ("bpe", encode)]

ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``, each written to the shared folder and read again."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        began = mark()
        docs = written(stage(spark, docs, sf_dir), f"pipeline-{name}")
        release(spark, began, keep=f"/pipeline-{name}-")
    return docs
