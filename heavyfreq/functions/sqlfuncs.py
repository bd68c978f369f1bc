"""The methods from SQL: table functions and temporary views."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.lossy import lossy_counts, report
from ..params import Params


@F.udtf(returnType="subset: array<int>")
class Subsets:
    """All non-empty subsets of up to ``most`` items of a sorted array."""

    def eval(self, items: list, most: int):
        todo = [([], 0)]
        while todo:
            head, at = todo.pop()
            for i in range(at, len(items or [])):
                now = [*head, items[i]]
                yield (now,)
                if len(now) < most:
                    todo.append((now, i + 1))


def register(spark: SparkSession) -> None:
    """Makes ``subsets(items, most)`` available to SQL (with LATERAL)."""
    spark.udtf.register("subsets", Subsets)


def publish(stream: DataFrame, params: Params, name: str) -> None:
    """Views ``<name>`` (the synopsis) and ``<name>_report`` (entries above the support) for SQL users."""
    synopsis = lossy_counts(stream, params)
    synopsis.createOrReplaceTempView(name)
    report(synopsis, stream.agg(F.count("*").alias("n_total")), params).createOrReplaceTempView(f"{name}_report")
