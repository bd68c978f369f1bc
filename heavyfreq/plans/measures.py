"""Accuracy and cost of an answer against the truth."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..params import Params


def _against(out: DataFrame, truth: DataFrame, key: str) -> DataFrame:
    return truth.select(key, F.col("n").alias("true_n")).join(out, key, "full_outer").withColumn("true_n", F.coalesce("true_n", F.lit(0)))


def guarantee_report(out: DataFrame, truth: DataFrame, n: DataFrame, params: Params, key: str = "item") -> DataFrame:
    """One row about reported entries (``key, f``) against exact counts (``key, n``).

    ``missed``: true counts above sN that are not reported; ``below_floor``:
    reported below (s-eps)N; ``band_false_pos``: reported between; ``overcount``:
    estimates above the truth; ``too_far``: estimates more than eps N below it;
    ``reported`` and ``exact``: all reported, and those without any error.
    """
    s, e = params.support, params.error
    gap = s - e
    joined = _against(out.select(key, "f"), truth, key).crossJoin(F.broadcast(n))
    above, low = F.expr(f"true_n * {s.denominator} > {s.numerator} * n_total"), F.expr(f"true_n * {gap.denominator} < {gap.numerator} * n_total")
    shown = F.col("f").isNotNull()
    return joined.agg(
        F.count_if(above & ~shown).alias("missed"), F.count_if(shown & low).alias("below_floor"), F.count_if(shown & ~low & ~above).alias("band_false_pos"),
        F.count_if(shown & (F.col("f") > F.col("true_n"))).alias("overcount"), F.count_if(shown & F.expr(f"(true_n - f) * {e.denominator} > {e.numerator} * n_total")).alias("too_far"),
        F.count_if(shown).alias("reported"), F.count_if(shown & (F.col("f") == F.col("true_n"))).alias("exact"),
    )


def error_report(out: DataFrame, truth: DataFrame, key: str = "item") -> DataFrame:
    """One row: ``max_under, mean_under, zero_error_share`` of the entries of ``out`` (``key, f``)."""
    joined = truth.select(key, F.col("n").alias("true_n")).join(out.select(key, "f"), key)
    under = F.col("true_n") - F.col("f")
    return joined.agg(F.coalesce(F.max(under), F.lit(0)).alias("max_under"), F.round(F.coalesce(F.avg(under), F.lit(0.0)), 6).alias("mean_under"), F.round(F.coalesce(F.avg((under == 0).cast("int")), F.lit(1.0)), 6).alias("zero_error_share"))


def interval_report(synopsis: DataFrame, truth: DataFrame, n: DataFrame, params: Params, key: str = "item") -> DataFrame:
    """One row of violations: entries with f > truth, truth > f + delta, or delta > eps N, and absent keys above eps N (rounded up)."""
    e = params.error
    joined = _against(synopsis.select(key, "f", "delta"), truth, key).crossJoin(F.broadcast(n))
    shown = F.col("f").isNotNull()
    return joined.agg(
        F.count_if(shown & (F.col("f") > F.col("true_n"))).alias("over"), F.count_if(shown & (F.col("true_n") > F.col("f") + F.col("delta"))).alias("outside"),
        F.count_if(shown & F.expr(f"delta * {e.denominator} > {e.numerator} * n_total")).alias("wide"), F.count_if(~shown & F.expr(f"(true_n - 1) * {e.denominator} > {e.numerator} * n_total")).alias("lost"),
    )


def failure_rate(run: Callable[[int], DataFrame], truth: DataFrame, n: DataFrame, params: Params, seeds: list[int]) -> float:
    """Share of seeds for which a probabilistic method breaks a guarantee."""
    bad = 0
    for seed in seeds:
        r = guarantee_report(run(seed), truth, n, params).first()
        bad += bool(r["missed"] or r["below_floor"] or r["overcount"] or r["too_far"])
    return bad / len(seeds)


def timed(make: Callable[[], DataFrame]) -> tuple[float, int]:
    """Wall-clock seconds and rows of a whole run."""
    began = time.perf_counter()
    rows = make().count()
    return time.perf_counter() - began, rows
