"""Iceberg cubes: all cells of all groupings that hold enough rows."""

from __future__ import annotations

from itertools import combinations as choose

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..params import Params
from ..scratch import settled
from .itemsets import lossy_itemsets


def cube_exact(df: DataFrame, dims: list[str], least: int, total: str | None = None) -> DataFrame:
    """``dims`` (null where rolled up), ``gid, n`` and, if asked, ``total``.

    Rows are added up to the finest cells first, so that only those are taken to all groupings.
    """
    finest = df.groupBy(*dims).agg(F.count("*").alias("_n"), *([F.sum(total).alias("_v")] if total else []))
    aggs = [F.grouping_id().alias("gid"), F.sum("_n").alias("n")] + ([F.sum("_v").cast(finest.schema["_v"].dataType).alias("total")] if total else [])
    return finest.cube(*dims).agg(*aggs).filter(F.col("n") >= least)


def _begins(mark: str):
    return lambda x: F.startswith(x, F.lit(mark))


def _cells(items: Column, dims: list[str]) -> list[Column]:
    """One column a dimension from a cell's ``dim=value`` items, and the grouping id."""
    out = []
    for i, d in enumerate(dims):
        mark = f"{i}="
        hit = F.filter(items, _begins(mark))
        out.append(F.when(F.size(hit) > 0, F.element_at(hit, 1).substr(F.lit(len(mark) + 1), F.length(F.element_at(hit, 1)))).alias(d))
    gid = sum((F.when(F.exists(items, _begins(f"{i}=")), 0).otherwise(1 << (len(dims) - 1 - i)) for i in range(len(dims))), F.lit(0))
    return [*out, gid.cast("long").alias("gid")]


def cell_baskets(df: DataFrame, dims: list[str]) -> DataFrame:
    """A row of k dimensions as a set of k items ``place=value``; its subsets are the cells that it belongs to.

    Rows need their position as ``tid`` (``arrival.with_position`` gives one). Nulls of a dimension have no item.
    """
    if "tid" not in df.columns:
        raise ValueError("rows need positions from 1 on as column tid")
    items = F.array(*[F.concat(F.lit(f"{i}="), F.col(d).cast("string")) for i, d in enumerate(dims)])
    return df.select("tid", F.array_sort(F.filter(items, lambda x: x.isNotNull())).alias("items"))


def cube_approx(df: DataFrame, dims: list[str], params: Params, beta: int = 5) -> DataFrame:
    """``dims`` as text, ``gid, f, delta``: cells above the support and none below support - error, from one pass
    over rows with positions ``tid``. The grand total, which no error touches, is the cell of no dimension."""
    found = lossy_itemsets(cell_baskets(df, dims), params, beta=beta)
    gap = params.support - params.error
    n = df.agg(F.count("*").alias("n_total"))
    kept = found.crossJoin(F.broadcast(n)).filter(F.expr(f"f * {gap.denominator} >= {gap.numerator} * n_total")).select("itemset", "f", "delta")
    everything = n.filter("n_total > 0").select(F.array().cast("array<string>").alias("itemset"), F.col("n_total").alias("f"), F.lit(0).cast("long").alias("delta"))
    return kept.unionByName(everything).select(*_cells(F.col("itemset"), dims), "f", "delta")


def cube_two_pass(df: DataFrame, dims: list[str], params: Params, total: str, beta: int = 5) -> DataFrame:
    """Approximate cells first, then exact counts and sums of those only: ``dims`` as text, ``gid, n, total``."""
    cells = settled(cube_approx(df, dims, params, beta).select(*dims, "gid"))
    finest = [F.count("*").alias("_n"), F.sum(total).alias("_v")]
    # rows are read once; all coarser cells are sums of the finest ones
    text = settled(df.groupBy(*[F.col(d).cast("string").alias(d) for d in dims]).agg(*finest))
    kind = text.schema["_v"].dataType
    sums = [F.coalesce(F.sum("_n"), F.lit(0)).alias("n"), F.sum("_v").cast(kind).alias("total")]
    nothing = [F.lit(None).cast("string").alias(d) for d in dims]
    parts = [text.agg(*sums).filter("n > 0").select(*nothing, F.lit((1 << len(dims)) - 1).cast("long").alias("gid"), "n", "total")]
    for size in range(1, len(dims) + 1):
        for kept in choose(dims, size):
            gid = sum(1 << (len(dims) - 1 - i) for i, d in enumerate(dims) if d not in kept)
            wanted = cells.filter(F.col("gid") == gid).select(*kept)
            hit = text.join(wanted, list(kept), "left_semi").groupBy(*kept).agg(*sums)
            parts.append(hit.select(*[F.col(d) if d in kept else F.lit(None).cast("string").alias(d) for d in dims], F.lit(gid).cast("long").alias("gid"), "n", "total"))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    n = df.agg(F.count("*").alias("n_total"))
    s = params.support
    return out.crossJoin(F.broadcast(n)).filter(F.expr(f"n * {s.denominator} >= {s.numerator} * n_total")).drop("n_total")


def cube_bottom_up(df: DataFrame, dims: list[str], least: int) -> DataFrame:
    """``dims, gid, n``: from few dimensions to many; rows of a cell that is too small take no part in its refinements."""
    k = len(dims)
    everything = df.agg(F.count("*").alias("n")).filter(F.col("n") >= least)
    out = everything.select(*[F.lit(None).cast(df.schema[d].dataType).alias(d) for d in dims], F.lit((1 << k) - 1).cast("long").alias("gid"), "n")
    alive: dict[tuple[str, ...], DataFrame] = {(): df.select(*dims)}
    for size in range(1, k + 1):
        now: dict[tuple[str, ...], DataFrame] = {}
        for kept in choose(dims, size):
            rows = alive[kept[:-1]]
            counted = rows.groupBy(*kept).agg(F.count("*").alias("n")).filter(F.col("n") >= least)
            gid = sum(1 << (k - 1 - i) for i, d in enumerate(dims) if d not in kept)
            out = out.unionByName(counted.select(*[F.col(d) if d in kept else F.lit(None).cast(df.schema[d].dataType).alias(d) for d in dims], F.lit(gid).cast("long").alias("gid"), "n"))
            if kept[-1] != dims[-1]:
                now[kept] = rows.join(counted.select(*kept), list(kept), "left_semi")
        alive = now
    return out
