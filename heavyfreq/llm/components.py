"""Connected components of a link table, by alternating star contractions."""

from __future__ import annotations

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from .shared import shuffled, written


def _contract(links: DataFrame, large: bool) -> DataFrame:
    """Re-hangs links (a > b) on the smallest neighbour: of larger neighbours, or of the node and its smaller ones."""
    both = links.select(F.col("a").alias("u"), F.col("b").alias("v"))
    if large:
        both = both.union(links.select(F.col("b").alias("u"), F.col("a").alias("v")))
    least = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
    hung = both.join(shuffled(least), "u")
    if large:
        out = hung.filter("v > u").select(F.col("v").alias("a"), F.col("m").alias("b"))
    else:
        out = hung.filter("v <> m").select(F.col("v").alias("a"), F.col("m").alias("b")).union(least.select(F.col("u").alias("a"), F.col("m").alias("b")))
    return out.filter("a <> b").distinct()  # else all links of a node may have become the same one


def components(links: DataFrame) -> DataFrame:
    """``node, component`` for every node of ``links`` (columns ``a``, ``b`` of an orderable type); the component is its smallest node.

    Links may repeat, point either way or at themselves; an empty table gives an
    empty result. ``links`` is read more than once: give a table. Each round
    ends in a table of the shared folder; rounds grow with the logarithm of the
    longest chain. Only a count and a checksum, taken while a round is written,
    reach the driver.
    """
    now, state = links.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).filter("a <> b"), None
    while True:
        seen = Observation()
        contracted = _contract(_contract(now, True), False)
        now = written(contracted.observe(seen, F.count("*").alias("n"), F.sum(F.hash("a", "b").cast("decimal(20,0)")).alias("total")), "links")
        if seen.get == state or not seen.get["n"]:
            break
        state = seen.get
    return now.select(F.col("a").alias("node"), F.col("b").alias("component")).union(now.select("b", "b").distinct())
