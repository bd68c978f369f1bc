"""Probabilistic counting by a sticky sample.

Randomness is a hash of seed and position, so that a task that is run again
tosses the same coins.  Rates double, so samples are nested: an arrival is
sampled at rate r when its uniform lies below 2**32 / r.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import bit_length, u32
from ..params import Params

_FULL = 1 << 32


def epoch_at(pos: Column, t: int) -> Column:
    """Doublings of the sampling rate up to a position: none up to 2t, one up to 4t, two up to 8t ..."""
    return bit_length(F.floor((pos + (2 * t - 1)) / (2 * t)) - 1)


def rate_at(pos: Column, t: int) -> Column:
    return F.call_function("shiftleft", F.lit(1).cast("long"), epoch_at(pos, t).cast("int"))


def tosses(u: Column) -> Column:
    """Unsuccessful tosses of a fair coin before the first success, from a 32-bit uniform."""
    return F.lit(32) - F.length(F.bin(u))


def _sampled(u: Column, epoch: Column) -> Column:
    return F.call_function("shiftleft", u, epoch.cast("int")) < _FULL


def sticky_counts(stream: DataFrame, params: Params, seed: int = 42, resample: str = "exact") -> DataFrame:
    """``item, f`` after the whole stream (``pos, item``).

    "exact" gives the state as if the final rate had held from the start: items
    count from their first sampled arrival on. "fair" diminishes each entry by
    fair coin tosses whenever the rate doubles, and drops it at zero.
    """
    t = params.sticky_t
    rows = stream.filter("item is not null").select("pos", "item", u32(seed, F.col("pos")).alias("u"))
    n = stream.agg(F.count("*").alias("n_total"))
    last = epoch_at(F.col("n_total"), t)
    if resample == "exact":
        hit = rows.crossJoin(F.broadcast(n)).filter(_sampled(F.col("u"), last))
        start = hit.groupBy("item").agg(F.min("pos").alias("start"))
        # about 2t rows are expected, whatever the stream's length; the planner measures them
        held = rows.join(start, "item").filter("pos >= start")
        return held.groupBy("item").agg(F.count("*").alias("f"))
    if resample != "fair":
        raise ValueError("resample is 'exact' or 'fair'")
    at = rows.withColumn("e", epoch_at(F.col("pos"), t).cast("int"))
    first = at.filter(_sampled(F.col("u"), F.col("e"))).groupBy("item", "e").agg(F.min("pos").alias("first"))
    epochs = at.join(first, ["item", "e"], "left").groupBy("item", "e").agg(F.count("*").alias("c"), F.count_if(F.col("pos") >= F.col("first")).alias("a"))
    per = epochs.groupBy("item").agg(F.map_from_entries(F.collect_list(F.struct("e", F.struct("c", "a")))).alias("m"))
    steps = F.sequence(F.lit(0), last.cast("int"))

    def fold(f: Column, e: Column) -> Column:
        lost = F.when(e > 0, tosses(u32(seed, F.col("item"), e))).otherwise(0)
        left = F.greatest(f - lost, F.lit(0).cast("long"))
        here = F.col("m")[e]
        return F.when(left > 0, left + F.coalesce(here["c"], F.lit(0))).otherwise(F.coalesce(here["a"], F.lit(0)))

    out = per.crossJoin(F.broadcast(n)).select("item", F.aggregate(steps, F.lit(0).cast("long"), fold).alias("f"))
    return out.filter("f > 0")


def sample_and_hold(stream: DataFrame, rate_log2: int, seed: int = 42) -> DataFrame:
    """Sampling at one fixed rate 2**-k; a sampled item is counted from then on."""
    rows = stream.filter("item is not null").select("pos", "item", u32(seed, F.col("pos")).alias("u"))
    start = rows.filter(_sampled(F.col("u"), F.lit(rate_log2))).groupBy("item").agg(F.min("pos").alias("start"))
    return rows.join(start, "item").filter("pos >= start").groupBy("item").agg(F.count("*").alias("f"))
