"""Joins whose key has a few very frequent values."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def salted_join(large: DataFrame, small: DataFrame, key: str, how: str = "inner", tasks: int = 16) -> DataFrame:
    """``large`` joined with ``small`` on ``key``; rows of keys with more than a ``tasks``-th of all rows are dealt over as many tasks.

    There are fewer than ``tasks`` such keys, whatever the size: their list goes to all tasks, and only their rows of
    ``small`` are repeated. ``how`` is "inner" or "left".
    """
    if how not in ("inner", "left"):
        raise ValueError("how is 'inner' or 'left'")
    counts = large.groupBy(key).agg(F.count("*").alias("_n"))
    total = counts.agg(F.sum("_n").alias("_all"))
    hot = F.broadcast(counts.filter(F.col(key).isNotNull()).crossJoin(F.broadcast(total)).filter(F.col("_n") * tasks > F.col("_all")).select(F.col(key).alias("_hot")))
    dealt = large.join(hot, F.col(key) == F.col("_hot"), "left")
    names = [F.col(f"`{c}`") for c in large.columns]
    salt = F.when(F.col("_hot").isNotNull(), F.pmod(F.monotonically_increasing_id(), F.lit(tasks)).cast("int")).otherwise(0)
    dealt = dealt.select(*names, salt.alias("_salt"))
    every = F.when(F.col("_hot").isNotNull(), F.sequence(F.lit(0), F.lit(tasks - 1))).otherwise(F.array(F.lit(0)))
    spread = small.join(hot, F.col(key) == F.col("_hot"), "left").select(*[F.col(f"`{c}`") for c in small.columns], F.explode(every).alias("_salt"))
    return dealt.join(spread, [key, "_salt"], how).drop("_salt")
