"""Heavy items from approximate quantiles: a frequent item covers several neighbouring ones."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..params import Params


def quantile_heavy(stream: DataFrame, params: Params) -> DataFrame:
    """``item, points``: items at two or more of the quantiles that lie a quarter of the error apart.

    Items must be ordered numbers. An item above the support covers at least
    (s/eps')-1 of them; the estimate is ``points * eps' * N``.
    """
    step = float(params.error) / 4
    ranks = [i * step for i in range(1, math.floor(1 / step) + 1) if i * step <= 1]
    found = stream.filter("item is not null").agg(F.percentile_approx("item", F.array(*[F.lit(r) for r in ranks]), math.ceil(1 / step)).alias("q"))
    return found.select(F.explode("q").alias("item")).groupBy("item").agg(F.count("*").alias("points")).filter("points > 1")
