"""Worst-case sizes of the synopses, from the parameters alone."""

from __future__ import annotations

import math

from ..params import Params


def sampling_entries(p: Params) -> float:
    """Expected entries of the sticky sample, whatever the stream's length."""
    return 2 / float(p.error) * math.log(1 / float(p.support * p.delta))


def deterministic_entries(p: Params, n: int) -> float:
    """Entries of the bucketed counter after ``n`` arrivals."""
    return max(1.0, math.log(max(math.e, float(p.error) * n))) / float(p.error)


def uniform_sample(p: Params, constant: float = 1.0) -> float:
    """Arrivals in a uniform sample of the same accuracy."""
    return constant / float(p.error) ** 2 * math.log(1 / float(p.delta))


def quantile_entries(p: Params, n: int) -> float:
    """Entries of a quantile summary of a quarter of the error."""
    e = float(p.error) / 4
    return math.log(max(math.e, 2 * e * n)) / (2 * e)


def fixed_counters(p: Params) -> int:
    return p.width


def fixed_subset_counters(p: Params, size: int, subset: int = 3) -> int:
    return p.width * math.comb(size, subset)


def bounds(p: Params, n: int, size: int = 10) -> list[tuple[str, int]]:
    """All bounds by name, rounded up."""
    rows = [("deterministic", deterministic_entries(p, n)), ("fixed counters", fixed_counters(p)), ("fixed triple counters", fixed_subset_counters(p, size)), ("quantile summary", quantile_entries(p, n))]
    if p.delta is not None:
        rows += [("sticky", sampling_entries(p)), ("uniform sample", uniform_sample(p))]
    return [(k, math.ceil(v)) for k, v in sorted(rows)]
