"""Subsets of sorted arrays, as column expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def power_set(items: Column, kind: str = "int") -> Column:
    """All subsets, the empty one included, each sorted like ``items``."""
    start = F.array(F.array().cast(f"array<{kind}>"))
    return F.aggregate(items, start, lambda acc, x: F.concat(acc, F.transform(acc, lambda s: F.concat(s, F.array(x)))))


def proper_subsets(items: Column, kind: str = "int") -> Column:
    """Non-empty subsets but the set itself."""
    return F.filter(power_set(items, kind), lambda s: (F.size(s) > 0) & (F.size(s) < F.size(items)))


def one_less(items: Column) -> Column:
    """The subsets that lack one item."""
    places = F.sequence(F.lit(0), F.size(items) - 1)
    return F.transform(places, lambda i: F.filter(items, lambda x, j: j != i))


def combinations(items: Column, size: int) -> Column:
    """Sorted subsets of one size, grown item by item (no power set)."""
    out = F.transform(items, lambda x: F.array(x))
    for _ in range(size - 1):
        out = F.flatten(F.transform(out, lambda s: F.transform(F.filter(items, lambda x: x > F.element_at(s, -1)), lambda x: F.concat(s, F.array(x)))))
    return out
