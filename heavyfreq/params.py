"""Thresholds of a frequency query, as exact integers."""

from __future__ import annotations

import math
from dataclasses import dataclass
from fractions import Fraction


def _fraction(x) -> Fraction:
    return x if isinstance(x, Fraction) else Fraction(str(x))


@dataclass(frozen=True)
class Params:
    """Support ``s``, error ``eps`` < ``s`` and, for probabilistic methods, failure probability ``delta``."""

    support: Fraction
    error: Fraction
    delta: Fraction | None = None

    def __init__(self, support, error=None, delta=None):
        s = _fraction(support)
        e = s / 10 if error is None else _fraction(error)
        d = None if delta is None else _fraction(delta)
        if not 0 < e < s < 1:
            raise ValueError("0 < error < support < 1 must hold")
        if d is not None and not 0 < d < 1:
            raise ValueError("0 < delta < 1 must hold")
        object.__setattr__(self, "support", s)
        object.__setattr__(self, "error", e)
        object.__setattr__(self, "delta", d)

    @property
    def width(self) -> int:
        """Arrivals a bucket."""
        return math.ceil(1 / self.error)

    def buckets(self, n: int) -> int:
        """Complete buckets among ``n`` arrivals."""
        return n // self.width

    def report_at(self, n: int, support=None) -> int:
        """Least estimated count that is reported after ``n`` arrivals."""
        s = self.support if support is None else _fraction(support)
        if s <= self.error:
            raise ValueError("a synopsis answers only thresholds above its error")
        return math.ceil((s - self.error) * n)

    def support_at(self, n: int) -> Fraction:
        return self.support * n

    def floor_at(self, n: int) -> int:
        return math.floor(self.error * n)

    @property
    def sticky_t(self) -> int:
        """Arrivals that half of the first sampling epoch holds."""
        if self.delta is None:
            raise ValueError("delta is needed")
        return math.ceil(math.log(float(1 / (self.support * self.delta))) / float(self.error))
