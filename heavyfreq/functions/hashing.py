"""Deterministic randomness that every engine computes alike."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def u32(*parts) -> Column:
    """A 32-bit uniform from the MD5 of the parts joined by colons (seed first)."""
    text = F.concat_ws(":", *[p.cast("string") if isinstance(p, Column) else F.lit(str(p)) for p in parts])
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 8), 16, 10).cast("long")


def bit_length(x: Column) -> Column:
    """Binary digits of a non-negative integer; none for zero."""
    return F.when(x == 0, 0).otherwise(F.length(F.bin(x)))


def cell(seed: int, key: Column, cells: int) -> Column:
    """A hash cell of a key given as text."""
    return u32(seed, key) % cells
