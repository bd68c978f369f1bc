"""Vectorised text primitives on Arrow string columns.

Texts stay in Arrow's own layout (one byte buffer plus offsets).  Splitting,
lower-casing and hashing touch that buffer with whole-array numpy operations,
so that no Python object is made per word.  UTF-8 keeps every byte of a
non-ASCII character at 0x80 or above, which makes byte classes exact for all
word definitions used here.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

U64 = np.uint64
_M1, _M2, _M3 = U64(0xBF58476D1CE4E5B9), U64(0x94D049BB133111EB), U64(0x9E3779B97F4A7C15)
_KEEP = np.array([0] + [(1 << (8 * n)) - 1 for n in range(1, 9)], dtype=U64)

#: ASCII lower-casing as a byte map; other bytes stay.
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def byte_class(outside: list[tuple[int, int]]) -> np.ndarray:
    """A 256-entry table, true for bytes that lie in none of the closed ranges."""
    table = np.ones(256, dtype=bool)
    for lo, hi in outside:
        table[lo : hi + 1] = False
    return table


#: Words are runs of anything but ASCII white space.
SPACED_WORD = byte_class([(0x20, 0x20), (0x09, 0x0D)])
#: Words are runs of ASCII digits, lower-case ASCII letters and non-ASCII characters.
PLAIN_WORD = byte_class([(0x00, 0x2F), (0x3A, 0x60), (0x7B, 0x7F)])
#: Runs of ASCII letters and non-ASCII characters.
LETTER_WORD = byte_class([(0x00, 0x40), (0x5B, 0x60), (0x7B, 0x7F)])


def mix(x: np.ndarray) -> np.ndarray:
    """Finalises 64-bit values so that all bits depend on all bits."""
    x = (x ^ (x >> U64(30))) * _M1
    x = (x ^ (x >> U64(27))) * _M2
    return x ^ (x >> U64(31))


def slices(batch: pa.RecordBatch, column: str, limit: int = 8 << 20) -> Iterator[pa.RecordBatch]:
    """Cuts a batch into runs of rows whose texts hold at most ``limit`` bytes (one row at least)."""
    if not batch.num_rows:
        return
    arr = batch.column(column)
    sizes = np.nan_to_num(pc.binary_length(arr).to_numpy(zero_copy_only=False).astype(float))
    total = np.cumsum(sizes)
    at = 0
    while at < batch.num_rows:
        base = total[at - 1] if at else 0.0
        stop = max(at + 1, int(np.searchsorted(total, base + limit, side="right")))
        yield batch.slice(at, stop - at)
        at = stop


def raw(arr: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets (one more than rows) of a string column; null counts as empty."""
    if arr.null_count:
        arr = pc.fill_null(arr, "")
    width = np.int64 if pa.types.is_large_string(arr.type) or pa.types.is_large_binary(arr.type) else np.int32
    _, offsets, data = arr.buffers()
    if len(arr) == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    at = np.frombuffer(offsets, dtype=width)[arr.offset : arr.offset + len(arr) + 1].astype(np.int64)
    body = np.frombuffer(data, dtype=np.uint8)[at[0] : at[-1]] if data is not None else np.zeros(0, np.uint8)
    return body, at - at[0]


class Words(NamedTuple):
    """Words of some texts, in order: byte range, text index, and 64-bit hash."""

    start: np.ndarray
    stop: np.ndarray
    text: np.ndarray
    hash: np.ndarray
    #: Index of the first word of each text, and one past the last at the end.
    first: np.ndarray


def split(body: np.ndarray, offsets: np.ndarray, inside: np.ndarray, hashed: bool = True) -> Words:
    """Maximal runs of bytes of the class ``inside``; runs never span two texts."""
    n = len(body)
    on = inside[body]
    edge = offsets[(offsets > 0) & (offsets < n)]
    before = np.zeros(n, dtype=bool)
    before[1:] = on[:-1]
    before[edge] = False
    start = np.flatnonzero(on & ~before)
    after = np.zeros(n, dtype=bool)
    after[:-1] = on[1:]
    after[edge - 1] = False
    stop = np.flatnonzero(on & ~after) + 1
    first = np.searchsorted(start, offsets)
    text = np.repeat(np.arange(len(offsets) - 1), np.diff(first))
    return Words(start, stop, text, hash_ranges(body, start, stop) if hashed else np.zeros(0, U64), first)


def hash_ranges(body: np.ndarray, start: np.ndarray, stop: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each byte range, eight bytes a step."""
    padded = np.zeros(len(body) // 8 * 8 + 24, dtype=np.uint8)
    padded[: len(body)] = body
    cells = padded.view("<u8")
    left = stop - start
    out = mix(left.astype(U64) * _M3)
    at, who = start, None
    while True:
        q, k = at >> 3, ((at & 7) << 3).astype(U64)
        word = (cells[q] >> k) | ((cells[q + 1] << U64(1)) << (U64(63) - k))
        word &= _KEEP[np.minimum(left, 8)]
        if who is None:
            out = mix(out ^ (word * _M3))
            who = np.flatnonzero(left > 8)
        else:
            out[who] = mix(out[who] ^ (word * _M3))
            who = who[left > 8]
        if not len(who):
            return out
        more = left > 8
        at, left = at[more] + 8, left[more] - 8


def combine(parts: list[np.ndarray], salt: int = 0) -> np.ndarray:
    """Order-dependent hash of aligned hash arrays."""
    out = np.full(len(parts[0]), salt, dtype=U64)
    for p in parts:
        out = mix(out * _M3 + p)
    return out


def sorted_counts(values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct values in order, and how often each occurs."""
    if not len(values):
        return values, np.zeros(0, np.int64)
    ordered = np.sort(values)
    at = np.flatnonzero(np.concatenate(([True], ordered[1:] != ordered[:-1])))
    return ordered[at], np.diff(np.append(at, len(ordered)))


def runs(ordered: np.ndarray) -> np.ndarray:
    """Start of each run of equal neighbours, and the length at the end."""
    if not len(ordered):
        return np.zeros(1, np.int64)
    return np.append(np.flatnonzero(np.concatenate(([True], ordered[1:] != ordered[:-1]))), len(ordered))


class HashIndex:
    """Distinct 64-bit hashes in order, found through a directory of their top bits."""

    def __init__(self, hashes: np.ndarray):
        self.hashes = np.asarray(hashes, dtype=U64)
        self.bits = max(1, int(len(self.hashes)).bit_length())
        edges = np.arange(1 << self.bits, dtype=U64) << U64(64 - self.bits)
        self.first = np.append(np.searchsorted(self.hashes, edges), len(self.hashes)).astype(np.int32)
        self.depth = int(np.diff(self.first).max(initial=0))

    def find(self, wanted: np.ndarray) -> np.ndarray:
        """Position of each wanted hash, or -1."""
        out = np.full(len(wanted), -1, dtype=np.int32)
        if not len(self.hashes) or not len(wanted):
            return out
        cell = (wanted >> U64(64 - self.bits)).astype(np.int64)
        at, end = self.first[cell], self.first[cell + 1]
        who = np.flatnonzero(at < end)
        at, end, want = at[who], end[who], wanted[who]
        while len(who):
            hit = self.hashes[at] == want
            out[who[hit]] = at[hit]
            go = ~hit & (at + 1 < end)
            who, at, end, want = who[go], at[go] + 1, end[go], want[go]
        return out
