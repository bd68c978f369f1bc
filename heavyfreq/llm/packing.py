"""Numpy arrays as compact binary cells, for shuffles of many small numbers."""

from __future__ import annotations

import struct

import numpy as np
import zstandard


def pack(*arrays: np.ndarray) -> bytes:
    """Byte planes of each array, compressed together; ascending data shrink most when passed as ``deltas``."""
    head, planes = [], []
    for a in arrays:
        a = np.ascontiguousarray(a)
        head.append(struct.pack("<2sq", a.dtype.str[1:].encode(), len(a)))
        planes.append(a.view(np.uint8).reshape(len(a), a.dtype.itemsize).T.tobytes() if len(a) else b"")
    body = b"".join(planes)
    return struct.pack("<Bq", len(arrays), len(body)) + b"".join(head) + zstandard.ZstdCompressor(level=1).compress(body)


def unpack(cell: bytes) -> list[np.ndarray]:
    count, size = struct.unpack_from("<Bq", cell)
    at = struct.calcsize("<Bq")
    kinds = []
    for _ in range(count):
        kind, n = struct.unpack_from("<2sq", cell, at)
        kinds.append((np.dtype("<" + kind.decode()), n))
        at += struct.calcsize("<2sq")
    body = np.frombuffer(zstandard.ZstdDecompressor().decompress(cell[at:], max_output_size=size), dtype=np.uint8) if size else np.zeros(0, np.uint8)
    out, pos = [], 0
    for kind, n in kinds:
        width = kind.itemsize
        out.append(np.ascontiguousarray(body[pos : pos + n * width].reshape(width, n).T).view(kind).reshape(n) if n else np.zeros(0, kind))
        pos += n * width
    return out


def deltas(ordered: np.ndarray) -> np.ndarray:
    """First value, then differences to the value before."""
    return np.diff(ordered, prepend=ordered[:1] * 0) if len(ordered) else ordered


def undeltas(d: np.ndarray) -> np.ndarray:
    return np.cumsum(d, dtype=d.dtype)
