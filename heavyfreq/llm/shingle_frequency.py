"""Word-shingle sets of texts, ordered by document frequency.

A similarity join by prefixes wants each set in order of rarity.  Shuffling one
row per shingle would move several times the input, so shingles travel packed:

1. each chunk of texts sends, per hash range, its distinct shingles with the
   texts that hold them.  For a shingle of many texts of one chunk only the
   number travels, so a passage that a third of all texts share costs one
   entry a chunk, not one a text;
2. each hash range adds up the counts and answers every chunk, only about
   shingles that occur in two sets or more.  Shingles of a single set cannot
   take part in a link and are known by their absence;
3. each chunk orders its sets by (frequency, shingle) and cuts the prefixes.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bytetext import LOWER, SPACED_WORD, U64, combine, mix, raw, runs, slices, split
from .packing import deltas, pack, undeltas, unpack

#: 64-bit cells of a set's bit map.
CELLS = 16
#: Texts of one chunk from which on a shingle travels as a number.
MANY = 24
_MESSAGE = "kind int, key long, chunk long, cell binary"


def shingle_sets(body: np.ndarray, offsets: np.ndarray, width: int) -> list[np.ndarray]:
    """Per text: its distinct shingles as sorted hashes. Texts of fewer words have one shingle, texts without words none."""
    w = split(LOWER[body], offsets, SPACED_WORD)
    counts = np.diff(w.first)
    n = len(w.hash)
    full = np.zeros(0, U64)
    if n >= width:
        full = combine([w.hash[j : n - width + 1 + j] for j in range(width)], salt=width)
    out = []
    for i, m in enumerate(counts.tolist()):
        at = int(w.first[i])
        if m >= width:
            s = np.sort(full[at : at + m - width + 1])
            out.append(s[np.concatenate(([True], s[1:] != s[:-1]))])
        elif m:
            out.append(combine([w.hash[at + j : at + j + 1] for j in range(m)], salt=1000 + m))
        else:
            out.append(full[:0])
    return out


def signature(s: np.ndarray) -> bytes:
    """Twenty bytes that stand for a set: two sums of mixed hashes, and the size."""
    a, b = np.add.reduce(s, dtype=U64), np.add.reduce(mix(s ^ U64(0x5851F42D4C957F2D)), dtype=U64)
    return int(a).to_bytes(8, "little") + int(b).to_bytes(8, "little") + len(s).to_bytes(4, "little")


def _lists(ordered: np.ndarray, texts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingles and counts of (shingle, text) pairs in shingle order."""
    at = runs(ordered)
    return ordered[at[:-1]], np.diff(at)


def _bit_map(tokens: np.ndarray) -> np.ndarray:
    """A set's shingles as bits of ``CELLS`` 64-bit cells: bits of one set that another lacks stand for shingles that it lacks."""
    out = np.zeros(CELLS * 64, dtype=np.uint8)
    out[(tokens >> U64(20)).astype(np.int64) % (CELLS * 64)] = 1
    return np.packbits(out, bitorder="little").view(np.int64)


def _send(width: int, ranges: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, seq = TaskContext.get().partitionId(), 0
        for big in batches:
            for start in range(0, big.num_rows, 60_000):
                for b in slices(big.slice(start, 60_000), "text"):
                    chunk = int(mix(np.array([part << 32 | seq], dtype=U64))[0] >> U64(1))
                    seq += 1
                    yield _chunk_messages(b, chunk, width, ranges)

    return run


def _chunk_messages(b: pa.RecordBatch, chunk: int, width: int, ranges: int) -> pa.RecordBatch:
    ids = np.asarray(b.column("doc_id"))
    sets = shingle_sets(*raw(b.column("text")), width)
    signs = [signature(s) for s in sets]
    # copies inside the chunk are stood for by the row with the smallest id
    first: dict[bytes, int] = {}
    for i in np.argsort(ids, kind="stable").tolist():
        first.setdefault(signs[i], i)
    heads = sorted(i for s, i in first.items() if len(sets[i]))
    local = {i: k for k, i in enumerate(heads)}
    stands = np.array([local.get(i, -1) for i in range(len(ids))], dtype=np.int32)
    tokens = np.concatenate([sets[i] for i in heads]) if heads else np.zeros(0, U64)
    texts = np.repeat(np.arange(len(heads)), [len(sets[i]) for i in heads]).astype(np.uint16)
    order = np.argsort(tokens)
    tokens, texts = tokens[order], texts[order]
    distinct, count = _lists(tokens, texts)
    many = count > MANY
    of_many = np.repeat(many, count)
    rows: list[tuple] = []
    where = ((distinct >> U64(32)) * U64(ranges)) >> U64(32)
    cut = np.searchsorted(where, np.arange(ranges + 1, dtype=U64))
    entry = np.concatenate(([0], np.cumsum(count)))
    for r in range(ranges):
        i, j = cut[r], cut[r + 1]
        if i < j:
            e = slice(entry[i], entry[j])
            rows.append((0, r, chunk, pack(deltas(distinct[i:j]), count[i:j].astype(np.uint16), texts[e][~of_many[e]])))
    about = pack(
        ids, np.array([len(s) for s in sets], dtype=np.int32), np.frombuffer(b"".join(signs), dtype=np.uint8), stands,
        deltas(distinct[many]), count[many].astype(np.uint16), texts[of_many],
    )
    rows.append((1, chunk % ranges, chunk, about))
    return pa.RecordBatch.from_arrays([pa.array([x[k] for x in rows], t) for k, t in enumerate((pa.int32(), pa.int64(), pa.int64(), pa.binary()))], ["kind", "key", "chunk", "cell"])


def _answer(key: tuple, table: pa.Table) -> pa.Table:
    kinds, chunks = table.column("kind").to_numpy(), table.column("chunk").to_numpy()
    cells = table.column("cell")
    rows = [(1, int(chunks[i]), cells[int(i)].as_py()) for i in np.flatnonzero(kinds == 1)]
    asked = np.flatnonzero(kinds == 0)
    parts = [unpack(cells[int(i)].as_py()) for i in asked]
    if parts:
        tokens = [undeltas(p[0]) for p in parts]
        every = np.concatenate(tokens)
        order = np.argsort(every, kind="stable")
        at = runs(every[order])
        total = np.add.reduceat(np.concatenate([p[1] for p in parts]).astype(np.int64)[order], at[:-1])
        df = np.empty(len(every), dtype=np.int64)
        df[order] = np.repeat(total, np.diff(at))
        base = 0
        for i, t, p in zip(asked.tolist(), tokens, parts, strict=True):
            d = df[base : base + len(t)]
            base += len(t)
            on = d >= 2
            if on.any():
                light = p[1] <= MANY
                texts = p[2][np.repeat(on[light], p[1][light])]
                rows.append((0, int(chunks[i]), pack(deltas(t[on]), d[on], p[1][on], texts)))
    return pa.table({"kind": pa.array([r[0] for r in rows], pa.int32()), "chunk": pa.array([r[1] for r in rows], pa.int64()), "cell": pa.array([r[2] for r in rows], pa.binary())})


def _order(num: int, den: int):
    def run(key: tuple, table: pa.Table) -> pa.Table:
        kinds, cells = table.column("kind").to_numpy(), table.column("cell")
        about = unpack(cells[int(np.flatnonzero(kinds == 1)[0])].as_py())
        ids, sizes, signs, stands = about[0], about[1], about[2].tobytes(), about[3]
        many, many_count, many_texts = undeltas(about[4]), about[5], about[6]
        many_at = np.concatenate(([0], np.cumsum(many_count.astype(np.int64))))
        tok, dfs, who = [], [], []
        for i in np.flatnonzero(kinds == 0).tolist():
            t, d, c, texts = unpack(cells[i].as_py())
            t = undeltas(t)
            light = c <= MANY
            tok.append(np.repeat(t[light], c[light]))
            dfs.append(np.repeat(d[light], c[light]))
            who.append(texts)
            for k in np.flatnonzero(~light).tolist():
                m = int(np.searchsorted(many, t[k]))
                texts = many_texts[many_at[m] : many_at[m + 1]]
                tok.append(np.full(len(texts), t[k]))
                dfs.append(np.full(len(texts), d[k]))
                who.append(texts)
        prefixes, wholes, alone, maps = {}, {}, {}, {}
        if tok:
            tok, dfs, who = np.concatenate(tok), np.concatenate(dfs), np.concatenate(who)
            order = np.lexsort((tok, dfs, who))
            tok, who = tok[order], who[order]
            at = runs(who)
            size_of = dict(zip(stands[stands >= 0].tolist(), sizes[stands >= 0].tolist(), strict=True))
            for a, z in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
                n = size_of[int(who[a])]
                unshared = n - (z - a)
                useful = n - (num * n + den - 1) // den + 1 - unshared
                if useful > 0:
                    prefixes[int(who[a])] = tok[a : a + useful].view(np.int64)
                    wholes[int(who[a])] = np.sort(tok[a:z]).tobytes()
                    alone[int(who[a])] = unshared
                    maps[int(who[a])] = _bit_map(tok[a:z])
        s = stands.tolist()
        return pa.table(
            {
                "doc_id": pa.array(ids),
                "n": pa.array(sizes),
                "sig": pa.array([signs[20 * i : 20 * i + 20] for i in range(len(ids))], pa.binary()),
                "prefix": pa.array([prefixes.get(k) for k in s], pa.list_(pa.int64())),
                "alone": pa.array([alone.get(k) for k in s], pa.int32()),
                "bits": pa.array([maps.get(k) for k in s], pa.list_(pa.int64())),
                "body": pa.array([wholes.get(k) for k in s], pa.binary()),
            }
        )

    return run


def ordered_sets(docs: DataFrame, width: int, num: int, den: int, ranges: int) -> DataFrame:
    """Per row of ``docs`` (``doc_id`` long, ``text``): set size ``n`` and signature ``sig``; where the set may have
    a partner at a Jaccard similarity of num/den, also the shared shingles of its ``prefix`` from the rarest on, the
    number of shingles before them that no other set has (``alone``), all shared shingles (``body``, sorted) and a bit map of them.

    Of copies in one chunk only the row with the smallest id carries these. The input must be read from a file or
    table, so that a lost task meets the same chunks again.
    """
    asked = docs.mapInArrow(_send(width, ranges), _MESSAGE)
    answered = asked.groupBy("key").applyInArrow(_answer, "kind int, chunk long, cell binary")
    schema = "doc_id long, n int, sig binary, prefix array<long>, alone int, bits array<long>, body binary"
    return answered.groupBy(F.col("chunk")).applyInArrow(_order(num, den), schema)
