"""Benchmark phrases in training texts, found through an FM-index of each shard of texts.

A shard is a run of texts of a few megabytes.  Only stretches of words that the
benchmark uses, as long as its shortest window at least, are indexed: no window
can lie elsewhere.  All windows are searched in the shard's index at once,
occurrences are located through sampled suffix positions, and overlapping
occurrences merge into spans.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bytetext import LOWER, PLAIN_WORD, HashIndex, combine, raw, slices, split
from .fm_index import FMIndex
from .shared import small_batches

WINDOW = 10
#: Bytes of benchmark text sent to every task at once; a larger benchmark goes in several passes.
BLOCK_BYTES = 8 << 20
#: Windows searched at once.
AT_ONCE = 1 << 17


class Windows:
    """All windows of some items, as places in the items' word codes (from 1 on), and the items of each distinct window."""

    def __init__(self, items: list[tuple[str, str]], window: int):
        body, offsets = raw(pa.array([t or "" for _, t in items], pa.large_string()))
        w = split(LOWER[body], offsets, PLAIN_WORD)
        vocabulary, codes = np.unique(w.hash, return_inverse=True)
        self.vocabulary, self.codes = vocabulary, (codes.reshape(-1) + 1).astype(np.int32)
        self.names = [name for name, _ in items]
        count = np.diff(w.first)
        #: Per window size: first word of each distinct window, and its items as a list of lists laid end to end.
        self.sizes: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]] = {}
        for size in np.unique(np.minimum(count[count > 0], window)).tolist():
            of = np.flatnonzero(count == size) if size < window else np.flatnonzero(count >= window)
            many = count[of] - size + 1
            start = np.repeat(w.first[of] - (np.cumsum(many) - many), many) + np.arange(int(many.sum()))
            item = np.repeat(of, many)
            key = combine([w.hash[start + j] for j in range(size)], salt=size)
            order = np.lexsort((item, key))
            key, item = key[order], item[order]
            fresh = np.concatenate(([True], key[1:] != key[:-1]))
            once = fresh | np.concatenate(([True], item[1:] != item[:-1]))
            first = np.append(np.flatnonzero(fresh[once]), np.count_nonzero(once))
            self.sizes[size] = (start[order][fresh].astype(np.int32), first.astype(np.int32), item[once].astype(np.int32))
        self.shortest = min(self.sizes, default=0)

    def open(self) -> Windows:
        self.words = HashIndex(self.vocabulary)
        return self


def _shard_hits(body: np.ndarray, offsets: np.ndarray, win: Windows) -> tuple[object, list[tuple[int, int, int, np.ndarray]]]:
    """The shard's words, and occurrences as (text, first word, number of words, numbers of the items)."""
    w = split(LOWER[body], offsets, PLAIN_WORD)
    if not win.shortest or not len(w.hash):
        return w, []
    code = win.words.find(w.hash) + 1
    known = code > 0
    brk = np.ones(len(code) + 1, dtype=bool)
    brk[1:-1] = (known[1:] != known[:-1]) | (w.text[1:] != w.text[:-1])
    edge = np.flatnonzero(brk)
    begin, end = edge[:-1], edge[1:]
    use = known[begin] & (end - begin >= win.shortest)
    begin, end = begin[use], end[use]
    if not len(begin):
        return w, []
    length = end - begin
    # one separator after each stretch
    target = np.concatenate(([0], np.cumsum(length + 1)))
    where = np.full(int(target[-1]), -1, dtype=np.int64)
    flat = np.arange(int(length.sum())) - np.repeat(np.cumsum(length) - length, length)
    where[np.repeat(target[:-1], length) + flat] = np.repeat(begin, length) + flat
    text = np.where(where >= 0, code[np.maximum(where, 0)], 0).astype(np.int64)
    index = FMIndex(text)
    hits = []
    present = np.zeros(len(win.vocabulary) + 1, dtype=bool)
    present[text] = True
    for size, (starts, first, items) in win.sizes.items():
        for k in range(0, len(starts), AT_ONCE):
            phrases = win.codes[starts[k : k + AT_ONCE, None] + np.arange(size, dtype=np.int32)]
            can = np.flatnonzero(present[phrases].all(axis=1))
            lo, hi = index.search(phrases[can].astype(np.int64))
            found = np.flatnonzero(hi > lo)
            if not len(found):
                continue
            many = (hi - lo)[found]
            rows = np.repeat(lo[found] - (np.cumsum(many) - many), many) + np.arange(int(many.sum()))
            at = where[index.locate(rows)]
            which = np.repeat(can[found] + k, many)
            hits += [(int(w.text[a]), int(a), size, items[first[x] : first[x + 1]]) for a, x in zip(at.tolist(), which.tolist(), strict=True)]
    return w, hits


def _finder(shared):
    state: dict = {}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if "win" not in state:
            state["win"] = shared.value.open()
        for big in batches:
            for b in slices(big, "text"):
                w, hits = _shard_hits(*raw(b.column("text")), state["win"])
                names = state["win"].names
                words = np.diff(w.first)
                spans: list[list] = [list(x or []) for x in b.column("spans").to_pylist()]
                found: list[set] = [set(x or []) for x in b.column("items").to_pylist()]
                for t, first, size, items in hits:
                    a = first - int(w.first[t])
                    spans[t].append({"first": a, "stop": a + size})
                    found[t].update(names[k] for k in items.tolist())
                merged = [_merge(s) for s in spans]
                cols = {name: b.column(name) for name in b.schema.names}
                cols |= {
                    "n_words": pa.array(words, pa.int64()),
                    "spans": pa.array(merged, pa.list_(pa.struct([("first", pa.int64()), ("stop", pa.int64())]))),
                    "items": pa.array([sorted(x, key=lambda v: (v is None, v or "")) for x in found], pa.list_(pa.string())),
                }
                yield pa.RecordBatch.from_pydict(cols)

    return run


def _merge(spans: list[dict]) -> list[dict]:
    if len(spans) < 2:
        return spans
    out: list[dict] = []
    for s in sorted(spans, key=lambda s: (s["first"], s["stop"])):
        if out and s["first"] <= out[-1]["stop"]:
            out[-1] = {"first": out[-1]["first"], "stop": max(out[-1]["stop"], s["stop"])}
        else:
            out.append(dict(s))
    return out


def contaminated_spans(docs: DataFrame, items: DataFrame, window: int = WINDOW, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """``docs`` with ``n_words`` long, ``spans`` (merged word ranges [first, stop) that benchmark windows cover) and
    ``items`` (ids of items with occurring windows, as sorted strings).

    Words are runs of ASCII letters and digits and non-ASCII characters, A-Z lower-cased. A window is ``window``
    consecutive words of an item; an item of fewer words, but not none, is one window. A null text has no words;
    items without words are never found; items without an id are searched like all others and stand in ``items`` as one
    null, last; equal items are all reported; an empty table of either kind gives no spans.
    Texts of any length are searched whole; rows that repeat are searched alike.
    Columns of ``docs`` named n_words, spans or items are replaced; its other columns stay.

    The benchmark is measured first and sent to the tasks in blocks of at most ``block_bytes`` (one item at least);
    each block is one more pass over the texts.
    """
    spark = docs.sparkSession
    small_batches(spark)
    listed = items.select(F.col("item_id").cast("string").alias("item_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")).filter("text <> ''")
    total = listed.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]
    blocks = max(1, -(-int(total) // max(1, block_bytes)))
    kind = "array<struct<first: bigint, stop: bigint>>"
    out = docs.withColumns({"n_words": F.lit(0).cast("long"), "spans": F.lit(None).cast(kind), "items": F.lit(None).cast("array<string>")})
    schema = out.schema
    for k in range(blocks):
        part = listed if blocks == 1 else listed.filter(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == k)
        block = spark.sparkContext.broadcast(Windows([(r[0], r[1]) for r in part.collect()], window))
        out = out.mapInArrow(_finder(block), schema)
    return out


def decontamination_report(docs: DataFrame, items: DataFrame, window: int = WINDOW) -> DataFrame:
    """Per row of ``docs``: ``doc_id, n_words, n_hit, n_items, items_sha256, contaminated``."""
    found = contaminated_spans(docs.select("doc_id", F.col("text").cast("string").alias("text")), items, window)
    hit = F.aggregate("spans", F.lit(0).cast("long"), lambda acc, s: acc + s["stop"] - s["first"])
    return found.select(
        "doc_id", "n_words", hit.alias("n_hit"), F.size("items").cast("long").alias("n_items"),
        F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), (F.size("spans") > 0).alias("contaminated"),
    )


def without_spans(docs: DataFrame, items: DataFrame, window: int = WINDOW) -> DataFrame:
    """``docs`` with the covered words cut out of ``text``; the bytes between words stay as they are."""
    whole = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_row"), F.col("text").cast("string").alias("text"))
    found = contaminated_spans(whole, items, window)

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            body, offsets = raw(b.column("text"))
            w = split(LOWER[body], offsets, PLAIN_WORD, hashed=False)
            texts = b.column("text").to_pylist()
            for i, spans in enumerate(b.column("spans").to_pylist()):
                if spans:
                    keep, at = [], int(offsets[i])
                    for s in spans:
                        keep.append(body[at : int(w.start[w.first[i] + s["first"]])].tobytes())
                        at = int(w.stop[w.first[i] + s["stop"] - 1])
                    keep.append(body[at : int(offsets[i + 1])].tobytes())
                    texts[i] = b"".join(keep).decode("utf-8")
            yield pa.RecordBatch.from_arrays([b.column("_row"), pa.array(texts, pa.string())], ["_row", "text"])

    out = found.mapInArrow(cut, whole.schema)
    return out.select(*[F.col("text") if c == "text" else F.col(f"_row.`{c}`").alias(c) for c in docs.columns])
