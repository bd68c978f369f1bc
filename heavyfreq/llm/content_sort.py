"""Exact copies by sorting contents.

Texts are lower-cased (A-Z only) and range-partitioned by their leading bytes,
a content hash and the row id, with splitters that Spark samples; each task
sorts its range on disk as needed, so equal texts stand side by side, and a
scan compares whole neighbours.  A group of copies may span any number of
ranges: only the first and last run of each range are settled across ranges,
from a table with two rows per range at most.  The splitters never hold more
than 48 bytes of a text, so that sampling stays small whatever the lengths.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bytetext import raw, slices
from .shared import parts, small_batches, written

#: Leading bytes of a text that take part in the range splitters.
LEAD = 48


def _normalised(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for big in batches:
        for b in slices(big, "text"):
            text = pc.ascii_lower(pc.fill_null(b.column("text"), ""))
            body, at = raw(text)
            data = body.tobytes()
            digests = [hashlib.sha256(data[at[i] : at[i + 1]]).digest() for i in range(len(text))]
            lead = [data[at[i] : min(at[i] + LEAD, at[i + 1])] for i in range(len(text))]
            yield pa.RecordBatch.from_arrays(
                [b.column("doc_id"), b.column("mark"), pa.array(lead, pa.binary()), pa.array(digests, pa.binary()), pc.cast(text, pa.binary())],
                ["doc_id", "mark", "lead", "digest", "body"],
            )


_RUN_SCHEMA = "part int, run long, doc_id long, mark long, sha string, run_size long, run_last long, edge boolean, body binary"


def _compare_neighbours(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Whole neighbours are compared; a run's rows go out when it ends. Only ids of the open run are held."""
    part = TaskContext.get().partitionId()
    held: list[np.ndarray] = []  # ids and marks, two rows
    last: tuple[bytes, bytes] | None = None
    run, pending = 0, []

    def closed(edge: bool) -> tuple:
        return run, np.concatenate(held, axis=1), last, edge

    def emit(done: list[tuple]) -> pa.RecordBatch:
        sizes = [x[1].shape[1] for x in done]
        ids, marks = np.concatenate([x[1] for x in done], axis=1)
        rep = np.repeat(np.arange(len(done)), sizes)
        head = np.zeros(len(ids), dtype=bool)
        head[np.cumsum([0, *sizes[:-1]])] = True
        top = np.array([x[1][0].max() for x in done])
        # the whole text goes along once for each run that touches the end of a range
        body = [done[r][2][1] if h and done[r][3] else None for r, h in zip(rep.tolist(), head.tolist(), strict=True)]
        return pa.RecordBatch.from_arrays(
            [
                pa.array(np.full(len(ids), part, np.int32)),
                pa.array(np.array([x[0] for x in done])[rep]),
                pa.array(ids),
                pa.array(marks),
                pa.array([x[2][0].hex() for x in done]).take(pa.array(rep)),
                pa.array(np.array(sizes)[rep]),
                pa.array(top[rep]),
                pa.array(np.array([x[3] for x in done])[rep]),
                pa.array(body, pa.binary()),
            ],
            ["part", "run", "doc_id", "mark", "sha", "run_size", "run_last", "edge", "body"],
        )

    for big in batches:
        for b in slices(big, "body"):
            body, ids = b.column("body"), np.stack([np.asarray(b.column("doc_id")), np.asarray(b.column("mark"))])
            same = np.zeros(len(body), dtype=bool)
            if len(body) > 1:
                same[1:] = np.asarray(pc.equal(body.slice(1), body.slice(0, len(body) - 1)))
            same[0] = last is not None and body[0].as_py() == last[1]
            cuts = np.flatnonzero(~same)
            at = 0
            for c in cuts.tolist():
                if c > at:
                    held.append(ids[:, at:c])
                if held:
                    pending.append(closed(run == 0))
                    held, run = [], run + 1
                last, at = (b.column("digest")[c].as_py(), body[c].as_py()), c
            held.append(ids[:, at:])
            if pending:
                yield emit(pending)
                pending = []
    if held:
        yield emit([closed(True)])


def _runs(docs: DataFrame) -> DataFrame:
    """Per row of ``docs``: ``doc_id, mark`` (hash of the text as it is), ``keep_id, group_size, sha``; a null id is the smallest number."""
    spark = docs.sparkSession
    small_batches(spark)
    light = docs.select(_id().alias("doc_id"), _mark().alias("mark"), F.col("text").cast("string").alias("text"))
    keyed = light.mapInArrow(_normalised, "doc_id long, mark long, lead binary, digest binary, body binary")
    order = ["lead", "digest", "body", "doc_id"]
    spread = keyed.repartitionByRange(2 * parts(spark), "lead", "digest", "doc_id").sortWithinPartitions(*order)
    rows = written(spread.mapInArrow(_compare_neighbours, _RUN_SCHEMA), "content-sort")
    ends = rows.filter("edge and body is not null").select("part", "run", "run_size", "run_last", "body")
    whole = ends.groupBy("body").agg(F.sum("run_size").alias("all_size"), F.max("run_last").alias("all_last"))
    # two rows a range at most, whatever the data: safe to send to every task
    settled = ends.select("part", "run", "body").join(whole, "body").select("part", "run", "all_size", "all_last")
    out = rows.drop("body").join(F.broadcast(settled), ["part", "run"], "left")
    return out.select("doc_id", "mark", F.coalesce("all_last", "run_last").alias("keep_id"), F.coalesce("all_size", "run_size").alias("group_size"), "sha")


def _id():
    return F.coalesce(F.col("doc_id").cast("long"), F.lit(-(2**63)))


def _mark():
    return F.xxhash64(F.coalesce(F.col("text").cast("string"), F.lit("")))


def exact_copies(docs: DataFrame) -> DataFrame:
    """One row per document: the row that stays for its text, and the number of copies.

    Input: ``doc_id`` long, ``text`` string; further columns are ignored. A null
    text counts as empty, a null id as the smallest, an empty table gives an
    empty result. Rows that repeat an id count one by one, and all of them are
    marked as kept when that id stays. Of equal texts the largest id stays.

    Output: ``doc_id, keep_id, group_size, kept, text_sha256``.
    """
    shown = lambda c: F.when(F.col(c) != F.lit(-(2**63)), F.col(c))
    return _runs(docs).select(shown("doc_id").alias("doc_id"), shown("keep_id").alias("keep_id"), "group_size", (F.col("doc_id") == F.col("keep_id")).alias("kept"), F.col("sha").alias("text_sha256"))


def kept_rows(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` that stay, with all their columns. Rows equal in id and text stay or go together."""
    stay = _runs(docs).filter("doc_id = keep_id").select(F.col("doc_id").alias("_stay"), F.col("mark").alias("_mark")).distinct()
    return docs.join(stay, (_id() == F.col("_stay")) & (_mark() == F.col("_mark")), "left_semi")
