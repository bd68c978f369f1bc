"""Toxicity scores by FTRL-proximal logistic regression.

A text's features are the hashes of its distinct words, neighbouring word pairs
and pairs that skip one word, in 2**20 cells.  Training goes through a bounded
sample of labelled texts, one example after another, with a learning rate of
its own for every cell and an L1 term that leaves most weights at exactly zero;
the few others are sent to all tasks.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bytetext import LOWER, PLAIN_WORD, U64, combine, raw, runs, slices, split
from .shared import fold, small_batches

BITS = 20
#: Labelled texts that take part in training, about.
TRAIN_TEXTS = 16_000
EPOCHS = 6
ALPHA, BETA, L1, L2 = 1.0, 1.0, 20.0, 1.0
_MASK = U64((1 << BITS) - 1)


def features(body: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct feature cells of each text, one text after another, and where each text begins (and the last ends)."""
    w = split(LOWER[body], offsets, PLAIN_WORD)
    found, texts = [combine([w.hash], salt=1)], [w.text]
    for gap, salt in ((1, 2), (2, 3)):
        same = w.text[:-gap] == w.text[gap:]
        found.append(combine([w.hash[:-gap][same], w.hash[gap:][same]], salt=salt))
        texts.append(w.text[gap:][same])
    key = np.sort((np.concatenate(texts).astype(U64) << U64(BITS)) | (np.concatenate(found) & _MASK))
    key = key[runs(key)[:-1]]
    first = np.searchsorted(key >> U64(BITS), np.arange(len(offsets), dtype=U64))
    return (key & _MASK).astype(np.int64), first


class Learner:
    """Per-coordinate follow-the-regularised-leader; the last cell is the bias, without L1."""

    def __init__(self):
        self.z, self.n = np.zeros((1 << BITS) + 1), np.zeros((1 << BITS) + 1)
        self.l1 = np.full((1 << BITS) + 1, L1)
        self.l1[-1] = 0.0

    def weights(self, at: np.ndarray) -> np.ndarray:
        z, l1 = self.z[at], self.l1[at]
        w = (np.sign(z) * l1 - z) / ((BETA + np.sqrt(self.n[at])) / ALPHA + L2)
        return np.where(np.abs(z) <= l1, 0.0, w)

    def learn(self, at: np.ndarray, label: int) -> None:
        w = self.weights(at)
        g = 1.0 / (1.0 + np.exp(-np.clip(w.sum(), -35, 35))) - label
        step = (np.sqrt(self.n[at] + g * g) - np.sqrt(self.n[at])) / ALPHA
        self.z[at] += g - step * w
        self.n[at] += g * g


def _trainer(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    examples: list[tuple[np.ndarray, int]] = []
    for big in batches:
        for b in slices(big, "text"):
            cells, first = features(*raw(b.column("text")))
            for i, y in enumerate(b.column("toxic").to_pylist()):
                examples.append((np.append(cells[first[i] : first[i + 1]], 1 << BITS).astype(np.int32), int(y)))
    learner = Learner()
    for _ in range(EPOCHS if examples else 0):
        for cells, y in examples:
            learner.learn(cells, y)
    every = np.arange((1 << BITS) + 1)
    w = learner.weights(every)
    on = np.flatnonzero(w)
    yield pa.RecordBatch.from_arrays([pa.array(on), pa.array(w[on])], ["cell", "weight"])


def fit(docs: DataFrame, labels: DataFrame, most: int = TRAIN_TEXTS) -> np.ndarray:
    """Weights of all cells and the bias, from texts of ``docs`` (``doc_id, text``) that ``labels`` (``doc_id, toxic``) marks.

    About ``most`` labelled texts take part, chosen by a hash of the id; a text
    with several labels counts as toxic if one says so; null texts count as
    empty, whole texts take part however long, rows that repeat are examples of
    their own. Without labelled texts all weights are zero.
    """
    small_batches(docs.sparkSession)
    marked = labels.filter("doc_id is not null and toxic is not null").groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    draw = F.pmod(F.xxhash64("doc_id", F.lit("toxicity")), F.lit(1 << 30))
    share = min(1.0, most / max(1, marked.count()))
    chosen = marked.filter(draw < int(share * (1 << 30)))
    # about `most` ids: safe to send to every task
    sample = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id").select("text", "toxic", draw.alias("turn"))
    got = sample.repartition(1).sortWithinPartitions("turn", "text").select("text", "toxic").mapInArrow(_trainer, "cell long, weight double").toArrow()
    out = np.zeros((1 << BITS) + 1)
    out[got.column("cell").to_numpy()] = got.column("weight").to_numpy()
    return out


def _scorer(shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w = np.zeros((1 << BITS) + 1)
        cells, weights = shared.value
        w[cells] = weights
        for big in batches:
            for b in slices(big, "text"):
                at, first = features(*raw(b.column("text")))
                some, sums = first[1:] > first[:-1], np.zeros(b.num_rows)
                if len(at):
                    sums[some] = np.add.reduceat(w[at], first[:-1][some])
                score = 1.0 / (1.0 + np.exp(-np.clip(sums + w[-1], -35, 35)))
                yield pa.RecordBatch.from_arrays([*b.columns, pa.array(score)], [*b.schema.names, "score"])

    return run


def score_texts(docs: DataFrame, weights: np.ndarray) -> DataFrame:
    """``docs`` with ``score`` (0 to 1), from column ``text`` alone.

    A null text scores as an empty one, by the bias alone; long texts count whole, each feature once. Rows that repeat
    score alike; an empty table gives an empty result. A column of ``docs`` named score is replaced, the others stay.
    """
    small_batches(docs.sparkSession)
    docs = docs.drop("score").withColumn("text", F.col("text").cast("string"))
    on = np.flatnonzero(weights)
    shared = docs.sparkSession.sparkContext.broadcast((on, weights[on]))
    return docs.mapInArrow(_scorer(shared), docs.withColumn("score", F.lit(0.0)).schema)


def toxicity_report(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """``doc_id, held_out, score, predicted`` per row of ``docs``; learned where crc32(doc_id) mod 5 is not 0.

    An empty table gives an empty result; rows that repeat score alike.
    """
    weights = fit(docs.filter(fold(5) != 0), labels.select("doc_id", "toxic"))
    scored = score_texts(docs.select("doc_id", (fold(5) == 0).alias("held_out"), "text"), weights)
    return scored.select("doc_id", "held_out", "score", F.when(F.col("score") >= 0.5, 1).otherwise(0).alias("predicted"))
