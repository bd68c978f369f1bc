"""Language-model scores by weighted back-off.

The model is that of all training texts: every word, and every n-gram that
occurs ``LEAST`` times, however large the corpus.  A history passes the weight
that absolute discounting leaves for it on to the next shorter one; at the
bottom lies the add-0.1 unigram distribution of all training tokens.

No task holds the model.  The texts are worked off in chunks, from short to
long n-grams.  In each round a chunk sends its distinct histories, each with the
words that follow it and how often training texts hold them, to the hash ranges
of the histories.  A range adds up what all chunks sent, which makes it the
model's table of these histories, and answers every chunk from it: the count of
each n-gram, and of each history the number and the counts of its kept
continuations.  A place is asked for in the next round only where its history is
kept, so longer n-grams cost as much as there are.  Between rounds only answers
are kept; the chunks are cut again from the texts.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bytetext import LOWER, SPACED_WORD, U64, combine, mix, raw, runs, slices, split
from .packing import deltas, pack, undeltas, unpack
from .shared import fold, parts, small_batches, written

ORDER = 3
#: N-grams of two words and more are kept from so many occurrences on, at every size of the corpus.
LEAST = 2
#: About so many tokens of the corpus are counted in one hash range; a larger corpus has more ranges.
WORD_LIMIT = 1 << 22
DISCOUNT = 0.75
ADDED = 0.1
#: The end of a text, counted as a token, and the history of its first token.
END, BEGIN = U64(0xE4D0F7E87A5C1D3B), U64(0x5B1F3C9A27D4E681)
_CHUNK_BYTES = 12 << 20
_FIELDS = "kind int, key long, chunk long, cell binary, ids array<long>, held array<boolean>, asked array<boolean>"
_KINDS = (pa.int32(), pa.int64(), pa.int64(), pa.binary(), pa.list_(pa.int64()), pa.list_(pa.bool_()), pa.list_(pa.bool_()))
_NAMES = ["kind", "key", "chunk", "cell", "ids", "held", "asked"]
#: Kinds of rows: a range's totals, and whole chunks; the number of a round marks its asked histories and their answers.
_TOTAL, _OWN = 0, 1


def _tokens(b: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
    """Token hashes of all texts, each text's end included, and where each text begins (and the last one ends)."""
    body, offsets = raw(b.column("text"))
    w = split(LOWER[body], offsets, SPACED_WORD)
    first = w.first + np.arange(len(w.first))
    out = np.full(int(first[-1]), END, dtype=U64)
    out[np.arange(len(w.hash)) + w.text] = w.hash
    return out, first


def _ranges(keys: np.ndarray, ranges: int) -> np.ndarray:
    """Bounds of each hash range in sorted keys."""
    where = ((keys >> U64(32)) * U64(ranges)) >> U64(32)
    return np.searchsorted(where, np.arange(ranges + 1, dtype=U64))


def _unmix(keys: np.ndarray) -> np.ndarray:
    """The inverse of ``mix``."""
    x = keys
    x = x ^ (x >> U64(31)) ^ (x >> U64(62))
    x = x * U64(pow(0x94D049BB133111EB, -1, 1 << 64))
    x = x ^ (x >> U64(27)) ^ (x >> U64(54))
    x = x * U64(pow(0xBF58476D1CE4E5B9, -1, 1 << 64))
    return x ^ (x >> U64(30)) ^ (x >> U64(60))


@dataclass
class _Chunk:
    """Some texts between two rounds: what is summed up of each, and the places whose probability is still open."""

    size: np.ndarray
    learn: np.ndarray
    known: np.ndarray
    base: np.ndarray
    score: np.ndarray
    #: Distinct tokens and distinct histories, in order, and how often training texts hold each history (0s in the first round).
    words: np.ndarray
    hist: np.ndarray
    times: np.ndarray
    #: Open places in order: token, its word, its history, whether the n-gram can be kept, and its probability so far.
    at: np.ndarray
    word: np.ndarray
    before: np.ndarray
    full: np.ndarray
    p: np.ndarray

    @staticmethod
    def of(size: np.ndarray, learn: np.ndarray, words: np.ndarray, word: np.ndarray) -> _Chunk:
        hist = np.unique(np.append(words, BEGIN))
        before = np.concatenate(([0], np.searchsorted(hist, words)[word][:-1]))
        before[np.cumsum(size) - size] = np.searchsorted(hist, BEGIN)
        n, places = len(size), len(word)
        return _Chunk(
            size, learn, np.zeros(n, np.int64), np.zeros(n), np.zeros(n), words, hist, np.zeros(len(hist), np.int64),
            np.arange(places, dtype=np.int32), word, before.astype(np.int32), np.ones(places, np.uint8), np.zeros(places),
        )

    @staticmethod
    def cut(b: pa.RecordBatch) -> _Chunk:
        tokens, first = _tokens(b)
        words, word = np.unique(tokens, return_inverse=True)
        return _Chunk.of(np.diff(first).astype(np.int32), np.array(b.column("learn").to_pylist(), dtype=np.uint8), words, word.reshape(-1).astype(np.int32))

    def pack(self) -> bytes:
        """The chunk as it is before the first round."""
        return pack(self.size, self.learn, deltas(self.words), self.word)

    @staticmethod
    def unpack(cell: bytes) -> _Chunk:
        size, learn, words, word = unpack(cell)
        return _Chunk.of(size, learn, undeltas(words), word)

    @property
    def text(self) -> np.ndarray:
        """The text of each open place."""
        return np.repeat(np.arange(len(self.size)), self.size)[self.at]

    def grams(self) -> tuple[np.ndarray, np.ndarray]:
        """Distinct n-grams that can be kept, by history and word, and which of them each full place has."""
        on = self.full > 0
        found, which = np.unique(self.before[on].astype(np.int64) * len(self.words) + self.word[on], return_inverse=True)
        return found, which.reshape(-1)

    def asks(self, k: int, own: np.ndarray, ranges: int, chunk: int) -> list[tuple]:
        """Asked histories of round ``k`` by hash range; ``own`` says how often this chunk's training texts hold each."""
        found, which = self.grams()
        history, word = found // max(1, len(self.words)), found % max(1, len(self.words))
        learn = self.learn[self.text[self.full > 0]] > 0
        n = np.bincount(which[learn], minlength=len(found)).astype(np.uint32)
        cut = _ranges(self.hist, ranges)
        edge = np.searchsorted(history, cut)
        rows = []
        for r in range(ranges):
            lo, hi, a, z = cut[r], cut[r + 1], edge[r], edge[r + 1]
            if lo < hi:
                near, local = np.unique(word[a:z], return_inverse=True)
                follow = np.bincount(history[a:z] - lo, minlength=hi - lo).astype(np.uint32)
                rows.append((k, r, chunk, pack(deltas(self.hist[lo:hi]), own[lo:hi], follow, deltas(self.words[near]), local.reshape(-1).astype(np.uint32), n[a:z]), None, None, None))
        return rows

    def settle(self, k: int, order: int, answers: list[np.ndarray], mass: float) -> None:
        """Probabilities after round ``k``: places that stay open are those after a kept n-gram, whose history that n-gram is."""
        n, own, sum_after, kinds_after = answers
        text, texts = self.text, len(self.size)
        if k == 2:
            self.times = own
            count = own[np.searchsorted(self.hist, self.words)][self.word]
            self.p = (count + ADDED) / mass
            self.base = np.bincount(text, weights=np.log10(self.p), minlength=texts)
            self.known = np.bincount(text[count > 0], minlength=texts)
        found, which = self.grams()
        if len(n) != len(found) or len(own) != len(self.hist):
            raise RuntimeError("a chunk met other texts than in the round before: read the input from files or a table")
        got = np.zeros(len(self.at), dtype=np.int64)
        got[self.full > 0] = n[which]
        times = np.maximum(self.times, 1)
        left = np.maximum(1.0 - (sum_after - DISCOUNT * kinds_after) / times, 1e-12)
        self.p = np.where(got > 0, got - DISCOUNT, 0.0) / times[self.before] + left[self.before] * self.p
        start = np.zeros(int(self.size.sum()) + 1, dtype=bool)
        start[np.cumsum(self.size) - self.size] = True
        again = np.zeros(len(self.at), dtype=bool)
        if k < order:
            again[1:] = (np.diff(self.at) == 1) & (got[:-1] > 0) & ~start[self.at[1:]]
        self.score = self.score + np.bincount(text[~again], weights=np.log10(self.p[~again]), minlength=texts)
        last = np.flatnonzero(again) - 1
        hist, before = np.unique(combine([self.hist[self.before[last]], self.words[self.word[last]]], salt=k), return_inverse=True)
        self.times = np.zeros(len(hist), dtype=np.int64)
        self.times[before.reshape(-1)] = got[last]
        self.hist, self.before = hist, before.reshape(-1).astype(np.int32)
        self.at, self.word, self.full, self.p = self.at[again], self.word[again], (got[again] > 0).astype(np.uint8), self.p[again]


def _table(rows: list[tuple]) -> pa.Table:
    return pa.table({name: pa.array([x[j] for x in rows], kind) for j, (name, kind) in enumerate(zip(_NAMES, _KINDS, strict=True))})


def _cut(ranges: int, whole: bool):
    """The first round's asks of all texts, or the chunks themselves."""

    def gathered(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        for big in batches:
            for b in slices(big, "text"):
                held.append(b)
                size += b.column("text").nbytes
                if size >= _CHUNK_BYTES:
                    yield pa.Table.from_batches(held).combine_chunks().to_batches()[0]
                    held, size = [], 0
        if held:
            yield pa.Table.from_batches(held).combine_chunks().to_batches()[0]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part = TaskContext.get().partitionId()
        for seq, b in enumerate(gathered(batches)):
            chunk = int(mix(np.array([part << 32 | seq], dtype=U64))[0] >> U64(1))
            c = _Chunk.cut(b)
            if whole:
                rows = [(_OWN, chunk % ranges, chunk, c.pack(), b.column("doc_id").to_pylist(), b.column("held_out").to_pylist(), b.column("asked").to_pylist())]
            else:
                own = np.zeros(len(c.hist), dtype=np.int64)
                own[np.searchsorted(c.hist, c.words)] = np.bincount(c.word[c.learn[c.text] > 0], minlength=len(c.words))
                own[np.searchsorted(c.hist, BEGIN)] = np.count_nonzero(c.learn)
                rows = c.asks(2, own, ranges, chunk)
            yield from _table(rows).to_batches()

    return run


def _answer(k: int):
    """Counts of the asked histories of one hash range and their n-grams of ``k`` words, and the range's totals."""

    def run(key: tuple, table: pa.Table) -> pa.Table:
        cells = table.column("cell").to_pylist()
        got = [unpack(c) for c in cells]
        total = distinct = 0
        if got:
            follow = np.concatenate([g[2] for g in got])
            names, which = np.unique(np.concatenate([undeltas(g[0]) for g in got]), return_inverse=True)
            which = which.reshape(-1)
            own = np.zeros(len(names), dtype=np.int64)
            np.add.at(own, which, np.concatenate([g[1] for g in got]))
            history = np.repeat(which, follow)
            gram = combine([names[history], np.concatenate([undeltas(g[3])[g[4]] for g in got])], salt=k)
            o = np.argsort(gram, kind="stable")
            cut = runs(gram[o])
            count = np.add.reduceat(np.concatenate([g[5] for g in got]).astype(np.int64)[o], cut[:-1]) if len(o) else np.zeros(0, np.int64)
            count[count < LEAST] = 0
            n = np.empty(len(gram), dtype=np.int64)
            n[o] = np.repeat(count, np.diff(cut)) if len(o) else 0
            kept = count > 0
            of = history[o[cut[:-1]]][kept]
            kinds_after = np.bincount(of, minlength=len(names))
            sum_after = np.bincount(of, weights=count[kept], minlength=len(names)).astype(np.int64)
            word = names != BEGIN
            total, distinct = int(own[word].sum()), int(np.count_nonzero(own[word]))
            h = g0 = 0
            for i, g in enumerate(got):
                mine = which[h : h + len(g[0])]
                cells[i] = pack(n[g0 : g0 + len(g[4])], own[mine], sum_after[mine], kinds_after[mine])
                h, g0 = h + len(g[0]), g0 + len(g[4])
        chunks = table.column("chunk").to_pylist()
        return _table([(k, key[0].as_py(), x, c, None, None, None) for x, c in zip(chunks, cells, strict=True)] + [(_TOTAL, key[0].as_py(), None, pack(np.array([total, distinct])), None, None, None)])

    return run


def _advance(k: int, order: int, total: int, distinct: int, ranges: int):
    """A chunk with the answers of all rounds up to ``k``: what the next round asks, or after the last one the scores of the asked texts."""
    mass = total + ADDED * (distinct + 1)

    def run(key: tuple, table: pa.Table) -> pa.Table:
        kinds, where = table.column("kind").to_numpy(), table.column("key").to_numpy()
        own = int(np.flatnonzero(kinds == _OWN)[0])
        c = _Chunk.unpack(table.column("cell")[own].as_py())
        for j in range(2, k + 1):
            got = [unpack(table.column("cell")[i].as_py()) for _, i in sorted((int(where[i]), i) for i in np.flatnonzero(kinds == j).tolist())]
            c.settle(j, order, [np.concatenate([g[x] for g in got]) if got else np.zeros(0, np.int64) for x in range(4)], mass)
        if k < order:
            return _table(c.asks(k + 1, np.zeros(len(c.hist), np.int64), ranges, key[0].as_py()))
        ids, held, asked = (table.column(x)[own].values for x in ("ids", "held", "asked"))
        out = pa.table(
            {
                "doc_id": ids, "held_out": held, "n_tokens": pa.array(c.size, pa.int64()), "n_known": pa.array(c.known, pa.int64()),
                "train_tokens": pa.array(np.full(len(c.size), total), pa.int64()), "base_score": pa.array(c.base), "score": pa.array(c.score),
            }
        )
        return out.filter(asked)

    return run


@dataclass
class Model:
    """How texts are counted: the longest n-gram and the tokens of a hash range. The counts are made where they are asked for."""

    order: int
    word_limit: int


def train(docs: DataFrame, order: int = ORDER, word_limit: int = WORD_LIMIT) -> tuple[Model, DataFrame]:
    """The model's settings, and the training texts that ``score_texts`` counts."""
    return Model(order, word_limit), docs.select(F.col("text").cast("string").alias("text"))


def score_texts(docs: DataFrame, model: Model, learned: DataFrame) -> DataFrame:
    """``doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score`` per row of ``docs`` (``doc_id, held_out, text``).

    A null text is empty and scores its end token. The input must be read from a
    file or table, so that a lost task meets the same chunks again.
    """
    asked = docs.select("doc_id", "held_out", "text", F.lit(False).alias("learn"), F.lit(True).alias("asked"))
    others = learned.select(F.lit(None).cast("long").alias("doc_id"), F.lit(None).cast("boolean").alias("held_out"), "text", F.lit(True).alias("learn"), F.lit(False).alias("asked"))
    return _scores(asked.unionByName(others), model)


def _scores(rows: DataFrame, model: Model) -> DataFrame:
    """Scores of the ``asked`` rows in the model of the rows to ``learn`` from, which may be the same ones."""
    spark = rows.sparkSession
    small_batches(spark)
    rows = rows.select(F.col("doc_id").cast("long").alias("doc_id"), "held_out", F.col("text").cast("string").alias("text"), "learn", "asked")
    size = rows.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]
    ranges = max(2 * parts(spark), -(-int(size) // (6 * model.word_limit)))
    asks, chunks = (rows.mapInArrow(_cut(ranges, whole), _FIELDS) for whole in (False, True))
    total = distinct = 0
    for k in range(2, model.order + 1):
        answers = asks.groupBy("key").applyInArrow(_answer(k), _FIELDS)
        if k < model.order or k == 2:
            answers = written(answers, "lm-answers")
        if k == 2:
            sums = [unpack(r[0])[0] for r in answers.filter(F.col("kind") == _TOTAL).select("cell").collect()]  # two numbers a hash range
            total, distinct = sum(int(x[0]) for x in sums), sum(int(x[1]) for x in sums)
        chunks = chunks.unionByName(answers.filter(F.col("kind") != _TOTAL))
        schema = _FIELDS if k < model.order else "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"
        asks = chunks.groupBy("chunk").applyInArrow(_advance(k, model.order, total, distinct, ranges), schema)
    return asks


def lm_report(docs: DataFrame, order: int = ORDER) -> DataFrame:
    """Scores of all ``docs`` (``doc_id``, ``text``), learned where crc32(doc_id) mod 10 is not 0."""
    held_out = fold(10) == 0
    return _scores(docs.select("doc_id", held_out.alias("held_out"), "text", (~held_out).alias("learn"), F.lit(True).alias("asked")), Model(order, WORD_LIMIT))
