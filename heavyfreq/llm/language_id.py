"""Language identification by character language models.

One interpolated Kneser-Ney model a language, over the characters of each word
with its boundaries.  All models lie in one sorted array of n-gram hashes with
columns a language: the discounted share of a seen n-gram, and the weight that
it passes on as the context of the next character.  Whole words are scored,
however long, each distinct word once a task; the language with the lowest
cross-entropy a character wins.  Texts whose entropy lies far above what
calibration texts of that language show are rejected.

The models are fitted on a bounded sample of labelled texts (``per_lang`` a
language), about a quarter of which is set aside for calibration.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bytetext import LETTER_WORD, LOWER, U64, HashIndex, byte_class, mix, raw, runs, slices, split
from .shared import fold, small_batches, written

ORDER = 5
#: Labelled texts a language that take part in fitting and calibration, about.
PER_LANG = 2000
#: A text is rejected from so many standard deviations above the calibration mean on.
REJECT_Z = 10.0
#: Least deviation of a text of one word: a key or a number may stand in any text, and in a short one it weighs much.
LEAST_SPREAD = 1.0
#: Characters of a text depend on each other: n of them count as this many times sqrt(n) independent ones in the score.
EVIDENCE = 5.0
#: Scored words that a task remembers before it starts anew.
REMEMBERED = 1 << 19
_START, _END = 1, 2
_SPREAD, _ROOT = U64(0x9E3779B97F4A7C15), U64(0x6A09E667F3BCC909)
_ASCII_LETTER = ~byte_class([(0x41, 0x5A), (0x61, 0x7A)])


def _characters(body: np.ndarray, start: np.ndarray, stop: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Lower-case characters of words given as byte ranges, each word between a start and an end mark, and each word's first place."""
    size = stop - start
    at = np.concatenate(([0], np.cumsum(size + 2)))
    marked = np.empty(int(at[-1]), dtype=np.uint8)
    marked[at[:-1]], marked[at[1:] - 1] = _START, _END
    inner = np.arange(int(size.sum())) - np.repeat(np.cumsum(size) - size, size)
    marked[np.repeat(at[:-1] + 1, size) + inner] = body[np.repeat(start, size) + inner]
    # words hold no byte below "A", so that marks stay apart from characters
    chars = np.frombuffer(marked.tobytes().decode("utf-8", "replace").lower().encode("utf-32-le"), dtype="<u4")
    return chars, np.append(np.flatnonzero(chars == _START), len(chars))


def _of_words(words: list[str]) -> tuple[np.ndarray, np.ndarray]:
    cells = [w.encode() for w in words]
    at = np.concatenate(([0], np.cumsum([len(c) for c in cells], dtype=np.int64))).astype(np.int64)
    return _characters(np.frombuffer(b"".join(cells), dtype=np.uint8), at[:-1], at[1:])


def _longer(before: np.ndarray, char: np.ndarray) -> np.ndarray:
    """Hash of an n-gram and one character more."""
    return mix(before * _SPREAD + char)


def fit_language(words: list[str], counts: np.ndarray, order: int = ORDER) -> list[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """Per order: n-gram hashes, their discounted shares, context hashes, their passed-on weights. Start marks are never predicted."""
    chars, first = _of_words(words)
    place = np.arange(len(chars)) - np.repeat(first[:-1], np.diff(first))
    times = np.repeat(counts.astype(np.float64), np.diff(first))
    char = mix(chars.astype(U64) * _SPREAD + U64(1))
    grams, contexts = [char], [np.full(len(chars), _ROOT)]
    for _ in range(1, order):
        before = np.append(U64(0), grams[-1][:-1])
        contexts.append(before)
        grams.append(_longer(before, char))
    out = []
    for k in range(1, order + 1):
        at = np.flatnonzero(place >= max(k - 1, 1))
        gram = grams[k - 1][at]
        o = np.argsort(gram, kind="stable")
        cut = runs(gram[o])
        head = at[o[cut[:-1]]]
        name, context = grams[k - 1][head], contexts[k - 1][head]
        adjusted = np.add.reduceat(times[at][o], cut[:-1]) if len(o) else np.zeros(0)
        if k < order:
            # in how many different characters' company an n-gram is seen; those at a word's start count as they are
            upper = np.flatnonzero(place >= k)
            _, one = np.unique(grams[k][upper], return_index=True)
            shorter = np.sort(grams[k - 1][upper[one]])
            kinds = np.searchsorted(shorter, name, side="right") - np.searchsorted(shorter, name, side="left")
            adjusted = np.where((place[head] == k - 1) & (k > 1), adjusted, kinds).astype(np.float64)
        live = adjusted > 0
        name, context, adjusted = name[live], context[live], adjusted[live]
        ones, twos = np.count_nonzero(adjusted == 1), np.count_nonzero(adjusted == 2)
        discount = ones / (ones + 2 * twos) if ones and twos else 0.5
        o = np.argsort(context, kind="stable")
        cut = runs(context[o])
        sums = np.add.reduceat(adjusted[o], cut[:-1]) if len(o) else np.zeros(0)
        cut_off = np.add.reduceat(np.minimum(adjusted[o], discount), cut[:-1]) if len(o) else np.zeros(0)
        per = np.empty(len(name))
        per[o] = np.repeat(sums, np.diff(cut))
        out.append((name, np.maximum(adjusted - discount, 0) / per, context[o][cut[:-1]], cut_off / sums))
    return out


class Models:
    """All languages in one sorted hash array: the share of each n-gram, and what it passes on as a context."""

    def __init__(self, languages: list[str], fitted: list, alphabet: int, order: int):
        self.languages, self.order, self.floor = languages, order, 1.0 / (alphabet + 1)
        self.grams = np.unique(np.concatenate([x for levels in fitted for g, _, c, _ in levels for x in (g, c)]))
        self.share = np.zeros((len(self.grams), len(languages)), dtype=np.float32)
        self.passed = np.ones((len(self.grams), len(languages)), dtype=np.float32)
        for j, levels in enumerate(fitted):
            for g, s, c, p in levels:
                self.share[np.searchsorted(self.grams, g), j] = s
                self.passed[np.searchsorted(self.grams, c), j] = p
        # calibration: entropy of a language's own texts; without any, nothing is rejected
        self.mean = np.full(len(languages), np.inf)
        self.drift = np.zeros(len(languages))
        self.spread = np.zeros(len(languages))

    def open(self) -> Models:
        self.at = HashIndex(self.grams)
        self.root = self.passed[int(np.searchsorted(self.grams, _ROOT))].astype(np.float64)
        return self

    def scores(self, chars: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Natural-log probability of each word in each language, and its number of predicted characters."""
        inside = np.ones(len(chars), dtype=bool)
        inside[first[:-1]] = False
        char = mix(chars.astype(U64) * _SPREAD + U64(1))
        found = self.at.find(char)
        p = np.full((len(chars), len(self.languages)), self.floor) * self.root
        hit = np.flatnonzero(found >= 0)
        p[hit] += self.share[found[hit]]
        gram = char
        for _ in range(1, self.order):
            # without its context an n-gram says nothing more than the shorter one
            at = np.flatnonzero((found[:-1] >= 0) & inside[1:]) + 1
            context, longer = found[at - 1], _longer(gram[at - 1], char[at])
            now = self.at.find(longer)
            better = p[at] * self.passed[context]
            hit = np.flatnonzero(now >= 0)
            better[hit] += self.share[now[hit]]
            p[at] = better
            found, gram = np.full(len(chars), -1, dtype=np.int32), np.zeros(len(chars), dtype=U64)
            found[at], gram[at] = now, longer
        p[first[:-1]] = 1.0
        return np.add.reduceat(np.log(np.maximum(p, 1e-12)), first[:-1], axis=0), np.diff(first) - 1

    def word_scores(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        return self.scores(*_of_words(words))


class _Scorer:
    """Scores of texts through their distinct words; words once scored are remembered by hash."""

    def __init__(self, models: Models):
        self.models = models.open()
        self._forget()

    def _forget(self) -> None:
        self.hash, self.score, self.size = np.zeros(0, U64), np.zeros((0, len(self.models.languages))), np.zeros(0, np.int64)

    def texts(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Per text: entropy a character in each language, characters, words, and whether it has a letter."""
        body, offsets = raw(texts)
        letters = np.concatenate(([0], np.cumsum(_ASCII_LETTER[body])))[offsets]
        lettered = np.diff(letters) > 0
        for i in np.flatnonzero(~lettered).tolist():
            lettered[i] = any(c.isalpha() for c in texts[i].as_py() or "")
        low = LOWER[body]
        w = split(low, offsets, LETTER_WORD)
        words = np.diff(w.first)
        total, chars = np.zeros((len(texts), len(self.models.languages))), np.zeros(len(texts))
        if len(w.hash):
            names, head, which = np.unique(w.hash, return_index=True, return_inverse=True)
            score, size = self._words(names, head, low, w)
            some = words > 0
            which = which.reshape(-1)
            total[some] = np.add.reduceat(score[which], w.first[:-1][some], axis=0)
            chars[some] = np.add.reduceat(size[which].astype(np.float64), w.first[:-1][some])
        return -total / np.maximum(chars, 1)[:, None], chars, words, lettered

    def _words(self, names: np.ndarray, head: np.ndarray, low: np.ndarray, w) -> tuple[np.ndarray, np.ndarray]:
        at = np.minimum(np.searchsorted(self.hash, names), max(0, len(self.hash) - 1))
        fresh = self.hash[at] != names if len(self.hash) else np.ones(len(names), dtype=bool)
        score, size = np.empty((len(names), len(self.models.languages))), np.empty(len(names), np.int64)
        score[~fresh], size[~fresh] = self.score[at[~fresh]], self.size[at[~fresh]]
        if fresh.any():
            score[fresh], size[fresh] = self.models.scores(*_characters(low, w.start[head[fresh]], w.stop[head[fresh]]))
            if len(self.hash) + np.count_nonzero(fresh) > REMEMBERED:
                self._forget()
            place = np.searchsorted(self.hash, names[fresh])
            self.hash, self.size = np.insert(self.hash, place, names[fresh]), np.insert(self.size, place, size[fresh])
            self.score = np.insert(self.score, place, score[fresh], axis=0)
        return score, size


def _word_counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for big in batches:
        for b in slices(big, "text"):
            low, offsets = raw(b.column("text"))
            low = LOWER[low]
            w = split(low, offsets, LETTER_WORD)
            names, code = np.unique(np.array(b.column("lang").to_pylist(), dtype=object), return_inverse=True)
            _, head, which = np.unique(w.hash, return_index=True, return_inverse=True)
            found, n = np.unique(code.reshape(-1)[w.text] * max(1, len(head)) + which.reshape(-1), return_counts=True)
            data, word = low.tobytes(), head[found % max(1, len(head))]
            cells = [data[s:e].decode("utf-8", "replace") for s, e in zip(w.start[word].tolist(), w.stop[word].tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array([names[i] for i in (found // max(1, len(head))).tolist()], pa.string()), pa.array(cells, pa.string()), pa.array(n, pa.int64())], ["lang", "word", "n"])


def _learner(order: int):
    def run(counted: pa.Table) -> pa.Table:
        languages = sorted(counted["lang"].unique().to_pylist())
        fitted, letters = [], set()
        for lang in languages:
            own = counted.filter(pc.equal(counted["lang"], lang)).sort_by("word")
            words = own["word"].to_pylist()
            letters.update(*map(str.lower, words))
            fitted.append(fit_language(words, own["n"].to_numpy(), order))
        models = Models(languages, fitted, len(letters) + 2, order)
        return pa.table({"models": pa.array([pickle.dumps(models)], pa.binary())})

    return run


def _calibrator(shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        models = shared.value
        scorer = _Scorer(models)
        for big in batches:
            for b in slices(big, "text"):
                h, _, words, _ = scorer.texts(b.column("text"))
                own = [models.languages.index(x) if x in models.languages else -1 for x in b.column("lang").to_pylist()]
                ok = [i for i, k in enumerate(own) if k >= 0 and words[i]]
                yield pa.RecordBatch.from_arrays(
                    [pa.array([models.languages[own[i]] for i in ok], pa.string()), pa.array([float(h[i, own[i]]) for i in ok], pa.float64()), pa.array([1.0 / int(words[i]) for i in ok], pa.float64())], ["lang", "h", "x"]
                )

    return run


def fit(docs: DataFrame, per_lang: int = PER_LANG, order: int = ORDER) -> Models | None:
    """Models of the languages that label ``docs`` (columns ``doc_id, text, lang``); None without any labelled text.

    At most about ``per_lang`` texts a language take part, chosen by a hash of the id. A quarter of them, chosen in the
    same way, is set aside: the mean entropy of a language's texts, and its variance as a constant and a part that falls
    with the number of words, are measured on it. A language whose quarter is empty, or everything, learns from all its
    texts and rejects none. Null texts and labels take no part.
    """
    spark = docs.sparkSession
    small_batches(spark)
    labelled = docs.filter("lang is not null and text is not null")
    sizes = {r[0]: r[1] for r in labelled.groupBy("lang").count().collect()}  # a row a language
    if not sizes:
        return None
    draw = F.pmod(F.xxhash64("doc_id", F.lit("language")), F.lit(1 << 20))
    limit = F.lit(0)
    for lang, n in sizes.items():
        limit = F.when(F.col("lang") == lang, F.lit(int(min(1.0, per_lang / n) * (1 << 20)))).otherwise(limit)
    aside = F.pmod(F.xxhash64("doc_id", F.lit("calibration")), F.lit(4)) == 0
    sample = written(labelled.filter(draw < limit).select(F.col("text").cast("string").alias("text"), "lang", aside.alias("aside")), "language-sample")
    held = {lang: (a, b) for lang, a, b in sample.groupBy("lang").agg(F.count_if("aside"), F.count_if(~F.col("aside"))).collect()}
    split_up = F.lit(False)
    for lang, (a, b) in held.items():
        if a and b:
            split_up = split_up | (F.col("lang") == lang)
    learn = sample.filter(~(split_up & F.col("aside"))).select("text", "lang")
    counted = learn.mapInArrow(_word_counts, "lang string, word string, n long").groupBy("lang", "word").agg(F.sum("n").alias("n"))
    # the sample is bounded: one task learns from it, and the driver gets no words
    built = counted.groupBy(F.lit(0).alias("all")).applyInArrow(_learner(order), "models binary").collect()
    if not built:
        return None
    models = pickle.loads(built[0][0])
    languages = models.languages
    shared = spark.sparkContext.broadcast(models)
    seen = sample.filter(split_up & F.col("aside")).select("text", "lang").mapInArrow(_calibrator(shared), "lang string, h double, x double")
    around = seen.join(F.broadcast(seen.groupBy("lang").agg(F.avg("h").alias("mean"))), "lang").withColumn("r", F.pow(F.col("h") - F.col("mean"), 2))
    stats = around.groupBy("lang").agg(F.first("mean"), F.avg("x"), F.avg("r"), F.covar_pop("x", "r"), F.var_pop("x"))
    for lang, mean, x, r, both, own in stats.collect():
        j = languages.index(lang)
        # squared deviation = drift^2 + spread^2 / words, by least squares; neither part is negative
        slope = max(both / own, 0.0) if own else 0.0
        models.mean[j], models.drift[j], models.spread[j] = mean, max(np.sqrt(max(r - slope * x, 0.0)), 0.02), max(np.sqrt(slope), LEAST_SPREAD)
    return models


def _predictor(shared, reject_z: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        models = shared.value
        scorer = _Scorer(models) if models is not None else None
        for big in batches:
            for b in slices(big, "text"):
                n = b.num_rows
                if scorer is None:
                    pred, score, reject = ["und"] * n, np.zeros(n), np.ones(n, dtype=bool)
                else:
                    h, chars, words, lettered = scorer.texts(b.column("text"))
                    best = h.argmin(axis=1)
                    odds = np.exp(-(h - h.min(axis=1, keepdims=True)) * (EVIDENCE * np.sqrt(chars))[:, None])
                    bound = models.mean[best] + reject_z * np.sqrt(models.drift[best] ** 2 + models.spread[best] ** 2 / np.maximum(words, 1))
                    score = np.where(lettered, 1.0 / odds.sum(axis=1), 0.0)
                    reject = (h.min(axis=1) > bound) | ~lettered
                    pred = [models.languages[k] if on else "und" for k, on in zip(best.tolist(), lettered.tolist(), strict=True)]
                cols = [b.column(k) for k in b.schema.names] + [pa.array(pred, pa.string()), pa.array(np.clip(score, 0.0, 1.0)), pa.array(reject, pa.bool_())]
                yield pa.RecordBatch.from_arrays(cols, [*b.schema.names, "lang_pred", "score", "rejected"])

    return run


def predict(docs: DataFrame, models: Models | None, reject_z: float = REJECT_Z) -> DataFrame:
    """``docs`` with ``lang_pred``, ``score`` (0 to 1) and ``rejected``, from column ``text`` alone.

    A text that is null or has no letter is ``und`` with score 0 and rejected, as
    are all texts where nothing was learned. Texts and words count whole,
    however long. The score is the share of the best language when each weighs
    exp(-entropy * ``EVIDENCE`` * sqrt(characters)). Ties go to the first
    language by name; rows that repeat are predicted alike. Columns of ``docs``
    with these names are replaced; its other columns stay. An empty table gives
    an empty result.
    """
    small_batches(docs.sparkSession)
    docs = docs.drop("lang_pred", "score", "rejected").withColumn("text", F.col("text").cast("string"))
    shared = docs.sparkSession.sparkContext.broadcast(models)
    schema = docs.withColumns({"lang_pred": F.lit(""), "score": F.lit(0.0), "rejected": F.lit(False)}).schema
    return docs.mapInArrow(_predictor(shared, reject_z), schema)


def language_report(docs: DataFrame) -> DataFrame:
    """``doc_id, held_out, lang_pred, score, rejected``: learned where crc32(doc_id) mod 4 is not 2, predicted for all."""
    models = fit(docs.filter(fold(4) != 2))
    rows = docs.select("doc_id", (fold(4) == 2).alias("held_out"), "text")
    return predict(rows, models).select("doc_id", "held_out", "lang_pred", "score", "rejected")
