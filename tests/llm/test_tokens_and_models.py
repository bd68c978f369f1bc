import collections
import hashlib
import math
import random
import re
import zlib

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from heavyfreq.llm import backoff_lm, language_id, toxicity
from heavyfreq.llm.queries import ORACLE_SQL, QUERIES, vocabulary
from heavyfreq.llm.word_bpe import encode_texts, encoding_digests

from . import helpers as h


@pytest.mark.parametrize("chunk_bytes,range_bytes", [(1 << 20, 1 << 20), (300, 200)])
def test_bpe_equals_the_tokenizer(spark, chunk_bytes, range_bytes):
    from tokenizers import Tokenizer

    r = random.Random(3)
    alphabet = list("aAbJI'sdlve <|>endoftext12.,!?-\n\t") + ["́", "̌", "̇", "É", "ß", "Σ", "日", "—", " ", "<|endoftext|>", "'s", "İ"]
    texts = [*h.ODD, "é日" * 6000, "q" * 10_000, *["".join(r.choice(alphabet) for _ in range(r.randrange(60))) for _ in range(300)]]
    tok = Tokenizer.from_file(vocabulary())
    tok.no_truncation()
    tok.no_padding()
    df = h.docs(spark, texts)
    got = {x["doc_id"]: x for x in encode_texts(df, vocabulary(), chunk_bytes=chunk_bytes, range_bytes=range_bytes).collect()}
    for i, t in enumerate(texts):
        ids = tok.encode(t or "", add_special_tokens=False).ids
        assert np.frombuffer(got[i]["ids"], "<u4").tolist() == ids, t
        assert got[i]["n_tokens"] == len(ids) and got[i]["decoded"] == tok.decode(ids, skip_special_tokens=False) and got[i]["spans"] == "x"
    if chunk_bytes == 300:
        d = {x["doc_id"]: x for x in encoding_digests(df, vocabulary()).collect()}
        assert all(d[i]["ids_sha256"] == hashlib.sha256(got[i]["ids"]).hexdigest() for i in got)
        assert encode_texts(df.limit(0), vocabulary()).count() == 0


def ngram_model(texts, order, least):
    """Probabilities by the definition: discounted shares over add-0.1 unigrams, n-grams below ``least`` unseen."""
    tok = [[*h.spaced(t), "\0end"] for t in texts]
    uni = collections.Counter(w for x in tok for w in x)
    total, kinds = sum(uni.values()), len(uni)
    grams = [collections.Counter() for _ in range(order + 1)]
    for x in tok:
        seq = ["\0begin", *x]
        for k in range(2, order + 1):
            for i in range(len(seq) - k + 1):
                grams[k][tuple(seq[i : i + k])] += 1
    for k in range(2, order + 1):
        grams[k] = {g: c for g, c in grams[k].items() if c >= least and (k == 2 or (g[:-1] in grams[k - 1] and g[1:] in grams[k - 1]))}
    follows = lambda ctx: len(texts) if ctx == ("\0begin",) else uni[ctx[0]] if len(ctx) == 1 else grams[len(ctx)].get(ctx, 0)

    def p(ctx, w):
        if not ctx:
            return (uni[w] + 0.1) / (total + 0.1 * (kinds + 1))
        if len(ctx) > 1 and ctx not in grams[len(ctx)] or not follows(ctx):
            return p(ctx[1:], w)
        found = {g: c for g, c in grams[len(ctx) + 1].items() if g[:-1] == ctx}
        left = 1 - sum((c - 0.75) / follows(ctx) for c in found.values())
        return max(found.get((*ctx, w), 0.75) - 0.75, 0) / follows(ctx) + left * p(ctx[1:], w)

    def score(t):
        seq = ["\0begin", *h.spaced(t), "\0end"]
        return sum(math.log10(p(tuple(seq[max(0, i - order + 1) : i]), seq[i])) for i in range(1, len(seq)))

    return uni, total, kinds, score


@pytest.mark.parametrize("order,words", [(2, 1 << 19), (3, 1 << 19), (3, 8)])
def test_language_model(spark, order, words):
    r = random.Random(1)
    train = [" ".join(r.choice(["a", "a", "b", "c", "d", "e f g", "h i"]) for _ in range(r.randrange(1, 90))) for _ in range(30)] + ["", None]
    ask = train[:6] + ["zz a b", "", None, "a " * 300]
    model, counted = backoff_lm.train(h.docs(spark, train, False).selectExpr("doc_id", "false as held_out", "text"), order, word_limit=words)
    got = {x["doc_id"]: x for x in backoff_lm.score_texts(h.docs(spark, ask, False).selectExpr("doc_id", "true as held_out", "text"), model, counted).collect()}
    uni, total, kinds, score = ngram_model(train, order, 2)
    for i, t in enumerate(ask):
        tok = [*h.spaced(t), "\0end"]
        assert (got[i]["n_tokens"], got[i]["n_known"], got[i]["train_tokens"]) == (len(tok), sum(w in uni for w in tok), total)
        assert got[i]["base_score"] == pytest.approx(sum(math.log10((uni[w] + 0.1) / (total + 0.1 * (kinds + 1))) for w in tok))
        if words > 8:
            assert got[i]["score"] == pytest.approx(score(t))
        else:
            assert got[i]["score"] < 0


def test_language_model_keeps_all_ngrams_at_any_size(spark):
    """Few tokens a hash range, many words: what occurs twice is kept whatever the limit."""
    r = random.Random(6)
    train = [" ".join(f"w{int(r.paretovariate(0.6)) % 400}" for _ in range(80)) for _ in range(60)]
    frame = h.docs(spark, train, False).selectExpr("doc_id", "false as held_out", "text")
    model, learned = backoff_lm.train(frame, 3, word_limit=16)
    got = {x["doc_id"]: x["score"] for x in backoff_lm.score_texts(frame, model, learned).collect()}
    *_, score = ngram_model(train, 3, 2)
    assert all(got[i] == pytest.approx(score(t)) for i, t in enumerate(train))


def test_language_model_without_training(spark):
    none = h.docs(spark, ["a"], False).selectExpr("doc_id", "false as held_out", "text")
    model, counted = backoff_lm.train(none.limit(0))
    r = backoff_lm.score_texts(none, model, counted).first()
    assert (r["n_tokens"], r["n_known"], r["train_tokens"]) == (2, 0, 0)
    assert backoff_lm.lm_report(none.limit(0)).count() == 0


def labelled(n=400):
    r = random.Random(2)
    kinds = {"aa": ["ba", "lu", "mi"], "bb": ["tor", "ken", "zik"], "cc": ["çé", "ôu", "ña"]}
    rows = []
    for i in range(n):
        k = r.choice(list(kinds))
        rows.append((i, " ".join("".join(r.choice(kinds[k]) for _ in range(r.randrange(1, 4))) for _ in range(r.randrange(3, 40))), k))
    return rows


def test_language_id(spark):
    rows = labelled() + [(1000, None, "aa"), (1001, "12 34 !!", "aa"), (1002, "ba lu", None), (1003, "—", None), (1004, "qxqxq wvwv " * 50, None)]
    got = {r["doc_id"]: r for r in language_id.language_report(spark.createDataFrame(rows, "doc_id long, text string, lang string")).collect()}
    assert all(got[i]["lang_pred"] == k for i, _, k in rows[:400])
    assert all(got[i]["held_out"] == (zlib.crc32(str(i).encode()) % 4 == 2) for i, _, _ in rows)
    assert sum(got[i]["rejected"] for i in range(400)) == 0
    assert got[1000]["lang_pred"] == got[1001]["lang_pred"] == got[1003]["lang_pred"] == "und" and got[1002]["lang_pred"] == "aa"
    assert got[1004]["rejected"] and all(0 <= r["score"] <= 1 for r in got.values())


def kneser_ney(words, counts, order, alphabet):
    """Natural-log probability of a word by the definition of interpolated Kneser-Ney."""
    seen = [collections.Counter() for _ in range(order + 1)]
    for w, c in zip(words, counts, strict=True):
        t = ["<", *w, ">"]
        for k in range(1, order + 1):
            for i in range(int(k == 1), len(t) - k + 1):
                seen[k][tuple(t[i : i + k])] += c
    kept, off = [{} for _ in range(order + 1)], [0.0] * (order + 1)
    for k in range(1, order + 1):
        for g, c in seen[k].items():
            n = c if k == order or g[0] == "<" else sum(u[1:] == g for u in seen[k + 1])
            if n:
                kept[k][g] = n
        a, b = (sum(v == x for v in kept[k].values()) for x in (1, 2))
        off[k] = a / (a + 2 * b) if a and b else 0.5

    def p(context, c):
        k = len(context) + 1
        low = p(context[1:], c) if context else 1 / (alphabet + 1)
        after = {g: v for g, v in kept[k].items() if g[:-1] == context}
        if not after:
            return low
        return (max(after.get((*context, c), 0) - off[k], 0) + sum(min(v, off[k]) for v in after.values()) * low) / sum(after.values())

    def word(w):
        t = ("<", *w, ">")
        return sum(math.log(p(t[max(0, i - order + 1) : i], t[i])) for i in range(1, len(t)))

    return word


def test_kneser_ney_by_definition():
    words, counts = ["banana", "bandana", "nab", "a", "日本語", "çà"], [5, 2, 1, 9, 2, 1]
    models = language_id.Models(["x"], [language_id.fit_language(words, np.array(counts))], 12, 5).open()
    want = kneser_ney(words, counts, 5, 12)
    ask = ["banana", "ban", "zz", "nabandanab", "a", "日本", "x" * 70 + "banana", "BANANA"]
    got, size = models.word_scores(ask)
    assert got[:, 0] == pytest.approx([want(w.lower()) for w in ask], rel=1e-5) and size.tolist() == [len(w) + 1 for w in ask]
    for gram, share, context, passed in language_id.fit_language(words, np.array(counts)):
        assert share.sum() + passed.sum() == pytest.approx(len(context))


def test_language_scores_by_definition(spark):
    """Predictions of whole texts against entropies from word scores; a long word counts whole."""
    rows = labelled(120)
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    models = language_id.fit(docs)
    ask = ["ba lu mi", "baba " + "torkenzik" * 200, "çéôu" * 300 + " ba", "— " * 150, "☃" * 400, "1 2 3", "", None, "É"]
    frame = spark.createDataFrame([(i, t, 0.5) for i, t in enumerate(ask)], "doc_id long, text string, score double")
    got = {r["doc_id"]: r for r in language_id.predict(frame, models).collect()}
    models.open()
    for i, t in enumerate(ask):
        words = re.findall(r"[A-Za-z\u0080-\U0010ffff]+", t or "")
        if not any(c.isalpha() for c in t or ""):
            assert (got[i]["lang_pred"], got[i]["score"], got[i]["rejected"]) == ("und", 0.0, True)
            continue
        score, size = models.word_scores(words)
        entropy = -score.sum(axis=0) / size.sum()
        weight = np.exp(-(entropy - entropy.min()) * language_id.EVIDENCE * math.sqrt(size.sum()))
        assert got[i]["lang_pred"] == models.languages[int(entropy.argmin())] and got[i]["score"] == pytest.approx(1 / weight.sum())
    assert [got[i]["lang_pred"] for i in range(3)] == ["aa", "bb", "cc"]


def test_rare_languages_are_not_rejected_unmeasured(spark):
    rows = labelled(200) + [(5000 + i, "wex vox wix", "dd") for i in range(2)]
    got = {r["doc_id"]: r for r in language_id.predict(spark.createDataFrame(rows, "doc_id long, text string, lang string"), language_id.fit(spark.createDataFrame(rows, "doc_id long, text string, lang string"))).collect()}
    assert all(got[5000 + i]["lang_pred"] == "dd" and not got[5000 + i]["rejected"] for i in range(2))
    assert not any(got[i]["rejected"] for i in range(200))


def test_language_models_are_not_learned_by_the_driver(spark, monkeypatch):
    import os

    driver, learn = os.getpid(), language_id.fit_language

    def elsewhere(*a):
        assert os.getpid() != driver
        return learn(*a)

    monkeypatch.setattr(language_id, "fit_language", elsewhere)
    models = language_id.fit(spark.createDataFrame(labelled(), "doc_id long, text string, lang string"))
    assert models.languages and len(models.grams) == len(models.share) == len(models.passed) > 0


def test_language_id_without_labels(spark):
    rows = spark.createDataFrame([(1, "abc", None), (2, None, None)], "doc_id long, text string, lang string")
    assert {r["lang_pred"] for r in language_id.language_report(rows).collect()} == {"und"}
    assert language_id.language_report(rows.limit(0)).count() == 0


def test_toxicity(spark):
    r = random.Random(4)
    rows, labels = [], []
    for i in range(600):
        bad = r.random() < 0.2
        t = [f"w{r.randrange(300)}" for _ in range(40)] + (["nasty", "vile"] if bad else [])
        r.shuffle(t)
        rows.append((i, " ".join(t)))
        labels.append((i, 0, int(bad)))
    rows += [(600 + i, t) for i, t in enumerate(h.ODD)]
    docs, marks = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, quality int, toxic int")
    got = {x["doc_id"]: x for x in toxicity.toxicity_report(docs, marks).collect()}
    held = [(i, y) for i, _, y in labels if zlib.crc32(str(i).encode()) % 5 == 0]
    assert all(got[i]["held_out"] for i, _ in held) and sum(got[i]["predicted"] == y for i, y in held) >= 0.97 * len(held)
    assert all(0 <= x["score"] <= 1 and x["predicted"] == (x["score"] >= 0.5) for x in got.values())
    assert toxicity.toxicity_report(docs, marks.limit(0)).count() == len(rows) and toxicity.toxicity_report(docs.limit(0), marks).count() == 0


def plain_ftrl(texts, labels, epochs):
    """Weights by feature, one example after another, from the update rule."""
    z, n = collections.defaultdict(float), collections.defaultdict(float)

    def weight(c):
        l1 = 0.0 if c == "bias" else toxicity.L1
        return 0.0 if abs(z[c]) <= l1 else (math.copysign(l1, z[c]) - z[c]) / ((toxicity.BETA + math.sqrt(n[c])) / toxicity.ALPHA + toxicity.L2)

    def cells(t):
        w = h.plain(t)
        return {*w, *zip(w, w[1:], strict=False), *((a, None, b) for a, b in zip(w, w[2:], strict=False)), "bias"}

    for _ in range(epochs):
        for t, y in zip(texts, labels, strict=True):
            on = sorted(cells(t), key=str)
            old = {c: weight(c) for c in on}
            g = 1 / (1 + math.exp(-sum(old.values()))) - y
            for c in on:
                step = (math.sqrt(n[c] + g * g) - math.sqrt(n[c])) / toxicity.ALPHA
                z[c] += g - step * old[c]
                n[c] += g * g
    return lambda t: 1 / (1 + math.exp(-sum(weight(c) for c in cells(t))))


def test_toxicity_by_definition(spark):
    r = random.Random(12)
    texts = [" ".join(r.choice(["good", "bad", "fine", "vile", f"w{r.randrange(9)}"]) for _ in range(r.randrange(12))) for _ in range(150)]
    labels = [int("vile" in t) for t in texts]
    docs = spark.createDataFrame([(i, t, "s") for i, t in enumerate(texts)] + [(900, None, "s"), (901, "vile " * 30_000, "s")], "doc_id long, text string, score string")
    weights = toxicity.fit(docs, spark.createDataFrame([(i, y) for i, y in enumerate(labels)], "doc_id long, toxic int"))
    order = [x["doc_id"] for x in docs.filter("doc_id < 900").orderBy(F.pmod(F.xxhash64("doc_id", F.lit("toxicity")), F.lit(1 << 30)), "text").collect()]
    score = plain_ftrl([texts[i] for i in order], [labels[i] for i in order], toxicity.EPOCHS)
    got = {x["doc_id"]: x["score"] for x in toxicity.score_texts(docs, weights).collect()}
    assert all(got[i] == pytest.approx(score(t), rel=1e-6) for i, t in [*enumerate(texts), (900, ""), (901, "vile " * 3)])


TABLES = "documents benchmark conversations labels".split()


def rows_of(names, data):
    return sorted(tuple(str(v) for _, v in sorted(zip(names, r, strict=True))) for r in data)


@pytest.mark.parametrize("name", sorted(ORACLE_SQL))
def test_against_sql(spark, small, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{small}/{t}.parquet'")
    df = QUERIES[name](spark, small)
    got = con.execute(ORACLE_SQL[name])
    assert rows_of(df.columns, [tuple(r) for r in df.collect()]) == rows_of([c[0] for c in got.description], got.fetchall())
