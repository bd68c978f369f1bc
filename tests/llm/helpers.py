"""Plain versions of the text definitions, for tests."""

from __future__ import annotations

import collections
import random
import re

LOW = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")

#: Texts that every operator must take.
ODD = [None, "", " \n\t ", "Word", "word", "ÄÖ ü—x", "a" * 5000, "x " * 3000, "<|endoftext|> A<|endoftext|>b", "don't stop's 12ab, éJ̌ z\x1cq"]


def lower(t):
    return (t or "").translate(LOW)


def spaced(t):
    return re.findall(r"[^\x20\x09-\x0D]+", lower(t))


def plain(t):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", lower(t))


def docs(spark, texts, extra=True):
    """Documents with ids 0.., and columns whose names clash with outputs of operators."""
    rows = [(i, t, i * 2, "x", True) for i, t in enumerate(texts)]
    df = spark.createDataFrame(rows, "doc_id long, text string, n_tokens long, spans string, kept boolean")
    return df if extra else df.select("doc_id", "text")


def shingles(t, k=5):
    w = spaced(t)
    if not w:
        return frozenset()
    return frozenset(tuple(w[i : i + k]) for i in range(len(w) - k + 1)) if len(w) >= k else frozenset([tuple(w)])


def components(texts, k=5, num=80):
    sets = [shingles(t, k) for t in texts]
    by = collections.defaultdict(list)
    for i, s in enumerate(sets):
        for x in s:
            by[x].append(i)
    up = list(range(len(texts)))

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    for i, s in enumerate(sets):
        met = collections.Counter(j for x in s for j in by[x] if j > i)
        for j, c in met.items():
            if 100 * c >= num * (len(s) + len(sets[j]) - c):
                a, b = sorted((root(i), root(j)))
                up[b] = a
    return {(i, len(s), root(i)) for i, s in enumerate(sets)}


def family(seed, groups, copies, words=60, edits=3, vocabulary=400):
    """Groups of near copies with a passage that all share."""
    r = random.Random(seed)
    passage = [f"p{i}" for i in range(25)]
    out = []
    for g in range(groups):
        base = [f"w{r.randrange(vocabulary)}" for _ in range(words)] + passage
        for _ in range(copies):
            t = list(base)
            for _ in range(r.randrange(edits + 1)):
                t[r.randrange(words)] = f"e{r.randrange(vocabulary)}"
            out.append(" ".join(t))
    return out


def near(a, b, k):
    """Whether two strings lie within k edits."""
    if abs(len(a) - len(b)) > k:
        return False
    prev = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        cur = [i] + [10**6] * len(b)
        for j in range(max(1, i - k), min(len(b), i + k) + 1):
            cur[j] = min(prev[j] + 1, cur[j - 1] + 1, prev[j - 1] + (x != b[j - 1]))
        prev = cur
    return prev[-1] <= k
