"""Sequential versions of the methods, as short as their rules; for tests only."""

from __future__ import annotations

from collections import Counter
from itertools import combinations


def lossy(stream, width):
    held, n = {}, 0
    for x in stream:
        n += 1
        now = -(-n // width)
        f, d = held.get(x, (0, now - 1))
        held[x] = (f + 1, d)
        if n % width == 0:
            held = {k: v for k, v in held.items() if sum(v) > now}
    return held


def lossy_sizes(stream, width, at):
    return {p: len(lossy(stream[:p], width)) for p in at}


def batched(stream, width, beta, admit):
    sets = itemsets([(x,) for x in stream], width, beta, 1, admit)
    return {k[0]: v for k, v in sets.items()}


def itemsets(baskets, width, beta, max_len, admit, all_subsets=False):
    held = {}
    size = width * beta
    for first in range(0, len(baskets), size):
        part = baskets[first : first + size]
        before, here = first // width, min(first + size, len(baskets)) // width
        started = -(-len(part) // width)
        counts = Counter(s for b in part for k in range(1, max_len + 1) for s in combinations(sorted(set(b)), k))
        fresh = {}
        for s in sorted(set(counts) | set(held), key=lambda s: (len(s), s)):
            above = [s[:-1]] if not all_subsets else list(combinations(s, len(s) - 1))
            if len(s) > 1 and any(a not in fresh for a in above):
                continue
            c = counts[s]
            if s in held:
                now = (held[s][0] + c, held[s][1])
                if sum(now) > here:
                    fresh[s] = now
            elif c and (c >= started if admit == "ge" else c > started):
                fresh[s] = (c, before)
        held = fresh
    return held


def fixed(stream, k):
    held = Counter()
    for x in stream:
        if x in held or len(held) < k:
            held[x] += 1
            continue
        while len(held) >= k:
            held = Counter({y: v - 1 for y, v in held.items() if v > 1})
        held[x] += 1
    return held


def streams():
    """Streams that every item method must see."""
    import random

    r = random.Random(5)
    yield "empty", []
    yield "short", list("abc")
    yield "one item", ["a"] * 23
    yield "unique", [f"x{i}" for i in range(40)]
    yield "sorted", sorted("abcdefgh" * 5)
    yield "reversed", sorted("abcdefgh" * 5, reverse=True)
    yield "burst", [f"y{i}" for i in range(30)] + ["z"] * 12 + [f"w{i}" for i in range(9)]
    for n in (31, 32, 33, 97):
        yield f"random {n}", [r.choice("aaaabbcdefghij") for _ in range(n)]
