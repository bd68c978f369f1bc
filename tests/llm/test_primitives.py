import random

import numpy as np
import pyarrow as pa
import pytest

from heavyfreq.llm import fm_index
from heavyfreq.llm.backoff_lm import _unmix
from heavyfreq.llm.bytetext import LOWER, PLAIN_WORD, SPACED_WORD, HashIndex, mix, raw, split
from heavyfreq.llm.license_scan import increasing_run, patience
from heavyfreq.llm.packing import deltas, pack, undeltas, unpack

from .helpers import ODD, plain, spaced


@pytest.mark.parametrize("inside,words", [(SPACED_WORD, spaced), (PLAIN_WORD, plain)])
def test_words(inside, words):
    texts = pa.array([*ODD, "ab", "cd", "a long-ish word: pneumonoultramicroscopic"])
    for arr in (texts, texts.slice(3, 6), texts.cast(pa.large_string())):
        body, offsets = raw(arr)
        low = LOWER[body]
        w = split(low, offsets, inside)
        data = low.tobytes()
        for i, t in enumerate(arr.to_pylist()):
            assert [data[a:b].decode() for a, b in zip(w.start[w.first[i] : w.first[i + 1]], w.stop[w.first[i] : w.first[i + 1]], strict=True)] == words(t)
        seen = {}
        for h, a, b in zip(w.hash.tolist(), w.start, w.stop, strict=True):
            assert seen.setdefault(data[a:b], h) == h
        assert len(set(seen.values())) == len(seen)


def test_hash_index_and_packing():
    keys = np.sort(mix(np.arange(5000, dtype=np.uint64)))
    index = HashIndex(keys[::2])
    got = index.find(keys)
    assert (got[::2] == np.arange(2500)).all() and (got[1::2] == -1).all()
    assert (_unmix(mix(keys)) == keys).all()
    back = unpack(pack(deltas(keys), np.arange(3, dtype=np.uint16), np.zeros(0, np.int64)))
    assert (undeltas(back[0]) == keys).all() and back[1].tolist() == [0, 1, 2] and len(back[2]) == 0


@pytest.mark.parametrize("seed", range(6))
def test_fm_index(seed):
    r = random.Random(seed)
    text = [r.choice([0, 1, 1, 2, 3, 4]) for _ in range(400)] if seed else [0, 1, 2, 1, 2, 1, 2, 0, 1, 2, 0, 0] + [1] * 50
    text = np.array(text, dtype=np.int64)
    index = fm_index.FMIndex(text, sample=5)
    whole = text.tolist() + [0] * int(text[-1] != 0)
    for size in (1, 2, 5):
        phrases = np.array([[r.randrange(1, 5) for _ in range(size)] for _ in range(40)])
        lo, hi = index.search(phrases)
        for p, a, b in zip(phrases.tolist(), lo, hi, strict=True):
            want = [i for i in range(len(whole) - size + 1) if whole[i : i + size] == p]
            assert sorted(index.locate(np.arange(a, b)).tolist()) == want


def test_patience():
    text, template = list("xxabcYdefzz"), list("abcdef")
    assert [i for _, i in patience(text, template)] == [0, 1, 2, 3, 4, 5]
    assert [values for values in ([3, 1, 2, 5, 4][i] for i in increasing_run([3, 1, 2, 5, 4]))] in ([1, 2, 5], [1, 2, 4])
    assert patience([], template) == [] and increasing_run([]) == []
