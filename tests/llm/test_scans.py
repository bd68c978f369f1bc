import hashlib
import random

import pytest
from pyspark.sql import functions as F

from heavyfreq.llm.decontamination import Windows, contaminated_spans, decontamination_report, without_spans
from heavyfreq.llm.license_scan import TEMPLATES, license_matches, license_report, notices
from heavyfreq.llm.preference_format import conversations, neighbour_pairs, preference_records, preference_report, stale_reply_pairs

from . import helpers as h


def brute(texts, items, window=10):
    wins = {}
    for k, t in items:
        w = h.plain(t)
        if w:
            size = min(window, len(w))
            for i in range(len(w) - size + 1):
                wins.setdefault(tuple(w[i : i + size]), set()).add(k)
    out = []
    for t in texts:
        w = h.plain(t)
        hit, found = set(), set()
        for size in {len(x) for x in wins}:
            for i in range(len(w) - size + 1):
                got = wins.get(tuple(w[i : i + size]))
                if got:
                    hit.update(range(i, i + size))
                    found |= got
        out.append((len(w), hit, sorted(found)))
    return out


@pytest.mark.parametrize("block_bytes", [1 << 20, 150])
def test_decontamination(spark, block_bytes):
    r = random.Random(9)
    words = [f"v{i}" for i in range(30)]
    items = [(f"i{k}", " ".join(r.choice(words) for _ in range(n))) for k, n in enumerate((25, 12, 10, 3, 1, 14))] + [("null", None), ("blank", "--"), ("same", None)]
    items.append(("twin", items[0][1].upper()))
    texts = [*h.ODD]
    for _ in range(40):
        t = [r.choice(words) for _ in range(r.randrange(40))]
        w = h.plain(r.choice(items)[1])
        at = r.randrange(len(w) + 1)
        texts.append(", ".join(t[:9] + w[at:] + ["X"] + w + t[9:]))
    df, table = h.docs(spark, texts), spark.createDataFrame(items, "item_id string, text string")
    want = brute(texts, items)
    got = {x["doc_id"]: x for x in contaminated_spans(df, table, block_bytes=block_bytes).collect()}
    for i, (n, hit, found) in enumerate(want):
        covered = {j for s in got[i]["spans"] for j in range(s["first"], s["stop"])}
        assert (got[i]["n_words"], covered, list(got[i]["items"])) == (n, hit, found)
        assert all(a["stop"] < b["first"] for a, b in zip(got[i]["spans"], got[i]["spans"][1:], strict=False))
    cut = {x["doc_id"]: x for x in without_spans(df, table).collect()}
    for i, (_, hit, _) in enumerate(want):
        assert h.plain(cut[i]["text"]) == [w for j, w in enumerate(h.plain(texts[i])) if j not in hit] and cut[i]["n_tokens"] == 2 * i
    assert decontamination_report(df, table.limit(0)).filter("contaminated").count() == 0
    assert decontamination_report(df.limit(0), table).count() == 0


def test_items_without_an_id_contaminate(spark):
    items = spark.createDataFrame([(None, "one two three"), ("b", "three four"), (None, "five")], "item_id string, text string")
    got = {r["doc_id"]: r for r in decontamination_report(h.docs(spark, ["x one two three four", "five", "six"], False), items).collect()}
    assert [(got[i]["n_hit"], got[i]["n_items"], got[i]["contaminated"]) for i in range(3)] == [(4, 2, True), (1, 1, True), (0, 0, False)]
    assert got[0]["items_sha256"] == hashlib.sha256(b"b").hexdigest() and got[1]["items_sha256"] == hashlib.sha256(b"").hexdigest()


def test_licences(spark):
    noise = "the of and this under a text of no licence at all " * 5
    mit = TEMPLATES["MIT"]
    texts = [*h.ODD, noise, noise + "Released under the MIT License. " + noise, mit, noise + mit.replace("charge", "cost") + noise, "Released under the MIT License.\n" * 3, TEMPLATES["Apache-2.0 header"][:150]]
    got = [x["licenses"] for x in license_report(h.docs(spark, texts)).orderBy("doc_id").collect()]
    k = len(h.ODD)
    assert got[: k + 1] == [""] * (k + 1)
    assert got[k + 1] == "MIT notice" and got[k + 2] == "MIT" and got[k + 3] == "MIT" and got[k + 4] == "MIT notice"
    many = [x for x in license_matches(h.docs(spark, texts)).orderBy("doc_id").collect()][k + 4]["matches"]
    assert len(many) == 3 and [m["first"] for m in many] == [0, 5, 10]
    assert license_report(h.docs(spark, texts).limit(0)).count() == 0


def test_windows_stay_small():
    import tracemalloc

    r = random.Random(5)
    items = [(str(k), " ".join(f"w{r.randrange(9000)}" for _ in range(1000))) for k in range(170)]
    size = sum(len(t) for _, t in items)
    tracemalloc.start()
    win = Windows(items, 10)
    held, peak = tracemalloc.get_traced_memory()
    tracemalloc.stop()
    assert held < 5 * size and peak < 50 * size and len(win.sizes[10][0]) == 170 * 991


def longest_common(a, b):
    row = [0] * (len(b) + 1)
    for x in a:
        before = 0
        for j, y in enumerate(b, 1):
            before, row[j] = row[j], before + 1 if x == y else max(row[j], row[j - 1])
    return row[-1]


def test_notices_against_full_alignment():
    """Planted notices are found, and no report says more than a full alignment of its range would."""
    r = random.Random(11)
    words = [r.randrange(25) for _ in range(18)]
    for _ in range(150):
        text, spots = [], []
        for _ in range(r.randrange(4)):
            text += [r.choice([-1, -1, *words[:3], 30]) for _ in range(r.randrange(14))]
            copy = list(words)
            for _ in range(r.randrange(3)):
                copy[r.randrange(len(copy))] = -1
            spots.append((len(text), len(text) + len(copy)))
            text += copy
        text += [r.choice([-1, 30, words[5]]) for _ in range(r.randrange(30))]
        got = notices(text, words, 15)
        assert all(15 <= k <= longest_common(text[a:z], words) for a, z, k in got)
        assert all(a[1] <= b[0] for a, b in zip(got, got[1:], strict=False))
        assert all(any(a < z2 and a2 < z for a2, z2, _ in got) for a, z in spots)
        if not any(longest_common(text[i : i + 54], words) >= 15 for i in range(len(text))):
            assert not got


def test_notice_with_other_words_around(spark):
    top = "This document is licensed under the GNU General Public License, version 3. In this report the general reader finds this and that of the work, and the public version of it."
    far = "word " * 20_000
    got = {x["doc_id"]: x for x in license_matches(spark.createDataFrame([(0, top, "m"), (1, far + top + far, "m"), (2, far, None), (2, far, None)], "doc_id long, text string, matches string")).collect()}
    assert [m["license"] for m in got[0]["matches"]] == ["GPL-3.0 notice"] and [(m["license"], m["first"]) for m in got[1]["matches"]] == [("GPL-3.0 notice", 20_000)]
    assert got[2]["matches"] == [] and got[2]["n_words"] == 20_000


def test_preferences(spark):
    turns = [(0, 0, "user", "hi"), (0, 1, "assistant", "hello"), (0, 2, "user", "bye"), (1, 0, "user", "hi"), (1, 1, "assistant", "hey"), (2, 0, "user", "alone"), (None, 0, "user", "lost"), (4, 0, None, None), (5, 0, None, None)]
    turns += [(7, k, r, t) for k, (r, t) in enumerate((("user", "q"), ("assistant", "one"), ("user", "q2"), ("assistant", "two")))]
    df = spark.createDataFrame(turns, "conv_id long, turn long, role string, text string")
    convs = conversations(df)
    got = {r["pair_id"]: r for r in preference_records(neighbour_pairs(convs)).collect()}
    assert set(got) == {0, 2}
    r = got[0]
    assert r["n_common"] == 1 and r["prompt"] == "<|user|>\nhi\n"
    assert r["chosen"] == "<|assistant|>\nhello\n<|user|>\nbye\n" and r["rejected"] == "<|assistant|>\nhey\n"
    (span,) = r["chosen_mask"].split(",")
    a, b = map(int, span.split(":"))
    assert r["chosen"][a:b] == "hello"
    assert got[2]["n_common"] == 1 and got[2]["chosen"] == got[2]["rejected"] == "" and got[2]["chosen_mask"] == ""
    stale = preference_records(stale_reply_pairs(convs)).collect()
    assert [(x["pair_id"], x["n_common"]) for x in stale] == [(7, 3)] and stale[0]["rejected"].endswith("one\n") and stale[0]["chosen"].endswith("two\n")
    assert preference_report(df.limit(0)).count() == 0


def test_long_conversations(spark):
    turns = [(c, k, ("user", "assistant")[k % 2], f"turn {k}" if k < 1500 or c == 8 else f"other {k}") for c in (8, 9) for k in range(2000)]
    df = spark.createDataFrame(turns, "conv_id long, turn long, role string, text string").withColumn("prompt", F.lit("x"))
    got = preference_records(neighbour_pairs(conversations(df))).first()
    assert got["n_common"] == 1500 and got["prompt"].count("<|") == 1500
    for side, name in (("chosen", "turn"), ("rejected", "other")):
        spans = [tuple(map(int, x.split(":"))) for x in got[f"{side}_mask"].split(",")]
        assert [got[side][a:b] for a, b in spans] == [f"{name} {k}" for k in range(1501, 2000, 2)]
