import hashlib

import pytest

from heavyfreq.llm.components import components
from heavyfreq.llm.content_sort import exact_copies, kept_rows
from heavyfreq.llm.line_dedup import line_report, without_duplicate_lines
from heavyfreq.llm.prefix_groups import similar_components

from . import helpers as h


def test_exact_copies(spark):
    texts = [*h.ODD, *["Same text"] * 300, "same TEXT", *h.ODD]
    got = {r["doc_id"]: r for r in exact_copies(h.docs(spark, texts)).collect()}
    assert len(got) == len(texts)
    for i, t in enumerate(texts):
        same = [j for j, u in enumerate(texts) if h.lower(u) == h.lower(t)]
        r = got[i]
        assert (r["keep_id"], r["group_size"], r["kept"]) == (max(same), len(same), i == max(same))
        assert r["text_sha256"] == hashlib.sha256(h.lower(t).encode()).hexdigest()
    kept = kept_rows(h.docs(spark, texts))
    assert kept.columns == h.docs(spark, texts).columns
    assert {r["doc_id"] for r in kept.collect()} == {i for i, r in got.items() if r["kept"]}


def test_copies_with_null_and_repeated_ids(spark):
    df = spark.createDataFrame([(None, "a"), (None, "b"), (1, "a"), (1, "a"), (1, "c"), (2, "c")], "doc_id long, text string")
    got = sorted((str(r["doc_id"]), str(r["keep_id"]), r["group_size"], r["kept"]) for r in exact_copies(df).collect())
    assert got == sorted([("None", "1", 3, False), ("None", "None", 1, True), ("1", "1", 3, True), ("1", "1", 3, True), ("1", "2", 2, False), ("2", "2", 2, True)])
    assert sorted(map(str, (tuple(r) for r in kept_rows(df).collect()))) == sorted(map(str, [(None, "b"), (1, "a"), (1, "a"), (2, "c")]))
    assert exact_copies(df.limit(0)).count() == 0


@pytest.mark.parametrize("seed", [1, 2])
def test_near_copies(spark, seed):
    texts = [*h.ODD, *h.family(seed, 5, 9), *h.ODD[:6], "one two three four", "ONE two three  four", "p1 " * 40, *h.family(seed + 10, 1, 60, edits=6)]
    got = {tuple(r) for r in similar_components(h.docs(spark, texts)).collect()}
    assert got == h.components(texts)


def test_near_copies_with_null_ids_and_no_rows(spark):
    df = spark.createDataFrame([(None, "a b c d e f"), (5, "a b c d e f"), (5, "q r s t u v"), (7, "q r s t u v"), (9, None)], "doc_id long, text string")
    got = sorted((str(r[0]), r[1], str(r[2])) for r in similar_components(df).collect())
    assert got == [("5", 2, "5"), ("5", 2, "None"), ("7", 2, "5"), ("9", 0, "9"), ("None", 2, "None")]
    assert similar_components(df.limit(0)).count() == 0


def test_components(spark):
    links = [(i, i + 1) for i in range(40)] + [(100, 90), (100, 95), (3, 3), (0, 1)]
    got = {r["node"]: r["component"] for r in components(spark.createDataFrame(links, "a long, b long")).collect()}
    assert got == {**{i: 0 for i in range(41)}, 90: 90, 95: 90, 100: 90}


def line_texts():
    base = "The quick brown fox jumps over the lazy dog number {}"
    lines = [base.format(i) for i in (1, 2, 10, 100)] + ["Quite another line of good length", "Quite another line of good lengths!", "uite another line of good lengt", "short", "short"]
    common = "Read more\n \t\n\nRead more\n" + "This line stands in every text of the site\n" * 3
    return [common, "Read more", common + "Read  more\n ", "\n".join(lines[:5]), "\n".join(lines[3:]), "\n".join(reversed(lines)), None, "", "Quite another line of good length", "ünïcödé line with accents: äöü ß", "unïcödé line with accents: äöü s"]


def test_near_lines(spark):
    texts = line_texts()
    at = {}
    for i, t in enumerate(texts):
        for k, x in enumerate((t or "").split("\n")):
            if x.strip(" \t\r"):
                at.setdefault(x, []).append((i, k))
    names = list(at)
    up = {x: x for x in names}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for i, a in enumerate(names):
        for b in names[:i]:
            if len(a) >= 20 and len(b) >= 20 and h.near(a, b, 2):
                up[root(a)] = root(b)
    first = {}
    for x in names:
        first[root(x)] = min(first.get(root(x), (99, 99)), *at[x])
    gone = {(i, k) for x in names for i, k in at[x] if (i, k) > first[root(x)]}
    df = h.docs(spark, texts)
    got = {r["doc_id"]: r for r in line_report(df).collect()}
    for i, t in enumerate(texts):
        want = sorted(k for j, k in gone if j == i)
        assert got[i]["dropped"] == ",".join(map(str, want)) and got[i]["n_lines"] == len((t or "").split("\n"))
    cut = {r["doc_id"]: r["text"] for r in without_duplicate_lines(df).collect()}
    assert cut[6] is None and cut[8] == "" and cut[1] == "" and cut[0].startswith("Read more\n \t\n\nThis")
    assert line_report(df.limit(0)).count() == 0


def test_banded_distance(spark):
    import random

    from pyspark.sql import functions as F

    from heavyfreq.llm.line_dedup import banded_distance

    r = random.Random(8)
    pairs = []
    for _ in range(150):
        a = "".join(r.choice("abc") for _ in range(r.randrange(8, 14)))
        b = list(a)
        for _ in range(r.randrange(4)):
            k = r.randrange(len(b))
            b[k : k + 1] = r.choice([[], ["z"], [b[k], "y"]])
        pairs.append((a, "".join(b)))
    for k in (1, 2, 3):
        df = spark.createDataFrame([p for p in pairs if abs(len(p[0]) - len(p[1])) <= k], "a string, b string")
        for row in df.select("a", "b", banded_distance(F.col("a"), F.col("b"), k).alias("d"), F.levenshtein("a", "b").alias("w")).collect():
            assert (row["d"] if row["w"] <= k else row["d"] > k) == (row["w"] if row["w"] <= k else True), row


def test_segment_keys_are_few_and_lose_no_pair(spark):
    import random

    from heavyfreq.llm.line_dedup import segment_keys

    draw, lines = random.Random(5), []
    for n in (20, 21, 22, 23, 40):
        for _ in range(12):
            line = [draw.choice("ab") for _ in range(n)]
            lines.append("".join(line))
            for _ in range(6):
                near = list(line)
                if draw.random() < 0.7:
                    near.pop(draw.randrange(n))
                    near.insert(draw.randrange(n), draw.choice("cd"))
                else:
                    near[draw.randrange(n)], near[draw.randrange(n)] = "e", "f"
                lines.append("".join(near))
    df = spark.createDataFrame([(x, len(x)) for x in dict.fromkeys(lines)], "line string, n int")
    keys = segment_keys(df, 2)
    assert keys.count() == 11 * df.count() and keys.select("token", "gid", "indexed").distinct().count() == keys.count()
    by_line = {}
    for r in keys.join(df.selectExpr("xxhash64(line) as gid", "line"), "gid").collect():
        by_line.setdefault(r["line"], {})[r["token"]] = by_line.get(r["line"], {}).get(r["token"], 0) | r["indexed"]
    for x in by_line:
        for y in by_line:
            if x < y and len(x) == len(y) and h.near(x, y, 2):
                assert any(by_line[x][t] | by_line[y][t] for t in by_line[x].keys() & by_line[y].keys()), (x, y)
