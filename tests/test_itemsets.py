import random

import pytest
from pyspark.sql import functions as F

from heavyfreq.operators import cube, iceberg, itemset_rivals, itemsets, rules, word_pairs
from heavyfreq.params import Params

from . import reference as ref

P2 = Params("0.6", "0.5")


def frame(spark, baskets):
    return spark.createDataFrame([(i + 1, sorted(set(b))) for i, b in enumerate(baskets)], "tid long, items array<string>")


def entries(df):
    return {tuple(r["itemset"]): (r["f"], r["delta"]) for r in df.collect()}


def random_baskets(seed, n):
    r = random.Random(seed)
    return [tuple(x for x in "abcdef" if r.random() < 0.45) for _ in range(n)]


HAND = ["ab", "abc", "ac", "ab", "bd", "b", "ab", "d"]


def test_hand_example(spark):
    df = frame(spark, HAND)
    first = entries(itemsets.lossy_itemsets(df.filter("tid <= 4"), P2, beta=2, max_len=3))
    assert first == {("a",): (4, 0), ("a", "b"): (3, 0), ("a", "c"): (2, 0), ("b",): (3, 0), ("c",): (2, 0)}
    assert entries(itemsets.lossy_itemsets(df, P2, beta=2, max_len=3)) == {("a",): (5, 0), ("b",): (6, 0), ("d",): (2, 2)}
    assert entries(itemsets.lossy_itemsets(df, P2, beta=2, max_len=3, admit="gt")) == {("a",): (5, 0), ("b",): (6, 0)}


@pytest.mark.parametrize("seed,n,admit", [(1, 37, "ge"), (2, 40, "gt")])
def test_sequential_rule(spark, seed, n, admit):
    baskets = random_baskets(seed, n)
    p = Params("0.3", "0.25")
    df = frame(spark, baskets)
    assert entries(itemsets.lossy_itemsets(df, p, beta=2, max_len=3, admit=admit)) == ref.itemsets(baskets, 4, 2, 3, admit)
    assert entries(itemsets.lossy_itemsets(df, p, beta=2, max_len=3, admit=admit, prune="all_subsets")) == ref.itemsets(baskets, 4, 2, 3, admit, True)
    state, buckets = itemsets.mine_shard([sorted(b) for b in baskets], 4, 2, 3, admit)
    assert state == ref.itemsets(baskets, 4, 2, 3, admit) and buckets == n // 4


def test_bounds_hold_for_all_options(spark):
    baskets = random_baskets(5, 60)
    p = Params("0.3", "0.1")
    df = frame(spark, baskets)
    truth = {tuple(r["itemset"]): r["n"] for r in itemset_rivals.apriori(df, 1).collect()}
    for options in ({"beta": 2}, {"beta": 3, "singleton_prune": True}, {"buffer_bytes": 200}, {"beta": 2, "final_prune": True}):
        got = entries(itemsets.lossy_itemsets(df, p, **options))
        assert all(f <= truth[s] <= f + d for s, (f, d) in got.items())
        assert {s for s, n in truth.items() if n > 0.3 * 60} <= set(got)
    got = entries(itemsets.lossy_itemsets_sharded(df, p, F.pmod("tid", F.lit(3)), beta=1))
    assert all(f <= truth[s] <= f + d for s, (f, d) in got.items())


def test_empty_and_blank_baskets(spark):
    assert itemsets.lossy_itemsets(frame(spark, []), P2, beta=1).count() == 0
    assert entries(itemsets.lossy_itemsets(frame(spark, ["", "a", "a", ""]), P2, beta=1, max_len=2)) == ref.itemsets(["", "a", "a", ""], 2, 1, 2, "ge")


def test_exact_rivals_agree(spark):
    from pyspark.ml.fpm import FPGrowth

    baskets = random_baskets(7, 80)
    df = frame(spark, baskets)
    least = 20
    want = {tuple(r["itemset"]): r["n"] for r in itemset_rivals.apriori(df, least, 6).collect()}
    fp = FPGrowth(itemsCol="items", minSupport=least / 80).fit(df).freqItemsets
    assert {tuple(sorted(r["items"])): r["freq"] for r in fp.collect()} == want
    parts = itemset_rivals.partitioned_itemsets(df, "0.25", F.pmod("tid", F.lit(4)), 6)
    assert {tuple(r["itemset"]): r["n"] for r in parts.collect()} == want
    sampled = itemset_rivals.sampled_itemsets(df, Params("0.25", "0.05"), 40, "0.15", max_len=6).collect()
    assert all(r["border_valid"] for r in sampled) and {tuple(r["itemset"]): r["n"] for r in sampled} == want
    followed = itemset_rivals.interval_itemsets(df, Params("0.25", "0.05"), 1, 6).collect()
    assert {s for s in want} <= {tuple(r["itemset"]) for r in followed}
    assert {tuple(r["itemset"]): r["n"] for r in itemset_rivals.interval_itemsets_exact(df, Params("0.25", "0.05"), 1, 6).collect()} == want


@pytest.mark.parametrize("baskets", [random_baskets(9, 40), ["abcdefghij", "abcdefghij", "bcj", "k"]])
def test_preorder_round_trip(spark, baskets):
    sets = itemsets.lossy_itemsets(frame(spark, baskets), Params("0.3", "0.25"), beta=1)
    assert sets.agg(F.max("level")).first()[0] >= 2
    rows = [(i, r["tree"], r["item"], r["f"], r["delta"], r["level"]) for i, r in enumerate(itemsets.to_preorder(sets).collect())]
    assert rows[0][5] == 0
    kind = "place long, tree string, item string, f long, delta long, level int"
    assert entries(itemsets.from_preorder(spark.createDataFrame(rows, kind))) == entries(sets)
    assert itemsets.from_preorder(spark.createDataFrame([], kind)).count() == 0


def test_long_sets_are_not_cut(spark):
    whole = "abcdefgh"
    df = frame(spark, [whole] * 5)
    p = Params("0.5", "0.25")
    assert itemsets.lossy_itemsets(df, p, beta=1).count() == itemset_rivals.apriori(df, 3).count() == 2**8 - 1
    assert itemset_rivals.partitioned_itemsets(df, "0.5", F.pmod("tid", F.lit(2))).count() == itemsets.lossy_itemsets_sharded(df, p, itemsets.shards_of(df), beta=1).count() == 2**8 - 1


def test_blocks_carry_the_synopsis(spark):
    baskets = random_baskets(13, 29)
    p = Params("0.3", "0.25")
    df = frame(spark, baskets)
    assert entries(itemsets.lossy_itemsets(df, p, beta=2, block=2)) == ref.itemsets(baskets, 4, 2, 9, "ge")
    assert entries(itemsets.lossy_itemsets(df, p, beta=2, block=2, singleton_prune=True)) == entries(itemsets.lossy_itemsets(df, p, beta=2, singleton_prune=True))
    traced = {r["batch"]: r["entries"] for r in itemsets.lossy_itemsets(df, p, beta=2, trace=True, block=2).collect()}
    assert traced == {b: len(ref.itemsets(baskets[: 8 * b], 4, 2, 9, "ge")) for b in (1, 2, 3, 4)}


def test_loads_equal_the_sequential_rule(spark, tmp_path):
    from heavyfreq.state import ItemsetState

    baskets = random_baskets(17, 41)
    state = ItemsetState(spark, f"file://{tmp_path}/s", Params("0.3", "0.25"), 2, "string")
    at = 0
    for k, size in enumerate((11, 3, 20)):
        part = frame(spark, baskets[at : at + size])
        at += size
        state.advance(k + 1, part)
        now, n = state.current()
        assert n == at and entries(now) == ref.itemsets(baskets[:at], 4, 2, 9, "ge")
    state.advance(3, part)  # the same load again
    assert entries(state.current()[0]) == ref.itemsets(baskets, 4, 2, 9, "ge")


def test_rules(spark):
    df = frame(spark, ["ab", "ab", "a", "b"])
    got = rules.rules(itemset_rivals.apriori(df, 1, 2), df.agg(F.count("*").alias("n_total")), 0.1).collect()
    assert {(r["antecedent"][0], r["consequent"][0]): (r["support"], round(r["confidence"], 4)) for r in got} == {("a", "b"): (0.5, 0.6667), ("b", "a"): (0.5, 0.6667)}


def test_cubes_agree(spark):
    rows = [(i + 1, "x" if i % 3 else "y", i % 2, i % 5) for i in range(60)]
    df = spark.createDataFrame(rows, "tid long, a string, b long, c long")
    key = lambda r: (r["a"], r["b"], r["c"], r["gid"], r["n"])
    assert sorted(map(str, map(key, cube.cube_exact(df, ["a", "b", "c"], 8).collect()))) == sorted(map(str, map(key, cube.cube_bottom_up(df, ["a", "b", "c"], 8).collect())))
    two = cube.cube_two_pass(df, ["a", "b", "c"], Params("0.2", "0.05"), "b", beta=1).collect()
    want = {(r["a"], r["b"] and str(r["b"]) if r["b"] is not None else None, None if r["c"] is None else str(r["c"])): r["n"] for r in cube.cube_exact(df, ["a", "b", "c"], 12).collect()}
    assert {(r["a"], r["b"], r["c"]): r["n"] for r in two} == {(a, None if b is None else str(b), c): n for (a, b, c), n in want.items()}


def test_hash_filters_lose_nothing(spark):
    df = spark.createDataFrame([(i % 7, i % 3) for i in range(200)], "a long, b long")
    want = {tuple(r) for r in iceberg.iceberg_exact(df, ["a", "b"], 10).collect()}
    assert {tuple(r) for r in iceberg.iceberg_hash_two_pass(df, ["a", "b"], 10, cells=8, rounds=2).collect()} == want
    passed = {tuple(r) for r in iceberg.multistage_filter(df, ["a", "b"], 10, cells=8).collect()}
    assert {(a, b) for a, b, _ in want} <= passed


def test_word_pairs(spark):
    df = frame(spark, ["ab", "abc", "abz", "cz"])
    got = {(r["a"], r["b"]): r["n"] for r in word_pairs.frequent_word_pairs(df, 2).collect()}
    assert got == {("a", "b"): 3}
    hashed = {(r["a"], r["b"]): r["n"] for r in iceberg.pairs_hash_filtered(df, 2, cells=4).collect()}
    assert hashed == got


def test_jobs_do_not_grow_with_batches(spark, monkeypatch):
    """Findings F1, F4, F7, F12, F13, F16: a table was written for every 32 batches and size of sets."""
    written = []
    settled = itemsets.settled
    monkeypatch.setattr(itemsets, "settled", lambda df: written.append(1) or settled(df))
    baskets = random_baskets(19, 140)
    got = entries(itemsets.lossy_itemsets(frame(spark, baskets), Params("0.6", "0.5"), beta=1))
    assert got == ref.itemsets(baskets, 2, 1, 9, "ge") and len(written) <= 12


def test_parts_and_shards_do_not_show(spark, monkeypatch):
    baskets = random_baskets(23, 61)
    p = Params("0.3", "0.25")
    for size, cells in ((1, 1 << 22), (9, 8)):
        monkeypatch.setattr(itemsets, "PART", size)
        monkeypatch.setattr(itemsets, "CELLS", cells)
        for every in (False, True):
            got = entries(itemsets.lossy_itemsets(frame(spark, baskets), p, beta=2, prune="all_subsets" if every else "prefix"))
            assert got == ref.itemsets(baskets, 4, 2, 9, "ge", every)


def test_extensions_in_pieces_count_alike(monkeypatch):
    import numpy as np
    import pyarrow as pa

    from heavyfreq.operators import batch_sets

    baskets = [sorted(set(b)) for b in random_baskets(29, 50)]
    table = pa.table({"batch": [3 + i // 20 for i in range(50)], "items": baskets, "w": [1 + i % 3 for i in range(50)]})
    part = batch_sets.Part.of(table, 3, 3)
    found = {}
    for at_once in (1 << 22, 5):
        monkeypatch.setattr(batch_sets, "AT_ONCE", at_once)
        sets = {tuple(x) for s in batch_sets.local_sets(part, np.array([4, 4, 4]), None, None) for x in s.tolist()}
        by_size = [np.array(sorted(s for s in sets if len(s) == n)) for n in range(2, 1 + max(map(len, sets)))]
        wanted = [(np.arange(len(s)) + 1000 * n, s) for n, s in enumerate(by_size)]
        counts = {int(i): c.tolist() for ids, t in batch_sets.set_counts(part, wanted) for i, c in zip(ids, t, strict=True)}
        found[at_once] = (sets, counts)
    assert found[5] == found[1 << 22]
    names = part.values.to_pylist()
    sets, counts = found[5]
    assert sets
    for n, s in enumerate(by_size):
        for i, codes in enumerate(s):
            inside = {names[c] for c in codes}
            true = [sum(1 + i % 3 for i in range(50) if i // 20 == b and inside <= set(baskets[i])) for b in range(3)]
            assert counts[i + 1000 * n] == true and max(true) >= 4


def test_slices_of_a_wide_key(spark):
    """every 4,096 key values were a slice, and slices are compared pair by pair."""
    from heavyfreq.sources import tables

    keys = spark.range(300).select((F.col("id") * 10_000_000 + 7).alias("key"))
    cut = keys.select(tables._even_slices(keys, "key").alias("s"), "key")
    assert cut.agg(F.count_distinct("s")).first()[0] <= 1024
    assert [r["key"] for r in cut.orderBy("s", "key").collect()] == [r["key"] for r in keys.orderBy("key").collect()]
    assert tables._even_slices(keys.limit(0), "key") is not None


@pytest.mark.parametrize("at_once", [1 << 22, 7])
def test_extensions_of_sets_in_a_part(at_once, monkeypatch):
    from itertools import combinations

    import numpy as np
    import pyarrow as pa

    from heavyfreq.operators import batch_sets

    baskets = [sorted(set(b)) for b in ["", *random_baskets(23, 40)]]
    table = pa.table({"batch": pa.array([0] * 41, pa.int32()), "items": pa.array(baskets), "w": pa.array([1] * 41, pa.int64())})
    part = batch_sets.Part.of(table, 0, 1)
    again = batch_sets.Part.unpacked(part.values, part.packed(), 0, 1)
    assert again.item.tolist() == part.item.tolist() and again.end.tolist() == part.end.tolist() and again.weight.tolist() == part.weight.tolist()
    monkeypatch.setattr(batch_sets, "AT_ONCE", at_once)
    names, code = part.values.to_pylist(), {x: i for i, x in enumerate(part.values.to_pylist())}
    for frequent in (["a", "c", "d"], ["ab", "ac", "bd", "cd"], ["abc", "abd", "acd"]):
        found, n = batch_sets.extension_counts(again, np.array([[code[x] for x in s] for s in frequent]))
        wanted = {(*s, t[-1]) for s in frequent for t in frequent if s[:-1] == t[:-1] and s[-1] < t[-1]}
        truth = {s: sum(s in set(combinations(b, len(s))) for b in baskets) for s in wanted}
        assert {tuple(names[x] for x in s): int(c) for s, c in zip(found.tolist(), n, strict=True)} == {s: c for s, c in truth.items() if c}


def test_candidates_are_counted_part_by_part(spark, monkeypatch):
    baskets = random_baskets(29, 30)
    df = frame(spark, baskets)
    whole = {tuple(r["itemset"]): r["n"] for r in itemset_rivals.apriori(df, 9).collect()}
    monkeypatch.setattr(itemset_rivals, "PART_SIZE", 12)
    monkeypatch.setattr(itemset_rivals, "SETS", 2)
    assert {tuple(r["itemset"]): r["n"] for r in itemset_rivals.apriori(df, 9).collect()} == whole == {s: f for s, (f, _) in ref.itemsets(baskets, 99, 1, 6, "ge").items() if f >= 9}


def test_sets_of_keys_do_not_end_with_a_batch(spark):
    from heavyfreq.sources import tables

    rows = [(k, i % 5) for k in (None, 3, 4, 900, 5000) for i in range(7 if k != 900 else 1)]
    df = spark.createDataFrame(rows, "key long, id int")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 3)
    try:
        out = {r["tid"]: r["items"] for r in tables._coded_orders(df, "key", df).collect()}
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    assert out == {1: [0, 1, 2, 3, 4], 2: [0, 1, 2, 3, 4], 3: [0, 1, 2, 3, 4], 4: [0], 5: [0, 1, 2, 3, 4]}


def test_jobs_do_not_grow_with_the_length_of_sets(spark, monkeypatch):
    made = []
    monkeypatch.setattr(itemsets, "settled", lambda df, write=itemsets.settled: made.append(1) or write(df))
    df = frame(spark, ["abcdefghij"] * 8)
    assert len(entries(itemsets.lossy_itemsets(df, P2, beta=2))) == 2**10 - 1 and len(made) <= 5


def test_groups_of_trees_do_not_show(spark, monkeypatch):
    baskets = random_baskets(23, 40)
    monkeypatch.setattr(itemsets, "CELLS", 1)
    monkeypatch.setattr(itemsets, "GROUP_CELLS", 50)
    df = frame(spark, baskets)
    for block in (2, 100):
        assert entries(itemsets.lossy_itemsets(df, Params("0.3", "0.25"), beta=2, block=block)) == ref.itemsets(baskets, 4, 2, 9, "ge")


def test_small_batches_of_a_session_do_not_reach_settled_tables(spark):
    from heavyfreq.scratch import settled

    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    spark.conf.set(name, "3")
    try:
        sizes = settled(spark.range(0, 1000, 1, 1).mapInArrow(lambda bs: (b.slice(0, 1) for b in bs), "id long"))
        assert sizes.count() == 1 and spark.conf.get(name) == "3"
    finally:
        spark.conf.unset(name)


def test_cube_takes_finest_cells_to_all_groupings(spark):
    df = spark.createDataFrame([("a", 1, 2.0), ("a", 1, 3.0), ("a", None, None), (None, 2, 5.0), ("b", 2, 1.0)], "x string, y int, v double")
    got = cube.cube_exact(df, ["x", "y"], 1, "v")
    want = df.cube("x", "y").agg(F.grouping_id().alias("gid"), F.count("*").alias("n"), F.sum("v").alias("total"))
    assert got.dtypes == want.dtypes and sorted(map(str, got.collect())) == sorted(map(str, want.collect()))
    assert cube.cube_exact(df.limit(0), ["x", "y"], 1).count() == df.limit(0).cube("x", "y").count().count()
    plan = got._jdf.queryExecution().optimizedPlan().toString()
    assert plan.index("Expand") < plan.rindex("Aggregate")


def test_equal_baskets_are_counted_once_with_their_number(spark):
    df = frame(spark, ["abc", "abc", "ab", "abc", "c", "ab", ""])
    parts = itemset_rivals._dealt(df).collect()
    sizes, weights = (sorted(x for r in parts for x in itemset_rivals.np.frombuffer(r[c], itemset_rivals.batch_sets.PACKED[c]).tolist()) for c in ("size", "weight"))
    assert (sizes, weights) == ([1, 2, 3], [1, 2, 3])
    wanted = spark.createDataFrame([(["a"],), (["a", "b"],), (["b", "c"],)], "itemset array<string>")
    assert {"".join(r["itemset"]): r["n"] for r in itemset_rivals.count_sets(df, wanted).collect()} == {"a": 5, "ab": 5, "bc": 3}


def test_entries_and_trace_come_from_one_pass(spark, monkeypatch):
    from heavyfreq.plans import workloads

    df, p, passes = frame(spark, random_baskets(13, 29)), Params("0.3", "0.25"), []
    found, trace = itemsets.traced_itemsets(df, p, beta=2, block=2)
    assert entries(found) == entries(itemsets.lossy_itemsets(df, p, beta=2, block=2))
    assert sorted(trace.collect()) == sorted(itemsets.lossy_itemsets(df, p, beta=2, block=2, trace=True).collect())
    monkeypatch.setattr(itemsets, "grow", lambda *a, grow=itemsets.grow: passes.append(1) or grow(*a))
    row = workloads.itemset_times(df, [(1.0, "0.5", 64)]).first()
    assert len(passes) == 1 and row["sets"] > 0 and row["peak_entries"] >= row["sets"]


def test_narrow_rows_have_no_byte_limit_while_they_are_written(spark):
    from heavyfreq import scratch

    before, seen = spark.conf.get("spark.sql.execution.arrow.maxBytesPerBatch"), []
    for narrow in (False, True):
        df = spark.range(1)
        scratch.settled(type("Seen", (), {"sparkSession": spark, "schema": df.schema, "write": property(lambda self: seen.append(spark.conf.get("spark.sql.execution.arrow.maxBytesPerBatch")) or df.write)})(), narrow)
    assert seen == [str(32 << 20), str((1 << 31) - 1)] and spark.conf.get("spark.sql.execution.arrow.maxBytesPerBatch") == before
