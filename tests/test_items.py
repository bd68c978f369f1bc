import random

import pytest
from pyspark.sql import functions as F

from heavyfreq.operators import counters, exact, lossy, sampling, sticky
from heavyfreq.params import Params
from heavyfreq.plans import measures

from . import reference as ref

_R = {k: random.Random(k) for k in range(10)}
P = Params("0.5", "0.25")  # four arrivals a bucket
P8 = Params("0.4", "0.125")


def frame(spark, stream):
    return spark.createDataFrame([(i + 1, x) for i, x in enumerate(stream)], "pos long, item string")


def many(spark, streams):
    """All test streams in one table; results are compared stream by stream."""
    return {name: frame(spark, s) for name, s in streams}


def entries(df):
    return {r["item"]: (r["f"], r["delta"]) for r in df.collect()}


def test_hand_example(spark):
    whole = list("abacadeabbafa")
    assert entries(lossy.lossy_counts(frame(spark, whole[:4]), P)) == {"a": (2, 0)}
    assert entries(lossy.lossy_counts(frame(spark, whole[:12]), P)) == {"a": (5, 0), "b": (2, 2)}
    assert entries(lossy.lossy_counts(frame(spark, whole), P)) == {"a": (6, 0), "b": (2, 2)}
    got = {r["pos"]: r["entries"] for r in lossy.entries_trace(frame(spark, whole), P, [2, 3, 4, 5, 8, 11, 12, 13]).collect()}
    assert got == {p: n for p, n in ref.lossy_sizes(whole, 4, got).items()}


@pytest.mark.parametrize("name,stream", list(ref.streams()))
def test_lossy_is_the_sequential_rule(spark, name, stream):
    df = frame(spark, stream)
    assert entries(lossy.lossy_counts(df, P)) == ref.lossy(stream, 4)


@pytest.mark.parametrize("admit", ["ge", "gt"])
def test_batched(spark, admit):
    for _, stream in ref.streams():
        if len(stream) > 20:
            assert entries(lossy.lossy_counts_batched(frame(spark, stream), P, 2, admit)) == ref.batched(stream, 4, 2, admit)


def test_batches_of_one_bucket_are_the_item_rule(spark):
    stream = [_R[1].choice("aaabcdefg") for _ in range(48)]
    assert entries(lossy.lossy_counts_batched(frame(spark, stream), P, 1, "gt")) == ref.lossy(stream, 4)


def test_final_pruning_keeps_the_answers(spark):
    stream = [_R[2].choice("aaaaaabcdefg") for _ in range(61)]
    kept = entries(lossy.lossy_counts_batched(frame(spark, stream), P, 2, "ge", final_prune=True))
    assert {x for x in set(stream) if stream.count(x) > 0.5 * 61} <= set(kept)
    assert all(f <= stream.count(x) <= f + d for x, (f, d) in kept.items())


def test_shards_merge_within_bounds(spark):
    stream = [_R[3].choice("aaaaabbbcdefghijklm") for _ in range(101)]
    df = frame(spark, stream)
    for shards in (1, 2, 7):
        parts, totals = lossy.lossy_counts_sharded(df, P8, F.pmod("pos", F.lit(shards)))
        got = entries(lossy.merge_synopses(parts, totals))
        assert all(f <= stream.count(x) <= f + d and d <= 101 / 8 for x, (f, d) in got.items())
        assert {x for x in set(stream) if stream.count(x) > 101 / 8 + shards} <= set(got)
        if shards == 1:
            assert got == ref.lossy(stream, 8)


def test_task_synopses(spark):
    rows = spark.range(20_000).select(F.when(F.col("id") % 3 == 0, 7).otherwise(F.col("id") % 997).alias("item"))
    p = Params("0.1", "0.01")
    parts, totals = lossy.partial_synopses(rows, "item", p)
    assert totals.agg(F.sum("n_rows")).first()[0] == 20_000
    got = lossy.merge_synopses(parts, totals)
    n = totals.agg(F.sum("n_rows").alias("n_total"))
    r = measures.interval_report(got, exact.exact_counts(rows), n, p).first()
    assert (r["over"], r["outside"], r["lost"]) == (0, 0, 0)
    assert [x["item"] for x in lossy.report(got, n, p).collect()] == [7]


def test_estimates_and_reports(spark):
    stream = list("a" * 10 + "bcdefghi")
    df = frame(spark, stream)
    n = df.agg(F.count("*").alias("n_total"))
    syn = lossy.lossy_counts(df, P)
    got = {r["item"]: (r["low"], r["high"]) for r in lossy.estimate(syn, spark.createDataFrame([("a",), ("q",)], "item string"), n, P).collect()}
    assert got == {"a": (10, 10), "q": (0, 4)}
    assert [r["item"] for r in lossy.report(syn, n, P).collect()] == ["a"]
    with pytest.raises(ValueError):
        lossy.report(syn, n, P, support="0.1")


def test_null_items_do_not_count(spark):
    df = spark.createDataFrame([(1, "a"), (2, None), (3, "a"), (4, "a")], "pos long, item string")
    assert entries(lossy.lossy_counts(df, P)) == {"a": (3, 0)}


def test_sticky_guarantees_over_seeds(spark):
    stream = [_R[4].choice(["a"] * 20 + ["b"] * 10 + [f"x{i}" for i in range(70)]) for _ in range(3000)]
    p = Params("0.15", "0.05", "0.05")
    df = frame(spark, stream).cache()
    truth, n = exact.exact_counts(df), df.agg(F.count("*").alias("n_total"))
    for how in ("exact", "fair"):
        rate = measures.failure_rate(lambda seed, how=how: lossy.report(sticky.sticky_counts(df, p, seed, how), n, p), truth, n, p, list(range(4)))
        assert rate == 0.0
        assert all(f <= stream.count(x) for x, f in ((r["item"], r["f"]) for r in sticky.sticky_counts(df, p, 1, how).collect()))
    few = list("abcab")
    assert {r["item"]: r["f"] for r in sticky.sticky_counts(frame(spark, few), p).collect()} == {"a": 2, "b": 2, "c": 1}


def test_epochs(spark):
    t = 5
    got = [r[0] for r in spark.range(1, 90).select(sticky.epoch_at(F.col("id"), t)).collect()]
    want = []
    for p in range(1, 90):
        e = 0
        while p > 2 * t * 2**e:
            e += 1
        want.append(e)
    assert got == want


def test_uniforms_are_md5(spark):
    from heavyfreq.functions.hashing import u32

    assert [r[0] for r in spark.range(1, 4).select(u32(42, F.col("id"))).collect()] == [1494077868, 2010484695, 1061633326]


def test_fixed_counters():
    for _, stream in ref.streams():
        held = counters.Counters(3)
        for x in stream:
            held.add(x)
        assert dict(held.items()) == dict(ref.fixed(stream, 3))


def test_samples(spark):
    df = frame(spark, [_R[6].choice("aaab") for _ in range(400)])
    assert sum(r["f"] for r in sampling.reservoir_counts(df, 50).collect()) == 50
    assert sampling.concise_counts(df, 2).count() == 2
    got = {r["item"]: r["estimate"] for r in sampling.sampled_counts(df, 200).collect()}
    assert abs(got["a"] - 300) < 60
