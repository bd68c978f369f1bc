from heavyfreq.operators import lossy
from heavyfreq.params import Params
from heavyfreq.plans import catalog, workloads
from heavyfreq.sources import tables


def test_deterministic_entries_stay_below_sticky_ones(spark, small):
    rows = workloads.synopsis_sizes(spark, {"tokens": tables.token_stream(spark, small), "unique": tables.event_stream(spark, small, "event_id")}, ["0.1"]).collect()
    for r in rows:
        assert r["deterministic"] <= r["sticky"] and r["deterministic"] <= r["deterministic_bound"] and r["sticky"] <= 2 * r["sticky_bound"]


def test_reported_sets_are_nearly_all_exact(spark, small):
    rows = {r["order"]: r for r in workloads.itemset_errors(spark, tables.brand_baskets(spark, small), Params("0.05", "0.005"), 2, 2).collect()}
    assert rows["given"]["zero_error_share"] >= 0.9


def test_synopsis_is_smaller_than_reserved_counters(spark, small):
    r = workloads.counter_occupancy(tables.token_stream(spark, small), Params("0.01", "0.001")).first()
    assert r["above"] <= r["entries"] < r["slots"]


def test_entry_has_rows(spark, small):
    import __spark_entry__ as entry

    assert catalog.QUERIES["lossy_user_events"](spark, small).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert lossy.report(lossy.lossy_counts(tables.event_stream(spark, small), Params("0.05", "0.005")), 1000, Params("0.05", "0.005")).count() > 0
