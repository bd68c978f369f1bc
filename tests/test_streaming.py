from pyspark.sql import functions as F

from heavyfreq.params import Params
from heavyfreq.plans import catalog
from heavyfreq.sources import tables
from heavyfreq.state import SynopsisState
from heavyfreq.streaming import landmark

from . import reference as ref

P = Params("0.5", "0.25")


def rows_of(df):
    return {r["item"]: (r["f"], r["delta"]) for r in df.collect()}


def test_loads_equal_one_run(spark, tmp_path):
    stream = list("abacadeabbafaccaabzabb")
    state = SynopsisState(spark, f"file://{tmp_path}/s", P, "string")
    at = 0
    for k, size in enumerate((3, 7, 1, 11)):
        part = stream[at : at + size]
        at += size
        state.advance(k + 1, spark.createDataFrame([(i + 1, x) for i, x in enumerate(part)], "pos long, item string"))
        now, n = state.current()
        assert n == at and rows_of(now) == ref.lossy(stream[:at], 4)
    # a load that runs again leaves the same state
    state.advance(4, spark.createDataFrame([(i + 1, x) for i, x in enumerate(stream[11:])], "pos long, item string"))
    assert rows_of(state.current()[0]) == ref.lossy(stream, 4)
    state.vacuum(2)
    assert state.versions() == [3, 4]


def test_stream_restarts_from_its_checkpoint(spark, tmp_path, small):
    events = tables.read_table(spark, small, "events", "event_id", "ts", "user_id")
    p = Params("0.05", "0.005")
    state = SynopsisState(spark, f"file://{tmp_path}/s", p, "bigint")
    days = sorted({r[0] for r in events.select(F.to_date("ts")).distinct().collect()})
    for half in (days[:15], days[15:]):
        for day in (half[:7], half[7:]):
            events.filter(F.to_date("ts").between(day[0], day[-1])).coalesce(1).write.mode("append").parquet(f"{tmp_path}/files")
        landmark.stream_counts(tables.stream_table(spark, f"{tmp_path}/files", events.schema), "user_id", state, f"{tmp_path}/c", tables.EVENT_ORDER).awaitTermination()
        synopsis, n = state.current()
        truth = {r[0]: r[1] for r in events.filter(F.to_date("ts") <= half[-1]).groupBy("user_id").count().collect()}
        assert n == sum(truth.values())
        assert all(f <= truth[x] <= f + d <= f + 0.005 * n + 1 for x, (f, d) in rows_of(synopsis).items())
    order = [r["user_id"] for r in events.orderBy("ts", "event_id").collect()]
    assert rows_of(state.current()[0]) == ref.lossy(order, 200)


def test_exact_stream(spark, tmp_path, small):
    events = tables.read_table(spark, small, "events", "event_id", "ts", "event_type")
    events.write.parquet(f"{tmp_path}/files")
    landmark.exact_stream_counts(tables.stream_table(spark, f"{tmp_path}/files", events.schema), "event_type", "exact_now", f"{tmp_path}/c").awaitTermination()
    assert {tuple(r) for r in spark.table("exact_now").collect()} == {tuple(r) for r in events.groupBy("event_type").count().collect()}


def test_windows_and_duplicates(spark, tmp_path, small):
    events = tables.read_table(spark, small, "events", "event_id", "ts", "event_type")
    events.union(events).write.parquet(f"{tmp_path}/files")
    source = tables.stream_table(spark, f"{tmp_path}/files", events.schema, 100)
    once = landmark.deduplicated(source, "event_id", "ts", "60 days")
    q = once.writeStream.format("memory").queryName("once").option("checkpointLocation", f"{tmp_path}/c").trigger(availableNow=True).start()
    q.awaitTermination()
    assert spark.table("once").count() == events.count()


def test_sessions(spark, small):
    assert catalog.session_baskets(spark, small).count() > 0


def test_rank_dictionary_and_text_files(spark, tmp_path):
    (tmp_path / "b.txt").write_text("milk bread milk\n\neggs\n")
    got = [r["items"] for r in tables.read_baskets_text(spark, f"file://{tmp_path}/b.txt").collect()]
    assert got == [["bread", "milk"], [], ["eggs"]]
    ids = {r["item"]: r["id"] for r in tables.dictionary(spark.createDataFrame([("b",), ("a",), ("c",), ("a",), (None,)], "x string"), "x").collect()}
    assert ids == {"a": 1, "b": 2, "c": 3}
    assert {r["item"]: r["id"] for r in tables.dictionary(spark.createDataFrame([(90,), (5,), (70000,)], "x long"), "x").collect()} == {5: 1, 90: 2, 70000: 3}


def test_stream_joins(spark, tmp_path, small):
    events = tables.read_table(spark, small, "events", "event_id", "ts", "user_id", "event_type")
    events.write.parquet(f"{tmp_path}/files")
    source = tables.stream_table(spark, f"{tmp_path}/files", events.schema, 100)
    names = spark.createDataFrame([("click", 1), ("view", 2)], "event_type string, code int")
    pairs = landmark.matched(source.filter("event_type = 'click'"), source.filter("event_type = 'view'"), "user_id", "ts", "ts", "1 hour", "1 hour")
    for name, df in (("enriched", landmark.enriched(source, names, "event_type").select("event_id", "code")), ("matched", pairs.select("a.event_id", "b.ts"))):
        df.writeStream.format("memory").queryName(name).option("checkpointLocation", f"{tmp_path}/{name}").trigger(availableNow=True).start().awaitTermination()
    assert spark.table("enriched").filter("code = 1").count() == events.filter("event_type = 'click'").count()
    a, b = events.filter("event_type = 'click'").alias("a"), events.filter("event_type = 'view'").alias("b")
    want = a.join(b, F.expr("a.user_id = b.user_id and b.ts between a.ts and a.ts + interval 1 hour")).count()
    assert spark.table("matched").count() == want


def test_late_rows_are_counted(spark, tmp_path):
    at = f"file://{tmp_path}"
    day = lambda *hours: spark.createDataFrame([(f"2024-01-02 {h:02d}:00:00", "a") for h in hours], "ts string, item string").select(F.to_timestamp("ts").alias("ts"), "item")
    late = 0
    for hours in ([1, 2, 10], [1, 2, 11]):
        day(*hours).coalesce(1).write.mode("append").parquet(f"{at}/in")
        source = tables.stream_table(spark, f"{at}/in", "ts timestamp, item string")
        counted = landmark.windowed_counts(source, "item", "ts", "1 hour", "1 hour")
        query = counted.writeStream.outputMode("append").format("noop").option("checkpointLocation", f"{at}/checkpoint").trigger(availableNow=True).start()
        query.awaitTermination()
        late += landmark.late_rows(query)
    assert late == 2
