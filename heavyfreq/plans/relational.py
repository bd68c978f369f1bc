"""Relational pieces around the methods, each as a query of its own."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.sqlfuncs import publish, register
from ..operators import exact, lossy
from ..params import Params
from ..sources import tables
from . import oracle
from .catalog import P1, query, shown


def as_of(events: DataFrame, versions: DataFrame, at: str, valid: str, value: str) -> DataFrame:
    """Each event with the value of the latest version at or before it: one union and one window, by hour to bound windows."""
    both = events.select(F.col(at).alias("t"), F.lit(1).alias("is_event"), F.lit(None).cast("long").alias("v"), F.col("event_id"))
    both = both.unionByName(versions.select(F.col(valid).alias("t"), F.lit(0).alias("is_event"), F.col(value).cast("long").alias("v"), F.lit(None).cast("long").alias("event_id")))
    day = F.to_date("t")
    w = W.partitionBy("d").orderBy("t", "is_event").rowsBetween(W.unboundedPreceding, W.currentRow)
    return both.withColumn("d", day).withColumn("last", F.last("v", ignorenulls=True).over(w)).filter("is_event = 1")


@query(
    "state_as_of",
    """SELECT e.event_id, CAST(v.hour AS BIGINT) AS version FROM events e JOIN (SELECT DISTINCT date_trunc('day', ts) AS day, unnest([0, 6, 12, 18]) AS hour FROM events) v
        ON v.day = date_trunc('day', e.ts) AND v.hour <= hour(e.ts) QUALIFY row_number() OVER (PARTITION BY e.event_id ORDER BY v.hour DESC) = 1""",
)
def state_as_of(spark, d):
    """Which of a day's four synopsis versions a query at each event's time would see."""
    e = tables.read_table(spark, d, "events", "event_id", "ts")
    days = e.select(F.date_trunc("day", "ts").alias("day")).distinct()
    versions = days.select("day", F.explode(F.array(*[F.lit(h) for h in (0, 6, 12, 18)])).alias("hour"))
    versions = versions.select((F.col("day") + F.make_interval(hours=F.col("hour"))).alias("valid"), "hour")
    return as_of(e, versions, "ts", "valid", "hour").select("event_id", F.col("last").alias("version"))


@query("lossy_hosts", oracle.lossy_entries(r"SELECT row_number() OVER (ORDER BY page_id) AS pos, regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) AS item FROM pages", Params("0.1", "0.02")))
def lossy_hosts(spark, d):
    return lossy.lossy_counts(tables.host_stream(spark, d), Params("0.1", "0.02"))


_EXACT = f"SELECT item, count(*) AS n FROM ({oracle.TOKENS}) GROUP BY 1"


@query("ranked_tokens", f"SELECT item, n, rank() OVER (ORDER BY n DESC) AS place, n - lead(n) OVER (ORDER BY n DESC, item) AS gap FROM (SELECT * FROM ({_EXACT}) ORDER BY n DESC, item LIMIT 100) ORDER BY n DESC, item LIMIT 20 OFFSET 5")
def ranked_tokens(spark, d):
    """Places and gaps among the hundred most frequent words, a page of twenty of them."""
    top = exact.top_k(tables.token_stream(spark, d), 100).withColumn("all", F.lit(1))
    w = W.partitionBy("all").orderBy(F.desc("n"))  # a hundred rows
    named = W.partitionBy("all").orderBy(F.desc("n"), "item")
    ranked = top.select("item", "n", F.rank().over(w).alias("place"), (F.col("n") - F.lead("n").over(named)).alias("gap"))
    return ranked.orderBy(F.desc("n"), "item").offset(5).limit(20)


@query(
    "answers_compared",
    f"""{oracle.lossy(oracle.TOKENS, P1)}, a AS (SELECT item FROM (SELECT item, count(*) AS m FROM s GROUP BY 1), n WHERE m * 100 > n), b AS (SELECT item FROM last, n WHERE f + delta > n // 1000 AND f * 1000 >= 9 * n)
        SELECT 'both' AS side, item FROM (SELECT * FROM a INTERSECT ALL SELECT * FROM b) UNION ALL SELECT 'first', item FROM (SELECT * FROM a EXCEPT ALL SELECT * FROM b) UNION ALL SELECT 'second', item FROM (SELECT * FROM b EXCEPT SELECT * FROM a)""",
)
def answers_compared(spark, d):
    """Words above the support by exact counts and by the synopsis: in both answers, or in one only."""
    s = tables.token_stream(spark, d)
    n = s.agg(F.count("*").alias("n_total"))
    a = exact.exact_counts(s).crossJoin(F.broadcast(n)).filter("n * 100 > n_total").select("item")
    b = lossy.report(lossy.lossy_counts(s, P1), n, P1).select("item")
    side = lambda df, name: df.select(F.lit(name).alias("side"), "item")
    return side(a.intersectAll(b), "both").unionByName(side(a.exceptAll(b), "first")).unionByName(side(b.subtract(a), "second"))


@query("grouped_sums", "SELECT o_orderstatus AS status, o_orderpriority AS priority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority)) UNION ALL SELECT o_orderstatus, o_orderpriority, count(*) FROM orders GROUP BY ROLLUP (o_orderstatus, o_orderpriority)")
def grouped_sums(spark, d):
    """Orders by grouping sets, and by rollup."""
    o = tables.read_table(spark, d, "orders", "o_orderstatus", "o_orderpriority").select(F.col("o_orderstatus").alias("status"), F.col("o_orderpriority").alias("priority"))
    sets = o.groupingSets([["status"], ["priority"]], "status", "priority").agg(F.count("*").alias("n"))
    return sets.unionByName(o.rollup("status", "priority").agg(F.count("*").alias("n")))


@query("types_pivoted", "SELECT user_id, coalesce(count(*) FILTER (event_type = 'click'), 0) AS click, coalesce(count(*) FILTER (event_type = 'view'), 0) AS view FROM events GROUP BY 1")
def types_pivoted(spark, d):
    e = tables.read_table(spark, d, "events", "user_id", "event_type")
    return e.groupBy("user_id").pivot("event_type", ["click", "view"]).agg(F.count(F.lit(1))).na.fill(0)


@query("type_counts_by_day", "SELECT dayofyear(ts) AS day, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'view') AS view, max(value) AS top FROM events GROUP BY 1")
def type_counts_by_day(spark, d):
    e = tables.read_table(spark, d, "events", "ts", "event_type", "value")
    return e.groupBy(F.dayofyear("ts").cast("long").alias("day")).agg(F.count_if(F.col("event_type") == "click").alias("click"), F.count_if(F.col("event_type") == "view").alias("view"), F.max("value").alias("top"))


@query("orders_without_lines", "SELECT o_orderkey FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem WHERE l_orderkey IS NOT NULL)")
def orders_without_lines(spark, d):
    lines = tables.read_table(spark, d, "lineitem", "l_orderkey")
    return tables.read_table(spark, d, "orders", "o_orderkey").join(lines, F.col("o_orderkey") == F.col("l_orderkey"), "left_anti")


@query("basket_subsets", f"WITH b AS (SELECT tid, item FROM ({oracle.BRANDS})) SELECT CAST(item AS VARCHAR) AS itemset, count(*) AS n FROM b GROUP BY item UNION ALL SELECT x.item || ',' || y.item, count(*) FROM b x JOIN b y ON x.tid = y.tid AND x.item < y.item GROUP BY x.item, y.item")
def basket_subsets(spark, d):
    """All pairs and single items of all baskets through the SQL table function."""
    register(spark)
    tables.brand_baskets(spark, d).createOrReplaceTempView("hf_baskets")
    return shown(spark.sql("SELECT s.subset AS itemset, count(*) AS n FROM hf_baskets, LATERAL subsets(items, 2) AS s GROUP BY s.subset"))


@query("report_from_sql", f"{oracle.lossy(oracle.TOKENS, P1)} SELECT item, f FROM last, n WHERE f + delta > n // 1000 AND f * 1000 >= 9 * n")
def report_from_sql(spark, d):
    publish(tables.token_stream(spark, d), P1, "hf_words")
    return spark.sql("SELECT item, f FROM hf_words_report")


@query("sketch_helpers", None)
def sketch_helpers(spark, d):
    """What Spark itself offers on a stream, for comparison: distinct items, quantiles, frequent items."""
    s = tables.part_stream(spark, d)
    return s.agg(F.approx_count_distinct("item").alias("distinct_items"), F.percentile_approx("item", 0.5, 1000).alias("median_item"), F.hll_sketch_estimate(F.hll_sketch_agg("item")).alias("hll_items"))


@query("stratified_events", None)
def stratified_events(spark, d):
    from ..operators.sampling import stratified

    e = tables.read_table(spark, d, "events", "event_id", "event_type")
    kinds = ["click", "view", "purchase", "signup", "error"]
    return stratified(e, "event_type", dict.fromkeys(kinds, 0.1)).groupBy("event_type").agg(F.count("*").alias("n"))
