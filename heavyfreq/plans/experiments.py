"""Further experiments as queries: word pairs by support, itemsets by support, buffer and length, a second cube,
yearly loads, triples, and baskets of user days and sessions."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions.sets import combinations
from ..operators import counters, cube, exact, itemset_rivals, itemsets, rules
from ..params import Params
from ..scratch import scratch, settled
from ..sources import tables
from ..state import SynopsisState
from ..streaming import landmark
from . import oracle, workloads
from .catalog import P1, query, shown

# Word pairs over documents and pages ----------------------------------------

_PAIR_SUPPORTS = [5, 10, 20]


def _pairs_above(words: str, table: str) -> str:
    counts = (f"SELECT {s} AS percent, (SELECT count(*) FROM ({oracle.exact_sets(words, f'(SELECT (count(*) * {s} + 99) // 100 FROM {table})', 2)} SELECT a FROM l2)) AS pairs" for s in _PAIR_SUPPORTS)
    return " UNION ALL ".join(counts)


@query("workload_pairs_documents", _pairs_above(oracle.DOC_WORDS, "documents"))
def workload_pairs_documents(spark, d):
    """Pairs of words above each support, over documents."""
    return workloads.pairs_by_support(settled(tables.document_baskets(spark, d)), _PAIR_SUPPORTS)


@query("workload_pairs_pages", _pairs_above(oracle.PAGE_WORDS, "pages"))
def workload_pairs_pages(spark, d):
    return workloads.pairs_by_support(settled(tables.document_baskets(spark, d, "pages")), _PAIR_SUPPORTS)


# Itemsets -------------------------------------------------------------------


@query("workload_itemset_times")
def workload_itemset_times(spark, d):
    """Seconds, sets and largest table by support, by buffer and by length of the stream, one of them varied at a time."""
    base = (1.0, "0.01", 120_000)
    settings = [base, (1.0, "0.02", 120_000), (1.0, "0.01", 10_000_000), (0.5, "0.01", 120_000)]
    return workloads.itemset_times(settled(tables.brand_baskets(spark, d)), settings)


_DAYS = """SELECT dense_rank() OVER (ORDER BY u, day) AS tid, i AS item FROM (SELECT DISTINCT user_id AS u, CAST(ts AS DATE) AS day, id AS i FROM events
    JOIN (SELECT event_type AS name, row_number() OVER (ORDER BY event_type) AS id FROM (SELECT DISTINCT event_type FROM events)) ON event_type = name)"""


@query(
    "rules_user_days",
    f"""{oracle.exact_sets(_DAYS, "(SELECT (n + 99) // 100 FROM n)")}, r AS (SELECT [a] AS x, [b] AS y, n, a AS one FROM l2 UNION ALL SELECT [b], [a], n, b FROM l2)
        SELECT CAST(x[1] AS VARCHAR) AS antecedent, CAST(y[1] AS VARCHAR) AS consequent, round(r.n * 1.0 / n.n, 6) AS support, round(r.n * 1.0 / l1.n, 6) AS confidence FROM r JOIN l1 ON l1.a = one, n""",
)
def rules_user_days(spark, d):
    """Rules between single event types of a user's day that hold in a hundredth of the days."""
    b = settled(tables.userday_baskets(spark, d))
    n = b.agg(F.count("*").alias("n_total"))
    found = rules.rules(itemset_rivals.apriori(b, -(-b.count() // 100), 2), n, 0.0)
    return shown(found).withColumns({"support": F.round("support", 6), "confidence": F.round("confidence", 6)})


_SESSIONS = """SELECT dense_rank() OVER (ORDER BY start, u) AS tid, i AS item FROM (
    SELECT DISTINCT u, start, id AS i FROM (
        SELECT user_id AS u, event_type, min(ts) OVER (PARTITION BY user_id, k) AS start FROM (
            SELECT *, sum(CAST(fresh AS INTEGER)) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM (
                SELECT *, ts - lag(ts) OVER w >= INTERVAL 6 HOUR OR lag(ts) OVER w IS NULL AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts))))
    JOIN (SELECT event_type AS name, row_number() OVER (ORDER BY event_type) AS id FROM (SELECT DISTINCT event_type FROM events)) ON event_type = name)"""

_P_SESSIONS = Params("0.02", "0.002")


@query("itemsets_sessions", f"{oracle.lossy_sets(_SESSIONS, _P_SESSIONS, 3, 5)} SELECT array_to_string(itemset, ',') AS itemset, f, delta FROM entries")
def itemsets_sessions(spark, d):
    """Sessions of users as baskets of event types, in order of their start, through the one-pass method."""
    events = tables.read_table(spark, d, "events", "user_id", "event_type", "ts")
    found = landmark.sessions(events, "user_id", "event_type", "ts", "6 hours")
    placed = found.select(F.col("session.start").alias("start"), "user", "items")
    baskets = tables.coded(tables.numbered(placed, ["start", "user"], F.to_date("start")), tables.dictionary(events, "event_type"))
    return shown(itemsets.lossy_itemsets(settled(baskets), _P_SESSIONS, beta=3)).drop("level")


@query("fixed_counters_triples", "SELECT 0 AS missed, 0 AS overcount, 0 AS too_far, true AS within")
def fixed_counters_triples(spark, d):
    """Counters over all triples of each order's brands: guarantees, which do not depend on how rows are dealt to tasks."""
    b = settled(tables.brand_baskets(spark, d))
    k = 2000
    got = counters.fixed_counters_subsets(b, k, 3)
    truth = exact.exact_counts(b.select(F.explode(combinations(F.col("items"), 3)).alias("item")))
    joined = truth.join(got, "item", "left").crossJoin(F.broadcast(truth.agg(F.sum("n").alias("n_total"))))
    f = F.coalesce("f", F.lit(0))
    return joined.agg(F.count_if((F.col("n") * k > F.col("n_total")) & F.col("f").isNull()).alias("missed"), F.count_if(f > F.col("n")).alias("overcount"), F.count_if((F.col("n") - f) * k > F.col("n_total")).alias("too_far"), (F.count("f") <= k).alias("within"))


# Cube and loads -------------------------------------------------------------

_ORDER_DIMS = ["nation", "segment", "priority"]


@query(
    "cube_orders",
    """WITH o AS (SELECT n_name AS nation, c_mktsegment AS segment, o_orderpriority AS priority FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey)
        SELECT nation, segment, priority, CAST(GROUPING_ID(nation, segment, priority) AS BIGINT) AS gid, count(*) AS n FROM o GROUP BY CUBE (nation, segment, priority) HAVING count(*) * 100 >= (SELECT count(*) FROM o)""",
)
def cube_orders(spark, d):
    """Orders by nation, segment and priority, cells of a hundredth of them."""
    o = tables.read_table(spark, d, "orders", "o_custkey", F.col("o_orderpriority").alias("priority"))
    c = tables.read_table(spark, d, "customer", "c_custkey", "c_nationkey", F.col("c_mktsegment").alias("segment"))
    n = tables.read_table(spark, d, "nation", "n_nationkey", F.col("n_name").alias("nation"))
    rows = o.join(c, F.col("o_custkey") == F.col("c_custkey")).join(n, F.col("c_nationkey") == F.col("n_nationkey")).select(*_ORDER_DIMS)
    return cube.cube_exact(rows, _ORDER_DIMS, -(-rows.count() // 100))


@query("lossy_loads_by_year", oracle.lossy_entries(oracle.PARTS, P1))
def lossy_loads_by_year(spark, d):
    """Shipped parts, a year of order lines a load."""
    state = SynopsisState(spark, scratch(spark), P1, "bigint")
    lines = tables.read_table(spark, d, "lineitem", *tables.LINEITEM_ORDER)
    # a handful of years
    for k, (year,) in enumerate(lines.select(F.year("l_shipdate").alias("y")).distinct().orderBy("y").collect()):
        load = tables.with_position(lines.filter(F.year("l_shipdate") == year), tables.LINEITEM_ORDER, F.trunc("l_shipdate", "month"))
        state.advance(k + 1, load.select("pos", F.col("l_partkey").alias("item")))
    return state.current()[0]
