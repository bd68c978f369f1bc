"""Named queries on the given tables, and their SQL twins."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.text import STOP_WORDS, stop_words, words
from ..operators import counters, cube, exact, iceberg, itemset_rivals, itemsets, lossy, quantile, rules, sampling, skew, sticky, word_pairs
from ..params import Params
from ..scratch import scratch, settled
from ..sources import tables
from ..state import ItemsetState, SynopsisState
from ..streaming import keyed, landmark
from . import bounds, measures, oracle, workloads

#: One percent support at a tenth of error unless told otherwise.
P1 = Params("0.01", "0.001")
P5 = Params("0.05", "0.005", "0.0001")
P10 = Params("0.1", "0.01")
BRAND = Params("0.01", "0.001")
DIMS = ["l_returnflag", "l_linestatus", "l_tax", "l_discount"]

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f: Callable[[SparkSession, str], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
        QUERIES[name] = f
        if sql is not None:
            ORACLE_SQL[name] = sql
        return f

    return add


def shown(df: DataFrame) -> DataFrame:
    """Sets as comma-joined text, which every engine prints alike."""
    return df.withColumns({c: F.array_join(F.col(c).cast("array<string>"), ",") for c, kind in df.dtypes if kind.startswith("array")})


def _n(stream: DataFrame) -> DataFrame:
    return stream.agg(F.count("*").alias("n_total"))


# Item methods --------------------------------------------------------------


@query("lossy_user_events", oracle.lossy_entries(oracle.USERS, P10))
def lossy_user_events(spark, d):
    return lossy.lossy_counts(tables.event_stream(spark, d), P10)


@query("lossy_tokens", oracle.lossy_entries(oracle.TOKENS, P1))
def lossy_tokens(spark, d):
    return lossy.lossy_counts(tables.token_stream(spark, d), P1)


@query("lossy_parts", oracle.lossy_entries(oracle.PARTS, P1))
def lossy_parts(spark, d):
    return lossy.lossy_counts(tables.part_stream(spark, d), P1)


_P_ODD = Params("0.1", "0.0333")


@query("lossy_uniques", oracle.lossy_entries(oracle.UNIQUES, _P_ODD))
def lossy_uniques(spark, d):
    return lossy.lossy_counts(tables.event_stream(spark, d, "event_id"), _P_ODD)


@query("lossy_json_keys", oracle.lossy_entries(oracle.KEYS, P10))
def lossy_json_keys(spark, d):
    return lossy.lossy_counts(tables.json_stream(spark, d), P10)


for _admit in ("ge", "gt"):

    @query(f"lossy_batched_{_admit}", oracle.lossy_batched(oracle.TOKENS, P1, 20, _admit, False))
    def lossy_batched(spark, d, admit=_admit):
        return lossy.lossy_counts_batched(tables.token_stream(spark, d), P1, 20, admit)


@query("lossy_batched_final", oracle.lossy_batched(oracle.TOKENS, P1, 50, "ge", True))
def lossy_batched_final(spark, d):
    return lossy.lossy_counts_batched(tables.token_stream(spark, d), P1, 50, "ge", True)


@query("lossy_merged_shards", oracle.merged(oracle.PARTS, P1, 7))
def lossy_merged_shards(spark, d):
    return lossy.merge_synopses(*lossy.lossy_counts_sharded(tables.part_stream(spark, d), P1, F.pmod("pos", F.lit(7))))


@query("lossy_incremental_days", oracle.lossy_entries(oracle.USERS, P10))
def lossy_incremental_days(spark, d):
    """Five loads of six days each, folded one after another."""
    state = SynopsisState(spark, scratch(spark), P10, "bigint")
    df = tables.read_table(spark, d, "events", "event_id", "ts", "user_id")
    first = df.agg(F.min("ts")).first()[0]
    part = F.least(F.floor(F.datediff("ts", F.lit(first)) / 6), F.lit(4))
    for k in range(5):
        load = tables.with_position(df.filter(part == k), tables.EVENT_ORDER, F.to_date("ts"))
        state.advance(k + 1, load.select("pos", F.col("user_id").alias("item")))
    return state.current()[0]


@query("lossy_stream_events", oracle.lossy_entries(oracle.USERS, P10))
def lossy_stream_events(spark, d):
    """The same events replayed as a stream of files, one file a trigger."""
    at = scratch(spark)
    df = tables.read_table(spark, d, "events", "event_id", "ts", "user_id")
    first = df.agg(F.min("ts")).first()[0]
    for k in range(3):
        df.filter(F.least(F.floor(F.datediff("ts", F.lit(first)) / 10), F.lit(2)) == k).coalesce(1).write.mode("append").parquet(f"{at}/files")
    state = SynopsisState(spark, f"{at}/state", P10, "bigint")
    landmark.stream_counts(tables.stream_table(spark, f"{at}/files", df.schema), "user_id", state, f"{at}/checkpoint", tables.EVENT_ORDER).awaitTermination()
    return state.current()[0]


@query("sticky_exact_tokens", oracle.sticky_exact(oracle.TOKENS, P5))
def sticky_exact_tokens(spark, d):
    return sticky.sticky_counts(tables.token_stream(spark, d), P5, resample="exact")


@query("sticky_fair_tokens", oracle.sticky_fair(oracle.TOKENS, P5))
def sticky_fair_tokens(spark, d):
    return sticky.sticky_counts(tables.token_stream(spark, d), P5, resample="fair")


_TOKEN_REPORT = f"{oracle.lossy(oracle.TOKENS, P1)} SELECT item, f, delta FROM last, n WHERE f + delta > n // 1000 AND f * 1000 >= 9 * n"


@query("report_iceberg_tokens", _TOKEN_REPORT)
def report_iceberg_tokens(spark, d):
    s = tables.token_stream(spark, d)
    return lossy.report(lossy.lossy_counts(s, P1), _n(s), P1)


_P_USERS = Params("0.008", "0.002")


@query("report_iceberg_events", f"{oracle.lossy(oracle.USERS, _P_USERS)} SELECT item, f, delta FROM last, n WHERE f + delta > n // 500 AND f * 1000 >= 6 * n")
def report_iceberg_events(spark, d):
    s = tables.event_stream(spark, d)
    return lossy.report(lossy.lossy_counts(s, _P_USERS), _n(s), _P_USERS)


@query(
    "estimate_words",
    f"""{oracle.lossy(oracle.TOKENS, P1)} SELECT q.item, coalesce(f, 0) AS low, coalesce(f + delta, (SELECT n // 1000 FROM n)) AS high
        FROM (VALUES ('the'), ('zebra'), ('of'), ('ing')) AS q(item) LEFT JOIN (SELECT item, f, delta FROM last, n WHERE f + delta > n // 1000) e USING (item)""",
)
def estimate_words(spark, d):
    s = tables.token_stream(spark, d)
    wanted = spark.createDataFrame([(w,) for w in ("the", "zebra", "of", "ing")], "item string")
    return lossy.estimate(lossy.lossy_counts(s, P1), wanted, _n(s), P1)


@query("exact_verify_tokens", f"WITH s AS ({oracle.TOKENS}) SELECT item, count(*) AS n FROM s GROUP BY 1 HAVING count(*) * 100 > (SELECT count(*) FROM s)")
def exact_verify_tokens(spark, d):
    s = tables.token_stream(spark, d)
    found = lossy.report(lossy.lossy_counts(s, P1), _n(s), P1)
    return exact.verify_exact(s, found, share=P1.support)


@query("exact_counts_tokens", f"SELECT item, count(*) AS n FROM ({oracle.TOKENS}) GROUP BY 1")
def exact_counts_tokens(spark, d):
    return exact.exact_counts(tables.token_stream(spark, d))


@query("top_k", f"SELECT item, count(*) AS n FROM ({oracle.TOKENS}) GROUP BY 1 ORDER BY n DESC, item LIMIT 20")
def top_k(spark, d):
    return exact.top_k(tables.token_stream(spark, d), 20)


@query("top_k_of_synopsis", f"{oracle.lossy(oracle.TOKENS, P1)}, e AS (SELECT item, f, delta FROM last, n WHERE f + delta > n // 1000), k AS (SELECT * FROM e ORDER BY f DESC, item LIMIT 10) SELECT item, f, delta, f >= (SELECT coalesce(max(f + delta), 0) FROM e WHERE item NOT IN (SELECT item FROM k)) AS certain FROM k")
def top_k_of_synopsis(spark, d):
    return exact.top_k_of_synopsis(lossy.lossy_counts(tables.token_stream(spark, d), P1), 10)


_PROBES = [1, 999, 1000, 1001, 5000, 5500, 20000, 35001]


@query("entries_trace", oracle.trace(oracle.PARTS, P1, _PROBES))
def entries_trace(spark, d):
    return lossy.entries_trace(tables.part_stream(spark, d), P1, _PROBES)


# Rivals on items -----------------------------------------------------------


@query("reservoir_counts", f"SELECT item, count(*) AS f FROM (SELECT item FROM (SELECT *, {oracle.u32(42, 'pos')} AS u FROM ({oracle.TOKENS})) ORDER BY u, pos LIMIT 5000) GROUP BY 1")
def reservoir_counts(spark, d):
    return sampling.reservoir_counts(tables.token_stream(spark, d), 5000)


@query(
    "sampled_counts",
    f"""WITH s AS ({oracle.TOKENS}), r AS (SELECT item FROM (SELECT *, {oracle.u32(42, "pos")} AS u FROM s) ORDER BY u, pos LIMIT 5000), h AS (SELECT count(*) AS h FROM r)
        SELECT item, count(*) AS f, count(*) * (SELECT count(*) FROM s) // (SELECT h FROM h) AS estimate FROM r GROUP BY 1""",
)
def sampled_counts(spark, d):
    return sampling.sampled_counts(tables.token_stream(spark, d), 5000)


@query(
    "concise_counts",
    f"""WITH s AS (SELECT item, {oracle.u32(42, "pos")} AS u FROM ({oracle.TOKENS})), l AS (SELECT unnest(range(0, 33)) AS level),
        fit AS (SELECT min(level) AS level FROM l WHERE (SELECT count(DISTINCT item) FROM s WHERE u < 4294967296 // (1 << level)) <= 1000)
        SELECT item, count(*) AS f, CAST(level AS INTEGER) AS level FROM s, fit WHERE u < 4294967296 // (1 << level) GROUP BY item, level""",
)
def concise_counts(spark, d):
    return sampling.concise_counts(tables.token_stream(spark, d), 1000)


@query("sample_and_hold", f"WITH s AS (SELECT *, {oracle.u32(42, 'pos')} AS u FROM ({oracle.FLOWS})), b AS (SELECT item, min(pos) AS first FROM s WHERE u < 4294967296 // 64 GROUP BY 1) SELECT item, count(*) AS f FROM s JOIN b USING (item) WHERE pos >= first GROUP BY 1")
def sample_and_hold(spark, d):
    flows = tables.flow_stream(spark, d).select("pos", F.concat_ws("|", "item.src", "item.dst").alias("item"))
    return sticky.sample_and_hold(flows, 6)


def _cell(seed: int, cells: int) -> str:
    return f"{oracle.u32(seed, 'item')} % {cells}"


@query(
    "multistage_filter",
    f"""WITH s AS ({oracle.FLOWS}), c AS (SELECT item, {_cell(1, 256)} AS x, {_cell(2, 256)} AS y FROM s),
        hx AS (SELECT x FROM c GROUP BY 1 HAVING count(*) >= 60), hy AS (SELECT y FROM c GROUP BY 1 HAVING count(*) >= 60)
        SELECT DISTINCT item FROM c WHERE x IN (FROM hx) AND y IN (FROM hy)""",
)
def multistage_filter(spark, d):
    df = tables.read_table(spark, d, "events", "user_id", "event_type")
    return iceberg.multistage_filter(df, ["user_id", "event_type"], 60).select(F.concat_ws("|", "user_id", "event_type").alias("item"))


@query("fixed_counters_exact", f"WITH s AS ({oracle.TOKENS}) SELECT item, count(*) AS n FROM s GROUP BY 1 HAVING count(*) * 500 > (SELECT count(*) FROM s)")
def fixed_counters_exact(spark, d):
    return counters.fixed_counters_exact(tables.token_stream(spark, d), 500)


@query("fixed_counters", "SELECT 0 AS missed, 0 AS overcount, 0 AS too_far, true AS within")
def fixed_counters(spark, d):
    """Counters depend on how rows are dealt to tasks: the guarantees are reported, which do not."""
    s = tables.token_stream(spark, d)
    k = 500
    got = counters.fixed_counters(s, k)
    joined = exact.exact_counts(s).join(got, "item", "left").crossJoin(F.broadcast(_n(s)))
    f = F.coalesce("f", F.lit(0))
    return joined.agg(F.count_if((F.col("n") * k > F.col("n_total")) & F.col("f").isNull()).alias("missed"), F.count_if(f > F.col("n")).alias("overcount"), F.count_if((F.col("n") - f) * k > F.col("n_total")).alias("too_far"), (F.count("f") <= k).alias("within"))


@query("fixed_counters_subsets", "SELECT 0 AS missed, 0 AS overcount, true AS within")
def fixed_counters_subsets(spark, d):
    b = tables.brand_baskets(spark, d)
    k = 400
    got = counters.fixed_counters_subsets(b, k, 2)
    truth = iceberg.item_pairs(b).groupBy(F.array("a", "b").alias("item")).agg(F.count("*").alias("n"))
    joined = truth.join(got, "item", "left").crossJoin(F.broadcast(truth.agg(F.sum("n").alias("n_total"))))
    return joined.agg(F.count_if((F.col("n") * k > F.col("n_total")) & F.col("f").isNull()).alias("missed"), F.count_if(F.coalesce("f", F.lit(0)) > F.col("n")).alias("overcount"), (F.count("f") <= k).alias("within"))


@query("quantile_heavy", "WITH c AS (SELECT count(*) AS n FROM lineitem GROUP BY round(l_discount * 100)) SELECT 0 AS missed, 0 AS light, count(*) AS heavy FROM c WHERE n > 0.05 * (SELECT sum(n) FROM c)")
def quantile_heavy(spark, d):
    """Heavy discounts of order lines by quantiles: none above 5 % missed, and none below 4 % of lines, but for one step of the quantiles, shown at that many points."""
    rows = tables.read_table(spark, d, "lineitem", "l_discount").select(F.round(F.col("l_discount") * 100).cast("long").alias("item"))
    p = Params("0.05", "0.01")
    got = quantile.quantile_heavy(rows, p).filter(F.col("points") * 0.0025 >= 0.05 - 0.01)
    truth = exact.exact_counts(rows).crossJoin(F.broadcast(_n(rows))).join(got, "item", "left")
    return truth.agg(F.count_if((F.col("n") > 0.05 * F.col("n_total")) & F.col("points").isNull()).alias("missed"), F.count_if((F.col("n") < 0.0375 * F.col("n_total")) & F.col("points").isNotNull()).alias("light"), F.count_if((F.col("n") > 0.05 * F.col("n_total")) & F.col("points").isNotNull()).alias("heavy"))


# Iceberg queries, cubes, flows ---------------------------------------------

_DIMS = ", ".join(DIMS)


def _lines(spark, d, *more):
    return tables.read_table(spark, d, "lineitem", *DIMS, *more)


@query("iceberg_exact", f"SELECT {_DIMS}, count(l_quantity) AS n FROM lineitem GROUP BY {_DIMS} HAVING count(l_quantity) >= 100")
def iceberg_exact(spark, d):
    return iceberg.iceberg_exact(_lines(spark, d, "l_quantity"), DIMS, 100, "l_quantity")


@query("iceberg_hash_two_pass", f"SELECT {_DIMS}, count(*) AS n FROM lineitem GROUP BY {_DIMS} HAVING count(*) >= 120")
def iceberg_hash_two_pass(spark, d):
    return iceberg.iceberg_hash_two_pass(_lines(spark, d), DIMS, 120, cells=1 << 12, rounds=2)


_FAULTS = ["missed", "below_floor", "overcount", "too_far"]


def _no_fault(truth: str, p: Params) -> str:
    """No violation, and at least as many reported as lie above the support in ``truth`` (n by key): an empty answer fails."""
    return f"""WITH g AS ({truth}), t AS (SELECT sum(n) AS total FROM g WHERE key_all)
        SELECT 0 AS missed, 0 AS below_floor, 0 AS overcount, 0 AS too_far, count(*) AS heavy FROM g, t WHERE n * {p.support.denominator} > {p.support.numerator} * total"""


def _report(out: DataFrame, truth: DataFrame, n: DataFrame, p: Params) -> DataFrame:
    """Violations, and how many of the items above the support are reported."""
    r = measures.guarantee_report(out, truth, n, p)
    return r.select(*_FAULTS, (F.col("reported") - F.col("band_false_pos") - F.col("below_floor")).alias("heavy"))


@query("iceberg_approx", _no_fault(f"SELECT {_DIMS}, count(*) AS n, true AS key_all FROM lineitem GROUP BY {_DIMS}", Params("0.005", "0.0005")))
def iceberg_approx(spark, d):
    """One-pass answers depend on how rows are dealt to tasks: violations of the guarantees are counted."""
    df = _lines(spark, d)
    p = Params("0.005", "0.0005")
    key = F.concat_ws("|", *[F.coalesce(F.col(c).cast("string"), F.lit("")) for c in DIMS]).alias("item")
    out = iceberg.iceberg_approx(df, DIMS, p).select(key, "f")
    return _report(out, df.groupBy(key).agg(F.count("*").alias("n")), _n(df), p)


@query("heavy_flows", _no_fault("SELECT user_id, event_type, count(*) AS n, true AS key_all FROM events GROUP BY 1, 2", Params("0.0015", "0.00015")))
def heavy_flows(spark, d):
    df = tables.read_table(spark, d, "events", "user_id", "event_type")
    p = Params("0.0015", "0.00015")
    key = F.concat_ws("|", "src", "dst").alias("item")
    out = iceberg.heavy_flows(df, "user_id", "event_type", p).select(key, "f")
    truth = df.groupBy(F.concat_ws("|", "user_id", "event_type").alias("item")).agg(F.count("*").alias("n"))
    return _report(out, truth, _n(df), p)


@query("heavy_flows_exact_clock", oracle.lossy_entries(oracle.FLOWS, Params("0.01", "0.002")))
def heavy_flows_exact_clock(spark, d):
    flows = tables.flow_stream(spark, d)
    return lossy.lossy_counts(flows, Params("0.01", "0.002")).select(F.concat_ws("|", "item.src", "item.dst").alias("item"), "f", "delta")


_CUBE = f"SELECT {_DIMS}, CAST(GROUPING_ID({_DIMS}) AS BIGINT) AS gid, count(*) AS n FROM lineitem GROUP BY CUBE ({_DIMS}) HAVING count(*) * 100 >= (SELECT count(*) FROM lineitem)"


@query("cube_exact", _CUBE.replace("count(*) AS n", "count(*) AS n, sum(l_quantity) AS total"))
def cube_exact(spark, d):
    df = _lines(spark, d, "l_quantity")
    return cube.cube_exact(df, DIMS, -(-df.count() // 100), "l_quantity")


@query("cube_bottom_up", _CUBE)
def cube_bottom_up(spark, d):
    df = _lines(spark, d)
    return cube.cube_bottom_up(df, DIMS, -(-df.count() // 100))


_TEXT_DIMS = ", ".join(f"CAST({x} AS VARCHAR) AS {x}" for x in DIMS)


@query(
    "cube_two_pass",
    f"SELECT {_TEXT_DIMS}, gid, n, total FROM ({_CUBE.replace('count(*) AS n', 'count(*) AS n, sum(l_quantity) AS total')})",
)
def cube_two_pass(spark, d):
    return cube.cube_two_pass(_numbered_lines(spark, d), DIMS, P1, "l_quantity", beta=20)


def _numbered_lines(spark, d):
    rows = tables.read_table(spark, d, "lineitem", *dict.fromkeys([*tables.LINEITEM_ORDER, *DIMS]))
    placed = tables.with_position(rows, [*tables.LINEITEM_ORDER, *DIMS], F.trunc("l_shipdate", "month")).withColumnRenamed("pos", "tid")
    # the methods and the truth read them several times
    return settled(placed.select("tid", *dict.fromkeys([*DIMS, "l_quantity"])))


@query("cube_approx", _no_fault(f"SELECT count(*) AS n, GROUPING_ID({_DIMS}) = 15 AS key_all FROM lineitem GROUP BY CUBE ({_DIMS})", P1))
def cube_approx(spark, d):
    rows = _numbered_lines(spark, d)
    key = F.concat_ws("|", *[F.coalesce(F.col(c).cast("string"), F.lit("*")) for c in DIMS]).alias("item")
    truth = cube.cube_exact(rows, DIMS, 1).select(key, "n")
    return _report(cube.cube_approx(rows, DIMS, P1, beta=20).select(key, "f"), truth, _n(rows), P1)


# Itemsets ------------------------------------------------------------------


@query("baskets_brand", f"SELECT tid, array_to_string(list(item ORDER BY item), ',') AS items FROM ({oracle.BRANDS}) GROUP BY 1")
def baskets_brand(spark, d):
    return shown(tables.brand_baskets(spark, d))


_ENTRIES = "SELECT array_to_string(itemset, ',') AS itemset, f, delta FROM entries"
_SETS = "SELECT array_to_string(itemset, ',') AS itemset, n FROM sets"


@query("itemsets_lossy_brand", f"{oracle.lossy_sets(oracle.BRANDS, BRAND, 5, 6)} {_ENTRIES}")
def itemsets_lossy_brand(spark, d):
    return shown(itemsets.lossy_itemsets(tables.brand_baskets(spark, d), BRAND, beta=5)).drop("level")


@query("itemsets_lossy_brand_gt", f"{oracle.lossy_sets(oracle.BRANDS, BRAND, 3, 6, 'gt')} {_ENTRIES}")
def itemsets_lossy_brand_gt(spark, d):
    return shown(itemsets.lossy_itemsets(tables.brand_baskets(spark, d), BRAND, beta=3, admit="gt")).drop("level")


@query("itemsets_lossy_brand_final", f"{oracle.lossy_sets(oracle.BRANDS, BRAND, 5, 6, final=True)} {_ENTRIES}")
def itemsets_lossy_brand_final(spark, d):
    return shown(itemsets.lossy_itemsets(tables.brand_baskets(spark, d), BRAND, beta=5, final_prune=True)).drop("level")


@query("itemsets_lossy_names", f"{oracle.lossy_sets(oracle.NAMES, P5, 4, 6, singles=True)} {_ENTRIES}")
def itemsets_lossy_names(spark, d):
    return shown(itemsets.lossy_itemsets(tables.name_baskets(spark, d), P5, beta=4, singleton_prune=True)).drop("level")


@query("itemsets_trace", f"{oracle.lossy_sets(oracle.BRANDS, BRAND, 3, 6)} SELECT CAST(b AS INTEGER) AS batch, count(*) AS entries FROM living GROUP BY 1")
def itemsets_trace(spark, d):
    return itemsets.lossy_itemsets(tables.brand_baskets(spark, d), BRAND, beta=3, trace=True)


@query("itemsets_all_subsets", "SELECT 0 AS over, 0 AS outside, 0 AS wide, 0 AS lost")
def itemsets_all_subsets(spark, d):
    b = tables.brand_baskets(spark, d)
    got = itemsets.lossy_itemsets(b, BRAND, buffer_bytes=60_000, prune="all_subsets")
    truth = itemset_rivals.apriori(b, 1)
    return measures.interval_report(shown(got.select("itemset", "f", "delta")), shown(truth), _n(b), BRAND, "itemset")


@query("itemsets_sharded", "SELECT 0 AS over, 0 AS outside, 0 AS wide, 0 AS lost")
def itemsets_sharded(spark, d):
    b = tables.brand_baskets(spark, d)
    got = itemsets.lossy_itemsets_sharded(b, BRAND, F.pmod("tid", F.lit(4)), beta=2)
    return measures.interval_report(shown(got.select("itemset", "f", "delta")), shown(itemset_rivals.apriori(b, 1)), _n(b), BRAND, "itemset")


@query("preorder_table", f"{oracle.lossy_sets(oracle.BRANDS, BRAND, 5, 6)} SELECT array_to_string(itemset, ',') AS itemset, itemset[1] AS tree, itemset[-1] AS item, f, delta, CAST(len(itemset) - 1 AS INTEGER) AS level FROM entries")
def preorder_table(spark, d):
    return shown(itemsets.to_preorder(itemsets.lossy_itemsets(tables.brand_baskets(spark, d), BRAND, beta=5)))


@query("itemsets_incremental_loads", f"{oracle.lossy_sets(oracle.BRANDS, BRAND, 5, 6)} {_ENTRIES}")
def itemsets_incremental_loads(spark, d):
    """Three loads of baskets, each folded into the stored table; the last, open batch waits."""
    b = tables.brand_baskets(spark, d)
    state = ItemsetState(spark, scratch(spark), BRAND, 5)
    third = -(-b.count() // 3)
    for k in range(3):
        load = b.filter(F.col("tid").between(k * third + 1, (k + 1) * third))
        state.advance(k + 1, load.select((F.col("tid") - k * third).alias("tid"), "items"))
    return shown(state.current()[0])


@query("itemsets_stream", f"{oracle.lossy_sets(oracle.BRANDS, BRAND, 5, 6)} {_ENTRIES}")
def itemsets_stream(spark, d):
    """The baskets as a stream of files, one file a trigger."""
    at = scratch(spark)
    b = tables.brand_baskets(spark, d)
    half = -(-b.count() // 2)
    for k in range(2):
        b.filter(F.col("tid").between(k * half + 1, (k + 1) * half)).coalesce(1).write.mode("append").parquet(f"{at}/files")
    state = ItemsetState(spark, f"{at}/state", BRAND, 5)
    landmark.stream_itemsets(tables.stream_table(spark, f"{at}/files", b.schema), state, f"{at}/checkpoint").awaitTermination()
    return shown(state.current()[0])


@query("lossy_keyed_stream", oracle.lossy_entries(oracle.USERS, P10))
def lossy_keyed_stream(spark, d):
    """Entries as state of a stream by key: each arrival carries its bucket."""
    at = scratch(spark)
    numbered = tables.event_stream(spark, d)
    half = numbered.count() // 2
    for k in range(2):
        numbered.filter((F.col("pos") > half) == F.lit(bool(k))).coalesce(1).write.mode("append").parquet(f"{at}/files")
    source = tables.stream_table(spark, f"{at}/files", numbered.schema)
    keyed.keyed_counts(source, P10, f"{at}/entries", f"{at}/checkpoint").awaitTermination()
    return keyed.current(spark.read.parquet(f"{at}/entries"), _n(numbered), P10)


@query("skewed_join", "SELECT n_name AS nation, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey GROUP BY 1")
def skewed_join(spark, d):
    """Orders by nation, with frequent nations' rows dealt over several tasks."""
    o = tables.read_table(spark, d, "orders", "o_custkey", "o_totalprice").join(tables.read_table(spark, d, "customer", "c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
    names = tables.read_table(spark, d, "nation", "n_nationkey", "n_name")
    joined = skew.salted_join(o.withColumnRenamed("c_nationkey", "k"), names.withColumnRenamed("n_nationkey", "k"), "k")
    return joined.groupBy(F.col("n_name").alias("nation")).agg(F.count("*").alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


def _half_percent(b: DataFrame) -> int:
    return -(-b.count() // 200)


_HALF = "(SELECT (n + 199) // 200 FROM n)"


@query("itemsets_apriori", f"{oracle.exact_sets(oracle.BRANDS, _HALF)} {_SETS}")
def itemsets_apriori(spark, d):
    b = tables.brand_baskets(spark, d)
    return shown(itemset_rivals.apriori(b, _half_percent(b)))


@query("itemsets_partitioned", f"{oracle.exact_sets(oracle.BRANDS, _HALF)} {_SETS}")
def itemsets_partitioned(spark, d):
    return shown(itemset_rivals.partitioned_itemsets(tables.brand_baskets(spark, d), "0.005", itemsets.shards_of(tables.brand_baskets(spark, d), 40_000)))


@query("itemsets_sampled", f"{oracle.exact_sets(oracle.BRANDS, '(SELECT (n + 49) // 50 FROM n)')} SELECT array_to_string(itemset, ',') AS itemset, n FROM sets")
def itemsets_sampled(spark, d):
    """All of them where the border is valid; else what the sample would have lost is missing here."""
    return shown(itemset_rivals.sampled_itemsets(tables.brand_baskets(spark, d), Params("0.02", "0.002"), 3000, "0.008").filter("border_valid")).drop("border_valid")


@query("itemsets_interval", f"{oracle.exact_sets(oracle.BRANDS, _HALF)} {_SETS}")
def itemsets_interval(spark, d):
    return shown(itemset_rivals.interval_itemsets_exact(tables.brand_baskets(spark, d), Params("0.005", "0.0005"), 2))


_RULES = f"""{oracle.exact_sets(oracle.BRANDS, _HALF)}, parts AS (SELECT itemset, n, unnest([itemset[1:1], itemset[2:2], itemset[3:3], itemset[1:2], itemset[2:3], [itemset[1], itemset[3]]]) AS a FROM sets WHERE len(itemset) > 1),
    valid AS (SELECT DISTINCT itemset, n, a FROM parts WHERE len(a) > 0 AND len(a) < len(itemset)),
    r AS (SELECT v.a, list_filter(v.itemset, lambda x: NOT list_contains(v.a, x)) AS c, v.n * 1.0 / n.n AS s, v.n * 1.0 / m.n AS conf FROM valid v JOIN sets m ON m.itemset = v.a, n)
    SELECT array_to_string(a, ',') AS antecedent, array_to_string(c, ',') AS consequent, round(s, 6) AS support, round(conf, 6) AS confidence FROM r WHERE conf >= 0.1"""


@query("rules_brand", _RULES)
def rules_brand(spark, d):
    b = tables.brand_baskets(spark, d)
    found = rules.rules(itemset_rivals.apriori(b, _half_percent(b)), _n(b), 0.1)
    return shown(found).withColumns({"support": F.round("support", 6), "confidence": F.round("confidence", 6)})


@query("rules_approximate", f"{oracle.lossy_sets(oracle.BRANDS, BRAND, 5, 6)}, v AS (SELECT itemset, f, unnest([list_filter(itemset, lambda x, i: (m >> (i - 1)) & 1 = 1) FOR m IN range(1, (1 << len(itemset)) - 1)]) AS a FROM entries WHERE len(itemset) > 1) SELECT 0 AS outside, count(*) AS rules FROM v JOIN entries e ON e.itemset = v.a WHERE v.f * 1.0 / e.f >= 0.1")
def rules_approximate(spark, d):
    """Intervals of rule confidences that do not hold the true one."""
    b = tables.brand_baskets(spark, d)
    got = rules.approximate_rules(itemsets.lossy_itemsets(b, BRAND, beta=5), _n(b), 0.1)
    truth = rules.rules(itemset_rivals.apriori(b, 1), _n(b), 0.0).select("antecedent", "consequent", F.col("confidence").alias("true_confidence"))
    # of all rules only these are looked up: they are hashed, and the others pass by unsorted
    both = got.hint("shuffle_hash").join(truth, ["antecedent", "consequent"], "left")
    bad = F.col("true_confidence").isNull() | (F.col("true_confidence") < F.col("conf_lo") - 1e-9) | (F.col("true_confidence") > F.col("conf_hi") + 1e-9)
    return both.agg(F.count_if(bad).alias("outside"), F.count("*").alias("rules"))


# Word pairs ----------------------------------------------------------------

_PAIRS = "SELECT a, b, n FROM l2"


@query("word_pairs_docs", f"{oracle.exact_sets(oracle.DOC_WORDS, '(SELECT (count(*) * 10 + 99) // 100 FROM documents)', 2)} {_PAIRS}")
def word_pairs_docs(spark, d):
    b = tables.document_baskets(spark, d)
    return word_pairs.frequent_word_pairs(b, -(-b.count() // 10))


@query("word_pairs_pages", f"{oracle.exact_sets(oracle.PAGE_WORDS, '(SELECT (count(*) + 3) // 4 FROM pages)', 2)} {_PAIRS}")
def word_pairs_pages(spark, d):
    b = tables.document_baskets(spark, d, "pages")
    return word_pairs.frequent_word_pairs(b, -(-b.count() // 4))


@query("word_pairs_hashed", f"{oracle.exact_sets(oracle.BRANDS, '(SELECT (n + 99) // 100 FROM n)', 2)} {_PAIRS}")
def word_pairs_hashed(spark, d):
    b = tables.brand_baskets(spark, d)
    return iceberg.pairs_hash_filtered(b, -(-b.count() // 100), cells=1 << 8)


@query("word_pairs_approximate", f"{oracle.lossy_sets(oracle.BRANDS, P1, 4, 2)}, n AS (SELECT nn AS n FROM t) SELECT array_to_string(itemset, ',') AS itemset, f, delta FROM entries, n WHERE len(itemset) = 2 AND f * 1000 >= 9 * n")
def word_pairs_approximate(spark, d):
    b = tables.brand_baskets(spark, d)
    got = word_pairs.approximate_word_pairs(b, P1, beta=4).filter("level = 1").drop("level")
    return shown(lossy.report(got, _n(b), P1))


# Measures ------------------------------------------------------------------


@query("bounds_table", "SELECT * FROM (VALUES ('deterministic', 9211), ('fixed counters', 1000), ('fixed triple counters', 120000), ('quantile summary', 17035), ('sticky', 27632), ('uniform sample', 9210341)) AS t(method, entries)")
def bounds_table(spark, d):
    return spark.createDataFrame(bounds.bounds(Params("0.01", "0.001", "0.0001"), 10_000_000), "method string, entries long")


_WORDS = f"SELECT item, count(*) AS n, true AS key_all FROM ({oracle.TOKENS}) GROUP BY 1"


@query("guarantee_report_lossy", _no_fault(_WORDS, P1))
def guarantee_report_lossy(spark, d):
    s = tables.token_stream(spark, d)
    return _report(lossy.report(lossy.lossy_counts(s, P1), _n(s), P1), exact.exact_counts(s), _n(s), P1)


@query("guarantee_report_tasks", _no_fault(_WORDS, P1))
def guarantee_report_tasks(spark, d):
    """The one-pass form: a synopsis a task, merged."""
    w = tables.read_table(spark, d, "documents", "text").select(F.explode(words("text")).alias("item"))
    parts, totals = lossy.partial_synopses(w, "item", P1)
    n = totals.agg(F.sum("n_rows").alias("n_total"))
    return _report(lossy.report(lossy.merge_synopses(parts, totals), n, P1), exact.exact_counts(w), n, P1)


@query("guarantee_report_sticky", _no_fault(_WORDS, P5))
def guarantee_report_sticky(spark, d):
    s = tables.token_stream(spark, d)
    return _report(lossy.report(sticky.sticky_counts(s, P5), _n(s), P5), exact.exact_counts(s), _n(s), P5)


@query("interval_report_parts", "SELECT 0 AS over, 0 AS outside, 0 AS wide, 0 AS lost")
def interval_report_parts(spark, d):
    s = tables.part_stream(spark, d)
    return measures.interval_report(lossy.lossy_counts(s, P1), exact.exact_counts(s), _n(s), P1)


@query(
    "error_report_tokens",
    f"""{oracle.lossy(oracle.TOKENS, P1)}, e AS (SELECT item, f FROM last, n WHERE f + delta > n // 1000), c2 AS (SELECT item, count(*) AS m FROM s GROUP BY 1)
        SELECT max(m - f) AS max_under, round(avg(m - f), 6) AS mean_under, round(avg(CAST(m = f AS INTEGER)), 6) AS zero_error_share FROM e JOIN c2 USING (item)""",
)
def error_report_tokens(spark, d):
    s = tables.token_stream(spark, d)
    return measures.error_report(lossy.lossy_counts(s, P1), exact.exact_counts(s))


# Relational pieces around the methods --------------------------------------


@query(
    "session_baskets",
    """WITH o AS (SELECT *, ts - lag(ts) OVER w >= INTERVAL 6 HOUR OR lag(ts) OVER w IS NULL AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
        p AS (SELECT *, sum(CAST(new AS INTEGER)) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM o)
        SELECT user_id AS user, min(ts) AS start, array_to_string(list_sort(list(DISTINCT event_type)), ',') AS items FROM p GROUP BY user_id, k""",
)
def session_baskets(spark, d):
    df = tables.read_table(spark, d, "events", "user_id", "event_type", "ts")
    return landmark.sessions(df, "user_id", "event_type", "ts", "6 hours").select("user", F.col("session.start").alias("start"), F.array_join("items", ",").alias("items"))


@query(
    "window_counts",
    "SELECT time_bucket(INTERVAL '1 day', ts) AS start, event_type AS item, count(*) AS n FROM events GROUP BY 1, 2",
)
def window_counts(spark, d):
    df = tables.read_table(spark, d, "events", "event_type", "ts")
    return landmark.windowed_counts(df, "event_type", "ts", "1 day", "1 hour").select(F.col("window.start").alias("start"), "item", "n")


@query("sliding_panes", f"""WITH x AS (SELECT * FROM (SELECT row_number() OVER (ORDER BY ts, event_id) AS pos, event_type AS item FROM events) WHERE (pos - 1) // (SELECT count(*) // 5 FROM events) BETWEEN 1 AND 3) SELECT item, count(*) AS n FROM x GROUP BY 1""")
def sliding_panes(spark, d):
    """A sliding window of three panes: with five heavy items its merged synopsis is exact."""
    s = tables.event_stream(spark, d, "event_type")
    size = s.count() // 5
    parts, totals = landmark.pane_synopses(s, F.floor((F.col("pos") - 1) / size).cast("int"), Params("0.1", "0.01"))
    return landmark.sliding_synopsis(parts, totals, 1, 3)[0].select("item", F.col("f").alias("n"))


_STOPS = ", ".join("'" + w + "'" for w in sorted({w for k in STOP_WORDS.values() for w in k}))


@query("stop_words_removed", f"SELECT item, count(*) AS n FROM ({oracle.TOKENS}) WHERE item NOT IN ({_STOPS}) GROUP BY 1")
def stop_words_removed(spark, d):
    s = tables.token_stream(spark, d)
    return exact.exact_counts(s.join(F.broadcast(stop_words(spark, "en", "de", "fr", "es")), "item", "left_anti"))


# Experiments ---------------------------------------------------------------


_SIZES = {"tokens": oracle.TOKENS, "unique": oracle.UNIQUES, "zipf": oracle.zipf(50_000)}
_SUPPORTS = ["0.1", "0.05", "0.01"]


@query("workload_synopsis_sizes", " UNION ALL ".join(oracle.sizes(name, sql, Params(s, None, "0.0001")) for name, sql in _SIZES.items() for s in _SUPPORTS))
def workload_synopsis_sizes(spark, d):
    """Entries of both item methods and their worst cases, on a skewed, a unique and a generated stream."""
    streams = {"tokens": tables.token_stream(spark, d), "unique": tables.event_stream(spark, d, "event_id"), "zipf": tables.zipf_stream(spark, 50_000)}
    return workloads.synopsis_sizes(spark, streams, _SUPPORTS)


_P_TIME = Params("0.1", "0.01", "0.01")


@query("workload_sizes_over_time", oracle.sizes_over_time(oracle.PARTS, _P_TIME))
def workload_sizes_over_time(spark, d):
    """Entries of both methods at eight points spread over the whole stream."""
    s = tables.part_stream(spark, d)
    n = s.count()
    return workloads.sizes_over_time(spark, s, _P_TIME, [n * k // 8 for k in range(1, 9)])


@query("workload_failure_rate", " UNION ALL ".join(oracle.failures(oracle.TOKENS, P5, seed) for seed in (1, 2, 3)))
def workload_failure_rate(spark, d):
    """By seed: items above the support that the sampling method misses, and reported ones."""
    return workloads.failures(tables.token_stream(spark, d), P5, [1, 2, 3])


@query("workload_against_candidates", " UNION ALL ".join(f"SELECT '{s}' AS support, (SELECT count(*) FROM ({oracle.exact_sets(oracle.BRANDS, f'(SELECT ({Params(s).support.numerator} * n + {Params(s).support.denominator - 1}) // {Params(s).support.denominator} FROM n)')} SELECT * FROM sets)) AS exact_sets, 0 AS missed" for s in ("0.01", "0.02", "0.05")))
def workload_against_candidates(spark, d):
    """By support: sets of candidate generation, and those of them that the one-pass method lacks."""
    return workloads.against_candidates(spark, tables.brand_baskets(spark, d), ["0.01", "0.02", "0.05"])


@query("workload_passes", " UNION ALL ".join(f"SELECT CAST({b} AS BIGINT) AS buffer_bytes, count(*) AS batches, CAST(1 AS BIGINT) AS passes FROM ({oracle.batches(oracle.BRANDS, BRAND, b)})" for b in (20_000, 60_000, 10_000_000)))
def workload_passes(spark, d):
    """By buffer: batches of the one-pass method, which reads its input once."""
    return workloads.passes(spark, tables.brand_baskets(spark, d), BRAND, [20_000, 60_000, 10_000_000])


@query("workload_itemset_errors", None)
def workload_itemset_errors(spark, d):
    return workloads.itemset_errors(spark, tables.brand_baskets(spark, d), Params("0.02", "0.002"), 2)


@query("workload_pairs_head_to_head", f"SELECT method, count(*) AS pairs FROM ({oracle.exact_sets(oracle.BRANDS, '(SELECT (n + 49) // 50 FROM n)', 2)} SELECT unnest(['exact', 'hashed', 'one pass']) AS method FROM l2) GROUP BY 1")
def workload_pairs_head_to_head(spark, d):
    """Pairs above the support that each method finds; bench.py times them."""
    b = tables.brand_baskets(spark, d)
    return workloads.pairs_head_to_head(spark, b, -(-b.count() // 50), Params("0.02", "0.002"), 4)


@query("workload_counter_occupancy", f"{oracle.lossy(oracle.TOKENS, P1)}, e AS (SELECT count(*) AS entries FROM last, n WHERE f + delta > n // 1000), a AS (SELECT count(*) AS above FROM (SELECT item, count(*) AS m FROM s GROUP BY 1), n WHERE m * 1000 > n) SELECT entries, above, 1000 AS slots FROM e, a")
def workload_counter_occupancy(spark, d):
    return workloads.counter_occupancy(tables.token_stream(spark, d), P1)
