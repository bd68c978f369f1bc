"""Tables, files, item streams ``(pos, item)`` and baskets ``(tid, items)``."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from ..functions.hashing import u32
from ..functions.text import page_words, words
from ..operators.arrival import with_position
from ..scratch import settled

# The order of arrival of each table.
LINEITEM_ORDER = ["l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", "l_quantity"]
EVENT_ORDER = ["ts", "event_id"]


def read_table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """A Parquet table, with only the named columns read."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def read_csv(spark: SparkSession, path: str, schema: StructType | str, header: bool = True) -> DataFrame:
    return spark.read.schema(schema).option("header", header).csv(path)


def read_json(spark: SparkSession, path: str, schema: StructType | str) -> DataFrame:
    return spark.read.schema(schema).json(path)


def read_orc(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.orc(path)


def read_baskets_text(spark: SparkSession, path: str, separator: str = " ") -> DataFrame:
    """Market-basket files, one transaction a line: ``line, items`` (sorted, distinct)."""
    lines = spark.read.text(path)
    return lines.select(F.col("value").alias("line"), F.array_sort(F.array_distinct(F.filter(F.split("value", separator), lambda x: x != ""))).alias("items"))


def stream_table(spark: SparkSession, path: str, schema: StructType | str, files_per_trigger: int = 1) -> DataFrame:
    """Parquet files of a folder as a stream, in order of their time."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def event_stream(spark: SparkSession, sf_dir: str, item: str = "user_id") -> DataFrame:
    """``pos, item`` of one event column in order of time; slices are days."""
    df = read_table(spark, sf_dir, "events", "event_id", "ts", item) if item != "event_id" else read_table(spark, sf_dir, "events", "event_id", "ts")
    return with_position(df, EVENT_ORDER, F.to_date("ts")).select("pos", F.col(item).alias("item"))


def flow_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = read_table(spark, sf_dir, "events", "event_id", "ts", "user_id", "event_type")
    return with_position(df, EVENT_ORDER, F.to_date("ts")).select("pos", F.struct(F.col("user_id").alias("src"), F.col("event_type").alias("dst")).alias("item"))


def json_stream(spark: SparkSession, sf_dir: str, path: str = "$.k") -> DataFrame:
    df = read_table(spark, sf_dir, "events", "event_id", "ts", "props")
    return with_position(df, EVENT_ORDER, F.to_date("ts")).select("pos", F.get_json_object("props", path).cast("long").alias("item"))


def part_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``pos, item`` of shipped parts; slices are months."""
    return with_position(read_table(spark, sf_dir, "lineitem", *LINEITEM_ORDER), LINEITEM_ORDER, F.trunc("l_shipdate", "month")).select("pos", F.col("l_partkey").alias("item"))


def token_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``pos, item`` of the words (letters of any script) of documents, in order of document and place."""
    listed = read_table(spark, sf_dir, "documents", "doc_id", "text").select("doc_id", words("text").alias("w"))
    placed = listed.select("doc_id", F.posexplode("w").alias("place", "item"))
    return with_position(placed, ["doc_id", "place"], F.floor(F.col("doc_id") / 64)).select("pos", "item")


def host_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = read_table(spark, sf_dir, "pages", "page_id", "url")
    return with_position(df, ["page_id"], F.floor(F.col("page_id") / 4096)).select("pos", F.parse_url(F.col("url"), F.lit("HOST")).alias("item"))


def zipf_stream(spark: SparkSession, n: int, exponent: float = 1.25, seed: int = 7) -> DataFrame:
    """A generated skewed stream: inverse distribution function of hashed positions."""
    u = (u32(seed, F.col("id")) + 1) / F.lit(4294967296.0)
    item = F.least(F.floor(F.pow(u, F.lit(-1.0 / (exponent - 1.0)))).cast("double"), F.lit(9e15))
    return spark.range(1, n + 1).select(F.col("id").alias("pos"), item.cast("long").alias("item"))


def market_baskets(spark: SparkSession, n: int, size: int = 10, pattern: int = 4, items: int = 10_000, patterns: int = 2_000, seed: int = 7) -> DataFrame:
    """Generated baskets (``tid, items``) of about ``size`` items made of patterns of about ``pattern`` items each, a few of which are frequent."""
    pick = lambda *parts: u32(seed, *parts)
    drawn = F.transform(F.sequence(F.lit(1), F.lit(max(1, round(size / pattern)))), lambda j: F.floor(F.pow((pick(F.col("id"), j) + 1) / F.lit(4294967296.0), F.lit(3.0)) * patterns))
    one = lambda p: F.transform(F.sequence(F.lit(1), (pick(p, F.lit("size")) % (2 * pattern - 1) + 1).cast("int")), lambda j: (pick(p, j) % items).cast("int"))
    return spark.range(1, n + 1).select(F.col("id").alias("tid"), F.array_sort(F.array_distinct(F.flatten(F.transform(drawn, one)))).alias("items"))


def baskets_of(df: DataFrame, key: str | list[str], item: str) -> DataFrame:
    """``tid..., items``: the sorted distinct items of each key; null items are left out."""
    keys = [key] if isinstance(key, str) else key
    return df.filter(F.col(item).isNotNull()).groupBy(*keys).agg(F.array_sort(F.collect_set(item)).alias("items"))


def dictionary(df: DataFrame, item: str) -> DataFrame:
    """``item, id``: dense ids from 1 on, in ascending order of the item, without a sort in one task."""
    distinct = df.select(F.col(item).alias("item")).filter("item is not null").distinct()
    return with_position(distinct, ["item"], F.substring(F.col("item").cast("string"), 1, 2)).select("item", F.col("pos").cast("int").alias("id")) if dict(distinct.dtypes)["item"] == "string" else with_position(distinct, ["item"], F.floor(F.col("item") / 4096)).select("item", F.col("pos").cast("int").alias("id"))


def coded(baskets: DataFrame, ids: DataFrame) -> DataFrame:
    """Baskets with their items as ids, sorted."""
    exploded = baskets.select("tid", F.explode("items").alias("item")).join(ids, "item")
    return exploded.groupBy("tid").agg(F.array_sort(F.collect_list("id")).alias("items"))


def numbered(baskets: DataFrame, order_by: list[str], coarse) -> DataFrame:
    """Baskets with ``tid`` as their position."""
    return with_position(baskets, order_by, coarse).select(F.col("pos").alias("tid"), "items")


def brand_baskets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders as sets of brand ids (dense, in order of the brand)."""
    lines = read_table(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey")
    part = _coded_parts(read_table(spark, sf_dir, "part", "p_partkey", "p_brand"), "p_brand")
    return _coded_orders(lines.join(part.hint("shuffle_hash"), lines["l_partkey"] == part["p_partkey"]), "l_orderkey", lines)


def name_baskets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A customer's parts of one year as sets of part-name ids."""
    lines = read_table(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey")
    part = _coded_parts(read_table(spark, sf_dir, "part", "p_partkey", "p_name"), "p_name")
    orders = read_table(spark, sf_dir, "orders", "o_orderkey", "o_custkey", "o_orderdate")
    rows = lines.join(part.hint("shuffle_hash"), lines["l_partkey"] == part["p_partkey"]).join(orders, lines["l_orderkey"] == orders["o_orderkey"])
    year = (F.col("o_custkey") * 10000 + F.year("o_orderdate")).alias("cust_year")
    return _coded_orders(rows.select(year, "id"), "cust_year", orders.select(year))


def _coded_parts(part: DataFrame, item: str) -> DataFrame:
    """``p_partkey, id``: parts get their ids before order lines meet them."""
    ids = dictionary(part, item)
    return part.join(ids, part[item] == ids["item"]).select("p_partkey", "id")


def _coded_orders(rows: DataFrame, key: str, keys: DataFrame) -> DataFrame:
    """Sets of the ids of each key, numbered in order of the key, which lies in the range of ``keys``.

    Rows go by slices of that range, are sorted in their task and cut into sets there; a set's number is its place in
    its slice and the sets of the slices before. Sets are written once, since all that follows reads them again.
    """

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, done, rest = None, 0, None
        for b in chain(batches, [None]):
            if b is not None:
                rest = b if rest is None else pa.concat_batches([rest, b])
            if rest is None or not len(rest):
                continue
            value = pc.fill_null(rest.column(1), 0).to_numpy()
            null = pc.is_null(rest.column(1)).to_numpy(zero_copy_only=False)
            begins = np.concatenate([[0], np.flatnonzero((value[1:] != value[:-1]) | (null[1:] != null[:-1])) + 1])
            # rows of the last key may go on in the next batch
            whole = len(value) if b is None else begins[-1]
            if whole:
                begins = begins[begins < whole]
                ids = rest.column(2).slice(0, whole).to_numpy()
                owner = np.repeat(np.arange(len(begins)), np.diff(np.append(begins, whole)))
                # ids are positive: a sort of one number each
                both = np.sort(owner << 32 | ids)
                ids, owner = both & 0xFFFFFFFF, both >> 32
                new = np.concatenate([[True], (ids[1:] != ids[:-1]) | (owner[1:] != owner[:-1])])
                ends = np.concatenate([[0], np.cumsum(np.bincount(owner[new], minlength=len(begins)))])
                items = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(ids[new].astype(np.int32)))
                # the null key lies before all slices
                at = pc.fill_null(rest.column(0), -1).to_numpy()[begins]
                first = np.concatenate([[0], np.flatnonzero(at[1:] != at[:-1]) + 1])
                run = np.diff(np.append(first, len(at)))
                place = np.arange(1, len(at) + 1) - np.repeat(first, run)
                if at[0] == last:
                    place[: run[0]] += done
                last, done = at[-1], place[-1]
                yield pa.RecordBatch.from_arrays([pa.array(at, pa.int64()), pa.array(place, pa.int64()), items], ["slice", "place", "items"])
            rest = rest.slice(whole)

    dealt = rows.select(_even_slices(keys, key).cast("long").alias("slice"), F.col(key).cast("long").alias("key"), "id").repartition("slice")
    sets = settled(dealt.sortWithinPartitions("key").mapInArrow(cut, "slice long, place long, items array<int>"), narrow=True)
    sizes = sets.groupBy("slice").agg(F.max("place").alias("n"))
    ahead = settled(sizes).alias("a")
    ahead = ahead.join(F.broadcast(ahead.alias("b")), F.expr("b.slice < a.slice"), "left").groupBy("a.slice").agg(F.coalesce(F.sum("b.n"), F.lit(0)).alias("ahead"))
    return sets.join(F.broadcast(settled(ahead)), "slice").select((F.col("place") + F.col("ahead")).alias("tid"), "items")


def _even_slices(df: DataFrame, key: str, slices: int = 1024) -> Column:
    """So many slices of the key's range, however large its values are."""
    low, high = df.agg(F.min(key), F.max(key)).first()
    if low is None:
        return F.lit(0)
    return F.expr(f"(`{key}` - ({low})) div {max(1, -(-(high - low + 1) // slices))}")


def userday_baskets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A user's event types of one day."""
    df = read_table(spark, sf_dir, "events", "user_id", "ts", "event_type")
    ids = dictionary(df, "event_type")
    rows = df.join(F.broadcast(ids), df["event_type"] == ids["item"]).select("user_id", F.to_date("ts").alias("day"), "id")
    sets = rows.groupBy("user_id", "day").agg(F.array_sort(F.collect_set("id")).alias("items"))
    return numbered(sets, ["user_id", "day"], F.col("user_id"))


def document_baskets(spark: SparkSession, sf_dir: str, table: str = "documents") -> DataFrame:
    """Distinct words of each document or page; ``tid`` is its id."""
    if table == "pages":
        return read_table(spark, sf_dir, "pages", "page_id", "html").select(F.col("page_id").alias("tid"), F.array_sort(F.array_distinct(page_words("html"))).alias("items"))
    return read_table(spark, sf_dir, "documents", "doc_id", "text").select(F.col("doc_id").alias("tid"), F.array_sort(F.array_distinct(words("text"))).alias("items"))


def write_versions(df: DataFrame, path: str, *partition_by: str) -> None:
    """A Parquet table, partitioned where asked."""
    writer = df.write.mode("overwrite")
    (writer.partitionBy(*partition_by) if partition_by else writer).parquet(path)
