"""Synopses kept as versions of Parquet tables, folded forward load by load."""

from __future__ import annotations

import json
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .operators.arrival import bucket
from .operators.itemsets import in_blocks, later, lossy_clock, plan_batches
from .params import Params


class Versions:
    """Numbered versions of some tables and a few numbers.

    The caller chooses the number; storing a number again replaces it, so a
    repeated load or micro-batch leaves the same state. Each attempt has a folder
    of its own, and a version is what its metadata row names, which is written
    last: a crash leaves the versions before it as they were.
    """

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path.rstrip("/")

    def _fs(self, at: str):
        path = self.spark._jvm.org.apache.hadoop.fs.Path(at)
        return path.getFileSystem(self.spark._jsc.hadoopConfiguration()), path

    def _at(self, version: int) -> str:
        return f"{self.path}/v={version:010d}"

    def versions(self) -> list[int]:
        fs, path = self._fs(self.path)
        if not fs.exists(path):
            return []
        named = [s.getPath().getName() for s in fs.listStatus(path)]
        return sorted(int(x[2:]) for x in named if x.startswith("v=") and fs.exists(self._fs(f"{self.path}/{x}/meta/_SUCCESS")[1]))

    def latest(self, before: int | None = None) -> tuple[str, dict] | None:
        """Folder and numbers of the last version (below ``before``)."""
        known = [v for v in self.versions() if before is None or v < before]
        if not known:
            return None
        at = self._at(known[-1])
        meta = json.loads(self.spark.read.text(f"{at}/meta").first()[0])
        return f"{at}/{meta['attempt']}", meta

    def store(self, version: int, tables: dict[str, DataFrame], **numbers: int) -> None:
        attempt = uuid.uuid4().hex
        for name, df in tables.items():
            df.write.parquet(f"{self._at(version)}/{attempt}/{name}")
        row = json.dumps({"attempt": attempt, **numbers})
        self.spark.createDataFrame([(row,)], "value string").coalesce(1).write.mode("overwrite").text(f"{self._at(version)}/meta")

    def vacuum(self, keep: int = 2) -> None:
        """Deletes all versions but the last few."""
        for v in self.versions()[:-keep]:
            fs, path = self._fs(self._at(v))
            fs.delete(path, True)


class SynopsisState(Versions):
    """``item, f, delta`` after some arrivals, and arrivals of an open bucket that still wait (``pos, item``)."""

    def __init__(self, spark: SparkSession, path: str, params: Params, item_type: str):
        super().__init__(spark, path)
        self.params, self.kind = params, item_type

    def load(self, before: int | None = None) -> tuple[DataFrame, DataFrame, int]:
        """Entries, waiting arrivals and arrivals counted so far, of the last version (below ``before``)."""
        found = self.latest(before)
        if found is None:
            return self.spark.createDataFrame([], f"item {self.kind}, f long, delta long"), self.spark.createDataFrame([], f"pos long, item {self.kind}"), 0
        at, meta = found
        return self.spark.read.parquet(f"{at}/entries"), self.spark.read.parquet(f"{at}/waiting"), meta["n"]

    def advance(self, version: int, arrivals: DataFrame) -> None:
        """Folds a load (``pos, item``; positions from 1 on within the load) into a new version.

        Only whole buckets are counted; the rest waits for the next load. The
        history is not read again.
        """
        w = self.params.width
        entries, waiting, n = self.load(before=version)
        ahead = waiting.count()
        rows = waiting.unionByName(arrivals.select((F.col("pos") + ahead).alias("pos"), F.col("item").cast(self.kind).alias("item")))
        whole = rows.count() // w * w
        fresh = advance_entries(entries, rows.filter(F.col("pos") <= whole), n // w, w)
        left = rows.filter(F.col("pos") > whole).select((F.col("pos") - whole).alias("pos"), "item")
        self.store(version, {"entries": fresh, "waiting": left}, n=n + whole)

    def current(self) -> tuple[DataFrame, int]:
        """``item, f, delta`` with the waiting arrivals counted in, and all arrivals: what a query at this moment sees."""
        entries, waiting, n = self.load()
        w = self.params.width
        late = waiting.groupBy("item").agg(F.count("*").alias("c"))
        both = entries.join(late, "item", "full_outer")
        now = both.select("item", (F.coalesce("f", F.lit(0)) + F.coalesce("c", F.lit(0))).alias("f"), F.coalesce("delta", F.lit(n // w)).alias("delta"))
        return now, n + waiting.count()


def advance_entries(entries: DataFrame, rows: DataFrame, buckets: int, width: int) -> DataFrame:
    """Entries after further whole buckets: old entries and each item's counts a bucket, in one fold.

    An old entry (f, delta) acts like arrivals in bucket delta+1 of the same number.
    """
    here = rows.groupBy("item", (bucket(width) + buckets).alias("bucket")).agg(F.count("*").alias("c"))
    old = entries.select("item", (F.col("delta") + 1).alias("bucket"), F.col("f").alias("c"))
    run = W.partitionBy("item").orderBy("bucket").rowsBetween(W.unboundedPreceding, W.currentRow)
    # an item's old entry lies in an earlier bucket than its new arrivals
    placed = old.unionByName(here).withColumn("before", F.sum("c").over(run) - F.col("c"))
    born = F.min(F.struct((F.col("before") - F.col("bucket")).alias("v"), (-F.col("bucket")).alias("b")))
    entry = placed.groupBy("item").agg(F.sum("c").alias("all"), born.alias("x"))
    fresh = entry.select("item", (F.col("all") - F.col("x.v") + F.col("x.b")).alias("f"), (-F.col("x.b") - 1).alias("delta"))
    end = rows.agg((F.floor(F.count("*") / width) + buckets).alias("_end"))
    return fresh.crossJoin(F.broadcast(end)).filter("f + delta > _end").select("item", "f", "delta")


class ItemsetState(Versions):
    """``itemset, f, delta`` after whole batches of ``beta`` buckets as a pre-order table on storage, and baskets of an
    open batch that still wait (``tid, items``). Sets have any length."""

    def __init__(self, spark: SparkSession, path: str, params: Params, beta: int, item_type: str = "int", admit: str = "ge"):
        super().__init__(spark, path)
        self.params, self.beta, self.kind, self.admit = params, beta, item_type, admit

    def load(self, before: int | None = None) -> tuple[DataFrame, DataFrame, int]:
        """Sets, waiting baskets and baskets counted so far, of the last version (below ``before``)."""
        found = self.latest(before)
        if found is None:
            return self.spark.createDataFrame([], f"itemset array<{self.kind}>, f long, delta long"), self.spark.createDataFrame([], f"tid long, items array<{self.kind}>"), 0
        at, meta = found
        return self.spark.read.parquet(f"{at}/entries"), self.spark.read.parquet(f"{at}/waiting"), meta["n"]

    def _fold(self, sets: DataFrame, rows: DataFrame, n: int) -> DataFrame:
        """Sets after further baskets (``tid`` from 1 on), which follow ``n`` baskets of whole batches."""
        clock = lossy_clock(plan_batches(rows, self.params, self.beta), self.params, self.admit, False)
        moved = rows.select((F.col("tid") + n).alias("tid"), "items")
        return in_blocks(moved, self.params, later(clock, n, n // self.params.width), sets, None, "prefix", None)[0]

    def advance(self, version: int, baskets: DataFrame) -> None:
        """Folds a load (``tid, items``; ``tid`` from 1 on within the load, items sorted and distinct) into a new version.

        Whole batches are merged with the stored table, batch after batch; the
        rest waits for the next load. The history is not read again.
        """
        wide = self.params.width * self.beta
        sets, waiting, n = self.load(before=version)
        ahead = waiting.count()
        rows = waiting.unionByName(baskets.select((F.col("tid") + ahead).alias("tid"), F.col("items").cast(f"array<{self.kind}>").alias("items")))
        whole = rows.count() // wide * wide
        fresh = self._fold(sets, rows.filter(F.col("tid") <= whole), n)
        left = rows.filter(F.col("tid") > whole).select((F.col("tid") - whole).alias("tid"), "items")
        self.store(version, {"entries": fresh.orderBy("itemset"), "waiting": left}, n=n + whole)

    def current(self) -> tuple[DataFrame, int]:
        """``itemset, f, delta`` with the waiting baskets as a last, open batch, and all baskets: what a query at this moment sees."""
        sets, waiting, n = self.load()
        return self._fold(sets, waiting, n), n + waiting.count()
