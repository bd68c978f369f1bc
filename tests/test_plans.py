import re

import duckdb
import pytest
from pyspark.sql import functions as F

from heavyfreq.operators import lossy
from heavyfreq.params import Params
from heavyfreq.plans import catalog
from heavyfreq.sources import tables

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def plan(df):
    return df._jdf.queryExecution().toString()


def test_no_cartesian_or_global_window(spark, small):
    text = plan(lossy.lossy_counts(tables.event_stream(spark, small), Params("0.1", "0.01")))
    assert "CartesianProduct" not in text
    assert not re.search(r"Window \[[^\]]*\], \[(?:[a-z_]+#\d+ ASC[^\]]*)?\]\s*$", text)
    # counts, window and arg-min of an item share one exchange by item
    physical = text.split("== Physical Plan ==")[1]
    assert len(re.findall(r"Exchange hashpartitioning\(item#\d+L?, 4\)", physical)) == 1


def test_scans_are_pruned(spark, small):
    text = plan(tables.read_table(spark, small, "documents", "doc_id").filter(F.col("doc_id") > 5))
    assert "ReadSchema: struct<doc_id:bigint>" in text and "PushedFilters: [IsNotNull(doc_id), GreaterThan(doc_id,5)]" in text


def rows(names, data):
    out = []
    for r in data:
        out.append(tuple("NULL" if v is None else repr(round(v, 6)) if isinstance(v, float) else str(v) for _, v in sorted(zip(names, r, strict=True))))
    return sorted(out)


@pytest.mark.parametrize("name", ["lossy_user_events", "sticky_fair_tokens", "lossy_merged_shards", "itemsets_lossy_brand", "itemsets_apriori", "cube_bottom_up", "concise_counts", "entries_trace"])
def test_against_sql(spark, small, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{small}/{t}.parquet'")
    df = catalog.QUERIES[name](spark, small)
    got = con.execute(catalog.ORACLE_SQL[name])
    assert rows(df.columns, [tuple(r) for r in df.collect()]) == rows([c[0] for c in got.description], got.fetchall())
