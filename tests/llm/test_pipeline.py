from pyspark.sql import functions as F

import corpus_pipeline
from heavyfreq.llm.shared import table

from . import helpers as h


def test_stages_filter_as_told(spark, small):
    docs = table(spark, small, "documents")
    ids = {r["doc_id"]: r["text"] for r in docs.collect()}
    leaks = {x["item_id"]: x["text"] for x in table(spark, small, "benchmark").collect()}
    out = corpus_pipeline.run(spark, small)
    kept = {r["doc_id"]: r for r in out.collect()}
    assert 0 < len(kept) <= len(ids)
    assert len({h.lower(ids[i]) for i in kept}) == len(kept)
    # of the near copies that exact copies leave, one of each component stays
    order = sorted(ids)
    last = {h.lower(ids[i]): i for i in order}
    left = sorted(last.values())
    groups = {left[i]: left[c] for i, _, c in h.components([ids[i] for i in left])}
    wins = {tuple(w[i : i + 10]) for t in leaks.values() for w in [h.plain(t)] for i in range(max(1, len(w) - 9))}
    dirty = {i for i in left if any(tuple(w[k : k + 10]) in wins for w in [h.plain(ids[i])] for k in range(max(1, len(w) - 9)))}
    want = {i for i in left if groups[i] == i} - dirty
    assert set(kept) <= want and len(want - set(kept)) <= 2  # languages may reject a few


def test_stage_columns_and_empty_tables(spark, small):
    docs = table(spark, small, "documents")
    for _, stage in corpus_pipeline.STAGES[:-1]:
        assert stage(spark, docs.limit(0), small).columns == docs.columns


ROWS = [
    (1, "one two three four five six seven", "en"), (1, "one two three four five six seven", "en"), (2, "one two three four five six seven", None), (None, "one two three four five six seven", "en"),
    (7, "alpha beta gamma delta epsilon zeta eta theta", "en"), (7, "quite another text of some ten words for this test", "en"), (9, "quite another text of some ten words for this test", "en"),
    (3, None, "en"), (4, "", "en"), (5, "12 34", None), (6, "x" * 200_000, "en"),
]


def test_stages_take_odd_rows(spark, small):
    docs = spark.createDataFrame([(*r, "kept", 1) for r in ROWS], "doc_id long, text string, lang string, spans string, n_tokens int")
    stage = dict(corpus_pipeline.STAGES)
    out = {k: [(r["doc_id"], (r["text"] or "")[:3]) for r in f(spark, docs, small).collect()] for k, f in stage.items() if k != "bpe"}
    assert sorted(out["exact_dedup"], key=str) == sorted([(2, "one"), (7, "alp"), (9, "qui"), (4, ""), (5, "12 "), (6, "xxx")], key=str)
    assert sorted(out["jaccard_join"], key=str) == sorted([(None, "one"), (7, "alp"), (7, "qui"), (3, ""), (4, ""), (5, "12 "), (6, "xxx")], key=str)
    assert len(out["decontamination"]) == len(ROWS)
    assert sorted(out["language_id"], key=str) == sorted([(r[0], r[1][:3]) for r in ROWS if r[1] and any(c.isalpha() for c in r[1])], key=str)
    assert stage["language_id"](spark, docs.withColumn("lang", F.lit(None).cast("string")), small).count() == len(out["language_id"])
    coded = stage["bpe"](spark, docs, small)
    assert set(coded.columns) == {"doc_id", "lang", "spans", "n_tokens", "ids", "decoded"} and coded.count() == len(ROWS)


def test_near_copies_leave_no_side_of_a_join_on_the_driver(spark):
    docs = spark.createDataFrame([(i, " ".join(f"w{i // 3}x{k}" for k in range(40)) + f" end{i % 3}") for i in range(30)], "doc_id long, text string")
    bus, plans = spark.sparkContext._jsc.sc().listenerBus(), spark._jsparkSession.sharedState().statusStore()
    bus.waitUntilEmpty(30_000)
    last = plans.executionsList().apply(plans.executionsList().size() - 1).executionId() if plans.executionsCount() else -1
    assert sorted(r["doc_id"] for r in corpus_pipeline.near_dedup(spark, docs, "").collect()) == list(range(0, 30, 3))
    bus.waitUntilEmpty(30_000)
    found = plans.executionsList()
    ran = [x.physicalPlanDescription() for x in (found.apply(i) for i in range(found.size())) if x.executionId() > last]
    assert len(ran) > 10 and any("SortMergeJoin" in x for x in ran) and not any("BroadcastExchange" in x.split("== Initial Plan ==")[0] for x in ran)
