"""Set-similarity join of word shingles, grouped by identical prefixes.

Sets are ordered by document frequency, so the part of a set that must share a
shingle with any partner (its prefix) holds its rarest shingles, and a passage
that many texts share stays out of the index unless a text is nearly nothing
else.  Sets of one size with the same prefix form one group; groups are joined
by prefix shingle under the length and position bounds, and members are
verified on their whole sets.

How families of near copies are tied together without comparing all their pairs
is told in ``candidate_links``.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .candidate_links import linked_components
from .shared import parts, shuffled, small_batches, written
from .shingle_frequency import CELLS, ordered_sets

WIDTH, NUM, DEN = 5, 80, 100
#: Bytes of text whose shingles meet in one hash range, about: a larger corpus has more ranges.
RANGE_BYTES = 16 << 20
_NO_ID = -(2**63)


def _overlap(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        na, nb = b.column("na").to_numpy(), b.column("nb").to_numpy()
        same = np.zeros(b.num_rows, dtype=np.int64)
        xs, ys = b.column("xa"), b.column("xb")
        for i in range(b.num_rows):
            x, y = np.frombuffer(xs[i].as_py(), dtype=np.uint64), np.frombuffer(ys[i].as_py(), dtype=np.uint64)
            if len(x) > len(y):
                x, y = y, x
            same[i] = np.count_nonzero(y[np.minimum(np.searchsorted(y, x), len(y) - 1)] == x)
        yield pa.RecordBatch.from_arrays([b.column("a"), b.column("b"), pa.array(same), pa.array(na + nb - same)], ["a", "b", "shared", "united"])


def _verified(pairs: DataFrame, sets: DataFrame, num: int, den: int) -> DataFrame:
    """Pairs (a, b) of set ids whose whole sets are similar enough."""
    side = lambda k: sets.select(F.col("rep").alias(k), F.col("n").alias("n" + k), F.col("body").alias("x" + k))
    both = pairs.join(shuffled(side("a")), "a").join(shuffled(side("b")), "b").select("a", "b", "na", "nb", "xa", "xb")
    counted = both.mapInArrow(_overlap, "a long, b long, shared long, united long")
    return counted.filter(F.col("shared") * den >= F.col("united") * num).select("a", "b")


def _bounds(num: int, den: int) -> str:
    """Length and position bounds of two prefix entries x and y."""
    return (
        f"{den} * least(x.n, y.n) >= {num} * greatest(x.n, y.n) and "
        f"(1 + least(x.n - x.at - 1, y.n - y.at - 1)) * {num + den} >= {num} * (x.n + y.n)"
    )


def _plausible(num: int, den: int) -> str:
    """Bound on what two sets x and y share: shingles that others have too, less those whose bits the other set lacks."""
    lacks = lambda p, q: " + ".join(f"bit_count({p}.bits[{i}] & ~{q}.bits[{i}])" for i in range(CELLS))
    return f"least(x.n - x.alone - ({lacks('x', 'y')}), y.n - y.alone - ({lacks('y', 'x')})) * {num + den} >= {num} * (x.n + y.n)"


def similar_components(docs: DataFrame, width: int = WIDTH, num: int = NUM, den: int = DEN) -> DataFrame:
    """Per row of ``docs`` (``doc_id`` long, ``text``; further columns are ignored): ``doc_id, n_shingles, component_id``.

    Words are runs of non-space characters, A-Z lower-cased; the set of a text
    holds its distinct ``width``-word shingles, or its whole word sequence where
    it has fewer words. Sets link when shared/united >= num/den; the component
    is the smallest id reachable. A text that is null or has no words has no
    shingles and no links. Rows that repeat an id are documents of their own;
    equal sets form a class, and classes with the same smallest id count as one.
    An empty table gives an empty result. A null id is the smallest.
    """
    spark = docs.sparkSession
    small_batches(spark)
    light = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(_NO_ID)).alias("doc_id"), F.col("text").cast("string").alias("text"))
    size = light.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]
    ranges = max(2 * parts(spark), -(-int(size) // RANGE_BYTES))
    rows = written(ordered_sets(light, width, num, den, ranges), "shingle-sets")
    sets = written(
        rows.filter("prefix is not null").groupBy("sig").agg(F.min("doc_id").alias("rep"), *(F.first(c).alias(c) for c in ("n", "prefix", "alone", "bits", "body"))).drop("sig"),
        "sets",
    )
    # groups of one size and prefix; gid is the member that stands for it
    named = sets.select("rep", "n", "alone", "prefix", "bits", F.xxhash64("n", "prefix").alias("h"))
    heads = written(named.groupBy("h", "n", "prefix").agg(F.min("rep").alias("gid"), F.first("alone").alias("alone")), "heads")
    members = written(named.join(shuffled(heads.select("h", "n", "prefix", "gid")), ["h", "n", "prefix"]).select("rep", "gid", F.col("gid").alias("head"), "n", "alone", "bits"), "members")
    entries = written(heads.select("gid", "n", F.posexplode("prefix").alias("pos", "token"), "alone").select("gid", "n", "token", (F.col("alone") + F.col("pos")).alias("at")), "entries")

    final = linked_components(entries, heads.select("gid", F.col("prefix").alias("tokens")), members, lambda pairs: _verified(pairs, sets, num, den), F.expr(_bounds(num, den)), _plausible(num, den))

    classes = rows.filter("n > 0").groupBy("sig").agg(F.min("doc_id").alias("rep"))
    classes = classes.join(shuffled(final), classes["rep"] == final["node"], "left").select("sig", F.coalesce("component", "rep").alias("comp"))
    out = rows.select("doc_id", "n", F.when(F.col("n") > 0, F.col("sig")).alias("sig")).join(shuffled(classes), "sig", "left")
    shown = lambda c: F.when(c != F.lit(_NO_ID), c)
    return out.select(shown(F.col("doc_id")).alias("doc_id"), F.col("n").cast("long").alias("n_shingles"), shown(F.coalesce("comp", "doc_id")).alias("component_id"))
