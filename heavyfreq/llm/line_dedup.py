"""Near-duplicate lines within an edit distance, in DataFrame functions only.

A line is cut into one segment more than the edit threshold, so that any line
within the threshold contains at least one of its segments unchanged, near its
old place.  Segments are indexed by (number, line length, content hash); each
line probes the lengths up to the threshold below its own, at the few places
that some alignment leaves possible.  Lines that share a key are verified by a
bit-parallel edit distance on a band as wide as the threshold allows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .candidate_links import linked_components
from .shared import parts, shuffled, written

THRESHOLD = 2
#: Shorter lines are duplicates of equal lines only; blank ones never are.
LEAST_CHARS = 20
#: Lines whose texts are fetched by sending their ids to all tasks (8 bytes each); more of them are fetched by a shuffle.
SENT_IDS = 2_000_000
#: Parts of a line that the check before the distance looks for, and those that it looks for first: a third of a line holds one of them at most.
BLOCKS = 8
FIRST_BLOCKS = (0, 2, 5, 7)
_NO_ID = -(2**63)


def segment_keys(lines: DataFrame, k: int) -> DataFrame:
    """``gid, n, token, indexed`` of every line: its index keys (1) and probe keys (0).

    The places of all segments and probes are rows of a constant table that each
    line is joined to on the spot, so that one short piece of code makes all keys.
    Of a line of ``size`` characters the last ``size % (k+1)`` segments are one longer.
    A probe of the line's own length that is not moved is its index key. Of two lines of one length
    within two edits either agree in an unmoved segment, or lie a deletion before and an insertion
    behind the middle segment: one of them then finds the other's a place to its right, so no line looks to its left.
    """
    specs = [(i, 0, 0, 1) for i in range(k + 1)]
    for shorter in range(k + 1):
        for i in range(k + 1):
            moves = range(max(-i, shorter - (k - i)), min(i, shorter + (k - i)) + 1)
            specs += [(i, shorter, move, 0) for move in moves if shorter or move > 0 or (move < 0 and k > 2)]
    table = F.array(*[F.struct(*[F.lit(v).alias(c) for v, c in zip(x, ("i", "shorter", "move", "indexed"), strict=True)]) for x in specs])
    # bytes are cut faster than characters, and are the same in lines of ASCII only
    bare = F.when(F.octet_length("line") == F.col("n"), F.col("line").cast("binary"))
    known = lines.select(F.xxhash64("line").alias("gid"), "n", "line", bare.alias("bare"))
    placed = known.select("gid", "n", "line", "bare", F.inline(table)).withColumn("size", F.expr("n - shorter"))
    cut = placed.withColumns({"base": F.expr(f"cast(size div {k + 1} as int)"), "plain": F.expr(f"{k + 1} - size % {k + 1}")})
    start, count = "i * base + greatest(0, i - plain) + move + 1", "base + if(i >= plain, 1, 0)"
    return cut.select(F.expr(f"if(bare is null, xxhash64(i, size, substring(line, {start}, {count})), xxhash64(i, size, substring(bare, {start}, {count})))").alias("token"), "gid", "n", "indexed")


def banded_distance(a: Column, b: Column, k: int) -> Column:
    """Edit distance of two strings whose lengths are at least k and differ by k at most; some value above k if it is larger.

    Column vectors of 2k+1 bits hold the differences between neighbouring rows
    of the band; the value along the band's lower edge is followed to the last
    row of ``a``, then along that row.
    """
    top, full = 2 * k, (1 << (2 * k + 1)) - 1
    pattern, text = F.split(a, ""), F.split(b, "")
    start = F.struct(pattern.alias("p"), F.size(pattern).alias("m"))

    def run(env: Column) -> Column:
        p, m = env["p"], env["m"]
        seen = F.transform(text, lambda c, j: sum((F.when(F.get(p, j + (x - k)) == c, F.lit(1 << x)).otherwise(0) for x in range(1, top + 1)), F.when(F.get(p, j - k) == c, F.lit(1)).otherwise(0)))

        def step(s: Column, x: Column) -> Column:
            vp, vn, j = s["vp"], s["vn"], s["j"]
            d0 = ((x.bitwiseAND(vp) + vp).bitwiseXOR(vp)).bitwiseOR(x).bitwiseOR(vn).bitwiseAND(F.lit(full))
            hp = vn.bitwiseOR(F.lit(full) - d0.bitwiseOR(vp))
            hn = d0.bitwiseAND(vp)
            low = F.shiftright(d0, 1)
            bit = m - j + k  # of the last row, once the band reaches it
            on = lambda v, at: F.expr("1") if at is None else F.call_function("getbit", v, at)
            down = F.lit(1) - on(d0, F.lit(top)).cast("int")
            across = on(hp, bit).cast("int") - on(hn, bit).cast("int")
            return F.struct(
                hn.bitwiseOR(F.lit(full) - low.bitwiseOR(hp)).alias("vp"), low.bitwiseAND(hp).alias("vn"),
                (j + 1).alias("j"), (s["d"] + F.when(j <= m - k, down).otherwise(across)).alias("d"),
            )

        zero = F.struct(F.lit(full - ((1 << k) - 1)).alias("vp"), F.lit(0).alias("vn"), F.lit(1).alias("j"), F.lit(k).alias("d"))
        return F.aggregate(seen, zero, step, lambda s: s["d"])

    return F.element_at(F.transform(F.array(start), run), 1)


def plausible(k: int) -> str:
    """Holds for any two lines x and y within ``k`` edits: lengths differ by k at most, and of eight blocks of x all but
    k stand in y, moved by k places at most. (An edit spoils one block; the others move by the edits before them.)"""
    start, stop = f"cast(x.n * j div {BLOCKS} as int)", f"cast(x.n * (j + 1) div {BLOCKS} as int)"
    window = f"substring(y.line, greatest({start} - {k}, 0) + 1, {stop} + {k} - greatest({start} - {k}, 0))"
    held = lambda blocks: f"size(filter(array({', '.join(map(str, blocks))}), j -> instr({window}, substring(x.line, {start} + 1, {stop} - {start})) > 0)) >= {len(blocks) - k}"
    # most lines that share a segment only fail at the first half
    return f"abs(x.n - y.n) <= {k} and {held(FIRST_BLOCKS)} and {held(range(BLOCKS))}"


def _let(value: Column, then) -> Column:
    """``then(value)`` with the value computed once, however often it is used."""
    return F.element_at(F.transform(F.array(value), then), 1)


def _without_shared_ends(a: Column, b: Column, then) -> Column:
    """``then`` of two strings without what they share at both ends, in steps of 16 characters; 16 shared ones stay at
    either end. Shared ends do not take part in an edit distance."""
    step = 16
    both = F.struct(a.alias("a"), b.alias("b"), F.least(F.length(a), F.length(b)).alias("n"))

    def shared(s: Column, at) -> Column:
        """Steps until the strings first differ."""
        steps = F.when(s["n"] >= step, F.sequence(F.lit(0), (s["n"] / step).cast("int") - 1)).otherwise(F.array().cast("array<int>"))
        differ = F.array_position(F.transform(steps, lambda j: F.substring(s["a"], at(j), F.lit(step)) == F.substring(s["b"], at(j), F.lit(step))), False)
        return _let(differ, lambda p: F.when(p == 0, (s["n"] / step).cast("int")).otherwise(p.cast("int") - 1))

    def cut(s: Column) -> Column:
        left = F.greatest(F.lit(0), shared(s, lambda j: j * step + 1) * step - step)
        right = shared(s, lambda j: (j + 1) * -step) * step - step
        ends = F.struct(left.alias("l"), right.alias("r"))

        def inner(e: Column) -> Column:
            gone = e["l"] + F.greatest(F.lit(0), F.least(e["r"], s["n"] - e["l"] - step))
            middle = lambda x: F.substring(x, e["l"] + 1, F.length(x) - gone)
            return then(middle(s["a"]), middle(s["b"]))

        return _let(ends, inner)

    return _let(both, cut)


def within(a: str, b: str, k: int) -> Column:
    """Whether two string columns lie within ``k`` edits."""
    near = F.abs(F.length(a) - F.length(b)) <= k
    return F.when(near, _without_shared_ends(F.col(a), F.col(b), lambda x, y: banded_distance(x, y, k)) <= k).otherwise(False)


def lines_of(docs: DataFrame, least: int = LEAST_CHARS) -> DataFrame:
    """``doc_id, line_no`` (from 0), ``line``, ``n`` (characters) of the lines of ``least`` characters or more that are not blank."""
    light = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(_NO_ID)).alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    lines = light.select("doc_id", F.posexplode(F.split("text", "\n")).alias("line_no", "line"))
    return lines.withColumn("n", F.length("line")).filter((F.col("n") >= least) & (F.trim("line", F.lit(" \t\r")) != ""))


def line_classes(lines: DataFrame, k: int = THRESHOLD) -> DataFrame:
    """``node, component`` (MD5 of lines, as bytes) of all lines with another line within ``k`` edits."""
    # the lowest bit of the line's id says whether the key is indexed; rows of two numbers keep the shuffle small
    keyed = segment_keys(lines, k).select("token", F.expr("(gid & -2L) | indexed").alias("g")).repartition("token")
    live = keyed.groupBy("token").agg(F.min(F.expr("g & -2L")).alias("lo"), F.max(F.expr("g & -2L")).alias("hi"), F.max(F.expr("g & 1L")).alias("i")).filter("lo <> hi and i = 1").select("token")
    entries = written(keyed.join(live.hint("shuffle_hash"), "token").select("token", F.expr("g & -2L").alias("gid")).distinct(), "line-keys")
    wanted = entries.select("gid").distinct()
    if wanted.limit(SENT_IDS + 1).count() <= SENT_IDS:
        wanted = F.broadcast(wanted)
    texts = lines.select(F.expr("xxhash64(line) & -2L").alias("gid"), "line", "n").join(wanted, "gid", "left_semi").distinct()
    texts = written(texts.select(F.unhex(F.md5("line")).alias("rep"), "gid", "line", "n"), "line-texts")
    # a group is one line, unless hashes of two lines meet
    members = texts.join(shuffled(texts.groupBy("gid").agg(F.min("rep").alias("head"))), "gid")

    def verify(pairs: DataFrame) -> DataFrame:
        side = lambda c: texts.select(F.col("rep").alias(c), F.col("line").alias("l" + c))
        both = pairs.join(shuffled(side("a")), "a").join(shuffled(side("b")), "b")
        return both.filter(within("la", "lb", k)).select("a", "b")

    # candidates of large families are verified where they meet
    match = F.expr(plausible(k)) & within("x.line", "y.line", k)
    tokens = entries.groupBy("gid").agg(F.array_sort(F.collect_set("token")).alias("tokens"))  # a fixed number of keys a line
    return linked_components(entries.join(shuffled(texts.select("gid", "line", "n")), "gid"), tokens, members, verify, match, plausible(k))


def duplicate_lines(docs: DataFrame, k: int = THRESHOLD, least: int = LEAST_CHARS) -> DataFrame:
    """``doc_id, line_no`` of every line whose class has an earlier line (by doc_id, line_no).

    Lines are cut at line feeds. Two lines of ``least`` characters or more are
    near duplicates within ``k`` edits of single characters, and classes are
    the connected components of that relation; shorter lines are in one class
    when they are equal. Blank lines (of spaces, tabs and carriage returns only)
    are never dropped. A null text has one empty line. Rows that repeat an id
    share its lines; of one place in equal rows none is a duplicate of the other.
    Lines and texts of any length count whole; an empty table gives an empty
    result; further columns are ignored.
    """
    classes = line_classes(lines_of(docs, least), k)
    # place as one number, so that the minimum is a hash aggregate
    place = F.expr("cast(doc_id as decimal(20, 0)) * cast(4294967296 as decimal(10, 0)) + line_no")
    at = lines_of(docs, 1).select("doc_id", "line_no", F.unhex(F.md5("line")).alias("id"), place.alias("place"))
    # copies of a line are added up before they meet, so that a line of a third of all rows is one row a task
    each = at.groupBy("id").agg(F.min("place").alias("lo"), F.count("*").alias("m"))
    each = each.join(shuffled(classes), each["id"] == classes["node"], "left").select("id", "lo", "m", F.coalesce("component", "id").alias("class"))
    first = each.groupBy("class").agg(F.min("lo").alias("first"), F.sum("m").alias("all")).filter("all > 1").select("class", "first")
    again = written(each.join(shuffled(first), "class").select("id", "m", "first"), "line-classes")
    # rows of the most frequent lines are dealt over several tasks; as many lines as this are in the list at most
    spark = docs.sparkSession
    share = 4 * parts(spark)
    total = again.agg(F.coalesce(F.sum("m"), F.lit(0)).alias("t")).first()[0]
    hot = again.filter(F.col("m") * share > total).select("id")
    dealt = F.when(F.col("hot").isNotNull(), F.expr(f"cast(pmod(xxhash64(place), {share}) as int)")).otherwise(0)
    mark = F.broadcast(hot.select(F.col("id").alias("hot")))
    rows = at.join(mark, F.col("id") == F.col("hot"), "left").select("doc_id", "line_no", "id", "place", dealt.alias("deal"))
    each_deal = F.when(F.col("hot").isNotNull(), F.sequence(F.lit(0), F.lit(share - 1))).otherwise(F.array(F.lit(0)))
    firsts = again.join(mark, F.col("id") == F.col("hot"), "left").select("id", "first", F.explode(each_deal).alias("deal"))
    return rows.join(shuffled(firsts), ["id", "deal"]).filter("place > first").select("doc_id", "line_no")


def line_report(docs: DataFrame, k: int = THRESHOLD) -> DataFrame:
    """One row per document id: ``doc_id, n_lines, n_dropped, dropped`` (numbers of the dropped lines, comma-joined)."""
    light = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(_NO_ID)).alias("doc_id"), F.size(F.split(F.coalesce(F.col("text").cast("string"), F.lit("")), "\n")).cast("long").alias("n"))
    counted = light.groupBy("doc_id").agg(F.sum("n").alias("n_lines"))
    gone = duplicate_lines(docs, k).groupBy("doc_id").agg(F.array_sort(F.collect_set("line_no")).alias("gone"))
    out = counted.join(shuffled(gone), "doc_id", "left").withColumn("gone", F.coalesce("gone", F.array().cast("array<int>")))
    return out.select(
        F.when(F.col("doc_id") != F.lit(_NO_ID), F.col("doc_id")).alias("doc_id"), "n_lines", F.size("gone").cast("long").alias("n_dropped"), F.array_join(F.transform("gone", lambda x: x.cast("string")), ",").alias("dropped")
    )


def without_duplicate_lines(docs: DataFrame, k: int = THRESHOLD) -> DataFrame:
    """``docs`` with the dropped lines taken out of ``text``."""
    gone = duplicate_lines(docs, k).groupBy("doc_id").agg(F.collect_set("line_no").alias("_gone")).withColumnRenamed("doc_id", "_id")
    both = docs.join(gone, F.coalesce(F.col("doc_id").cast("long"), F.lit(_NO_ID)) == F.col("_id"), "left")
    kept = F.array_join(F.filter(F.split("text", "\n"), lambda x, i: ~F.array_contains("_gone", i)), "\n")
    return both.withColumn("text", F.when(F.col("_gone").isNull(), F.col("text")).otherwise(kept)).select(*[f"`{c}`" for c in docs.columns])
