"""Preference records from pairs of conversations, in DataFrame functions only.

The longest common run of turns at the beginning of the chosen and the rejected
conversation is rendered once, as the prompt; what follows on either side is
rendered as its completion, with the character ranges of assistant text that
take part in the loss.  One record is one training example, so a conversation
is gathered in one row, as large as the example itself.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

TRAINED_ROLE = "assistant"


def conversations(turns: DataFrame) -> DataFrame:
    """``conv_id, turns`` (array of role and text, in order of turn, role and text) of a table ``conv_id, turn, role, text``.

    Null roles and texts count as empty, null turns come first; rows without a
    conversation id belong to no conversation and are left out. Repeated rows
    are turns of their own.
    """
    light = turns.filter("conv_id is not null").select(
        "conv_id", F.struct("turn", F.coalesce(F.col("role").cast("string"), F.lit("")).alias("role"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")).alias("t")
    )
    gathered = light.groupBy("conv_id").agg(F.array_sort(F.collect_list("t")).alias("t"))
    return gathered.select("conv_id", F.transform("t", lambda x: F.struct(x["role"].alias("role"), x["text"].alias("text"))).alias("turns"))


def neighbour_pairs(convs: DataFrame) -> DataFrame:
    """Conversations 2k (chosen) and 2k+1 (rejected), where both exist."""
    pair = F.floor(F.col("conv_id") / 2)
    even = F.pmod(F.col("conv_id"), F.lit(2)) == 0
    both = convs.groupBy(pair.cast("long").alias("pair")).agg(F.max(F.when(even, F.struct("turns"))).alias("c"), F.max(F.when(~even, F.struct("turns"))).alias("r"))
    return both.filter("c is not null and r is not null").select(F.lit("neighbour").alias("kind"), F.col("pair").alias("pair_id"), F.col("c.turns").alias("chosen"), F.col("r.turns").alias("rejected"))


def stale_reply_pairs(convs: DataFrame) -> DataFrame:
    """A conversation as it is (chosen), and with its last assistant turn replaced by its first one (rejected)."""
    is_reply = lambda t: t["role"] == TRAINED_ROLE
    replies = F.filter("turns", is_reply)
    places = F.filter(F.transform("turns", lambda t, i: F.when(t["role"] == TRAINED_ROLE, i)), lambda i: i.isNotNull())
    last = F.element_at(places, -1)
    wanted = convs.filter(F.size(replies) >= 2)
    swapped = F.transform("turns", lambda t, i: F.when(i == last, F.element_at(replies, 1)).otherwise(t))
    return wanted.select(F.lit("stale").alias("kind"), F.col("conv_id").alias("pair_id"), F.col("turns").alias("chosen"), swapped.alias("rejected"))


def _header(t: Column) -> Column:
    return F.concat(F.lit("<|"), t["role"], F.lit("|>\n"))


def _rendered(turns: Column) -> Column:
    return F.array_join(F.transform(turns, lambda t: F.concat(_header(t), t["text"], F.lit("\n"))), "")


def _trained(turns: Column) -> Column:
    """Character ranges ``first:stop`` of assistant texts in the rendered turns, comma-joined."""
    start = F.struct(F.lit(0).cast("long").alias("at"), F.array().cast("array<string>").alias("out"))

    def step(acc: Column, t: Column) -> Column:
        first = acc["at"] + F.length(_header(t))
        stop = first + F.length(t["text"])
        out = F.when(t["role"] == TRAINED_ROLE, F.concat(acc["out"], F.array(F.concat(first.cast("string"), F.lit(":"), stop.cast("string"))))).otherwise(acc["out"])
        return F.struct((stop + 1).alias("at"), out.alias("out"))

    return F.array_join(F.aggregate(turns, start, step, lambda acc: acc["out"]), ",")


def preference_records(pairs: DataFrame) -> DataFrame:
    """``kind, pair_id, n_common, prompt, chosen, chosen_mask, rejected, rejected_mask`` of pairs (``kind, pair_id, chosen, rejected``).

    Turns are equal when role and text are. Where one conversation is the
    beginning of the other, its completion is empty. An empty table gives an
    empty result.
    """
    differ = F.transform(F.arrays_zip(F.col("chosen").alias("c"), F.col("rejected").alias("r")), lambda z: ~z["c"].eqNullSafe(z["r"]))
    where = F.array_position(differ, True)
    common = F.when(where > 0, where - 1).otherwise(F.size("chosen")).cast("int")
    at = pairs.withColumn("n_common", common)
    rest = lambda c: F.slice(c, F.col("n_common") + 1, F.greatest(F.size(c) - F.col("n_common"), F.lit(0)))
    return at.select(
        "kind", "pair_id", F.col("n_common").cast("long").alias("n_common"), _rendered(F.slice("chosen", 1, F.col("n_common"))).alias("prompt"),
        _rendered(rest("chosen")).alias("chosen"), _trained(rest("chosen")).alias("chosen_mask"),
        _rendered(rest("rejected")).alias("rejected"), _trained(rest("rejected")).alias("rejected_mask"),
    )


def preference_report(turns: DataFrame) -> DataFrame:
    """Records of both kinds of pairs of a conversation table."""
    convs = conversations(turns)
    return preference_records(neighbour_pairs(convs).unionByName(stale_reply_pairs(convs)))
