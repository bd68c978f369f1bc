"""Components of a similarity graph, from an index of candidate tokens.

Two sets (or lines, or whatever is compared) are candidates when their groups
share a token.  Comparing all candidates of a large family would be quadratic,
and pointless once they are known to be connected.  So each token's groups are
first compared with a few of them, and each group's members with one of them.
After that only pairs in different components are of interest, and each such
pair is looked at once, at the first token that both have.  No link between different components can be lost: any two
that share a token are in one component by verified links, or verified.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .components import components
from .shared import shuffled, written

#: Groups of each token that all its other groups are compared with at first.
STARS = 4


def linked_components(entries: DataFrame, tokens: DataFrame, members: DataFrame, verify: Callable[[DataFrame], DataFrame], match: Column, plausible: str) -> DataFrame:
    """``node, component`` of every member with a verified link.

    ``entries`` (``gid, token`` and what ``match`` needs) has a row for each
    token of each group, ``tokens`` (``gid, tokens``) an array of them in an
    order that is the same for all groups, ``members`` (``rep, gid, head`` and what
    ``plausible`` needs) what belongs to a group, ``head`` being its smallest member. ``verify`` keeps the true
    links of a table of pairs (``a, b``). ``match`` is a condition on
    entries x and y that holds, at the first token they have in common, for any
    two groups with a link, ``plausible`` one on members x and y that holds for
    any two members with a link and is cheaper than ``verify``.
    """
    picks = F.array_distinct(F.array(*[F.min_by("gid", F.xxhash64("gid", F.lit(j))) for j in range(STARS)]))
    centre = entries.groupBy("token").agg(picks.alias("b"), F.count("*").alias("m")).filter("m > 1").select("token", F.explode("b").alias("b"))
    stars = entries.join(shuffled(centre), "token").filter("gid <> b").select(F.greatest("gid", "b").alias("ga"), F.least("gid", "b").alias("gb")).distinct()
    x, y = members.filter("rep = head").alias("x"), members.filter("rep = head").alias("y")
    stars = stars.join(shuffled(x), F.expr("ga = x.gid")).join(shuffled(y), F.expr(f"gb = y.gid and {plausible}")).selectExpr("x.rep as a", "y.rep as b")
    own = members.filter("rep <> head").alias("x").join(shuffled(y), F.expr(f"x.gid = y.gid and {plausible}")).selectExpr("x.rep as a", "y.rep as b")
    stars = stars.union(own).select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).filter("a <> b").distinct()
    found = written(verify(stars), "star-links")
    tied = written(components(found), "tied")

    at = written(members.join(shuffled(tied), members["rep"] == tied["node"], "left").select(*[F.col(c) for c in members.columns], F.coalesce("component", "rep").alias("comp")), "placed")
    cells = at.groupBy("gid", "comp").agg(F.count("*").alias("size"))
    spread = written(entries.join(shuffled(cells.select("gid", "comp")), "gid"), "spread")
    main = spread.groupBy("token", "comp").count().groupBy("token").agg(F.max_by("comp", "count").alias("main"), F.count("*").alias("comps")).filter("comps > 1")
    mixed = spread.join(shuffled(main.select("token", "main")), "token")
    mixed = written(mixed.join(shuffled(tokens), "gid"), "mixed")
    # every pair of components at a token has a side outside the token's largest component: that side looks for partners
    once = "(y.comp = y.main or (x.gid, x.comp) < (y.gid, y.comp)) and element_at(array_intersect(x.tokens, y.tokens), 1) = x.token"
    crossed = mixed.filter("comp <> main").alias("x").join(shuffled(mixed.alias("y")), F.expr(f"x.token = y.token and x.comp <> y.comp and {once}") & match)
    crossed = crossed.selectExpr("x.gid as ga", "x.comp as ca", "y.gid as gb", "y.comp as cb")
    x, y = at.alias("x"), at.alias("y")
    inner = x.join(shuffled(y), F.expr(f"x.gid = y.gid and x.comp < y.comp and {plausible}")).selectExpr("x.rep as a", "y.rep as b")
    sides = crossed.join(shuffled(x), F.expr("ga = x.gid and ca = x.comp")).join(shuffled(y), F.expr(f"gb = y.gid and cb = y.comp and {plausible}"))
    pairs = sides.selectExpr("x.rep as a", "y.rep as b").union(inner).select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).filter("a <> b").distinct()
    late = written(verify(pairs), "cross-links")
    # what is tied already needs one link a member
    return components(tied.filter("node <> component").select(F.col("node").alias("a"), F.col("component").alias("b")).union(late))
