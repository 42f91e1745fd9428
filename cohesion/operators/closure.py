"""Removing patterns that a larger one with equal or higher support subsumes.

Supports of dense patterns do not fall with size, so direct supersets are not enough. Inclusion of
multisets is inclusion of occurrence tokens; candidates meet on one token of the smaller pattern, the
rarest, so no pair is made that shares nothing.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from cohesion.functions.density import pattern_text, tokens
from cohesion.plans.lineage import stored


def _containments(smaller: DataFrame, larger: DataFrame, extra: str | Column = "true") -> DataFrame:
    """Pairs of a pattern of ``smaller`` and a proper super pattern of ``larger``."""
    small = smaller.select("pattern", F.col("strict_support").alias("sup"), tokens(F.col("pattern")).alias("tok"))
    large = larger.select(F.col("pattern").alias("super"), F.col("strict_support").alias("super_sup"), tokens(F.col("pattern")).alias("super_tok"))
    posted = large.select("super", "super_sup", "super_tok", F.explode("super_tok").alias("token"))
    common = posted.groupBy("token").agg(F.count("*").alias("n"))
    rarest = small.select("pattern", F.explode("tok").alias("token")).join(common, "token").groupBy("pattern").agg(F.min_by("token", F.struct("n", "token")).alias("token"))
    pairs = small.join(rarest, "pattern").join(posted, "token")
    return pairs.filter((F.size("super") > F.size("pattern")) & (F.size(F.array_except("tok", "super_tok")) == 0)).filter(extra).select("pattern", "sup", "super", "super_sup")


def closed_by_definition(patterns: DataFrame) -> DataFrame:
    """The closed ones of ``patterns``: none has a larger one with at least its support."""
    gone = _containments(patterns, patterns, "super_sup >= sup").select("pattern").distinct()
    return patterns.join(gone, "pattern", "left_anti")


def descendant_max(patterns: DataFrame) -> DataFrame:
    """pattern, below: the highest support among the patterns that extend it in canonical order."""
    prefixes = patterns.filter(F.size("pattern") > 1).select("strict_support", F.explode(F.transform(F.sequence(F.lit(1), F.size("pattern") - 1), lambda n: F.slice("pattern", 1, n))).alias("pattern"))
    return prefixes.groupBy("pattern").agg(F.max("strict_support").alias("below"))


def _highest_above(patterns: DataFrame, largest: int) -> DataFrame:
    """pattern, below: the highest support among the larger patterns of each that has one. Level by level, a pattern hands its own and what it was handed to those with one vertex less."""
    rows, out = patterns.select("pattern", "size", F.col("strict_support").alias("below")), []
    for size in range(largest, 1, -1):
        less = F.array(*(F.array(*(F.col("pattern")[i] for i in range(size) if i != left)) for left in range(size)))
        level = rows.filter(F.col("size") == size).drop("size")
        handed = (level.unionByName(out[-1]) if out else level).select("below", F.explode(less).alias("pattern"))
        out.append(stored(handed.groupBy("pattern").agg(F.max("below").alias("below"))))
    return reduce(DataFrame.unionByName, out)


def closed_in_order(patterns: DataFrame, largest: int | None = None) -> DataFrame:
    """The same in two steps: descendants first, then only patterns smaller in canonical order.

    Where no pattern has more than a few (``largest``) vertices, those of that many are closed and not moved, and the smaller ones
    are held against the highest support above them, so no pairs of patterns are made.
    """
    if largest is not None and largest > 1:
        whole, part = patterns.filter(F.col("size") == largest), patterns.filter(F.col("size") < largest)
        left = part.join(_highest_above(patterns, largest), "pattern", "left").filter("below is null or below < strict_support")
        return left.select(*patterns.columns).unionByName(whole)
    below = descendant_max(patterns)
    left = patterns.join(below, "pattern", "left").filter("below is null or below < strict_support").drop("below")
    gone = _containments(left, patterns, "super_sup >= sup and super < pattern").select("pattern").distinct()
    return left.join(gone, "pattern", "left_anti")


def closed_naive(patterns: DataFrame) -> DataFrame:
    """The same by inserting patterns one after another: each is held against all that stand.

    A pattern is refused if one before it subsumes it (super-detection) and removed if one after it does
    (sub-detection): two joins without a key, over pairs of patterns. The reference for small answers.
    """
    own = patterns.select("pattern", F.col("strict_support").alias("sup"), tokens(F.col("pattern")).alias("tok"))
    other = own.select(F.col("pattern").alias("super"), F.col("sup").alias("super_sup"), F.col("tok").alias("super_tok"))
    inside = (F.size("super") > F.size("pattern")) & (F.col("super_sup") >= F.col("sup")) & (F.size(F.array_except("tok", "super_tok")) == 0)
    refused = own.join(other, (F.col("super") < F.col("pattern")) & inside, "left_semi").select("pattern")
    removed = own.join(other, (F.col("super") > F.col("pattern")) & inside, "left_semi").select("pattern")
    return patterns.join(refused.union(removed), "pattern", "left_anti")


def closed_binned(patterns: DataFrame, bins: int = 4) -> DataFrame:
    """The same with supports put into ``bins`` groups of doubling width: only groups at or above a pattern's own are searched."""
    group = lambda sup: F.least(F.floor(F.log2(F.greatest(sup, F.lit(1)))), F.lit(bins - 1))
    above = (group(F.col("super_sup")) >= group(F.col("sup"))) & (F.col("super_sup") >= F.col("sup"))
    gone = _containments(patterns, patterns, above).select("pattern").distinct()
    return patterns.join(gone, "pattern", "left_anti")


#: The ways to close an answer, all equal.
CLOSURES = {"ordered": closed_in_order, "definition": closed_by_definition, "naive": closed_naive, "binned": closed_binned}


def support_vector(closed: DataFrame, min_sup: int = 1) -> DataFrame:
    """Closed patterns grouped by support (of ``min_sup`` and above), the largest first, then in canonical order."""
    item = F.struct((-F.size("pattern")).alias("size"), pattern_text("pattern").alias("pattern"))
    groups = closed.filter(F.col("strict_support") >= min_sup).groupBy("strict_support").agg(F.sort_array(F.collect_list(item)).alias("p"))
    return groups.select("strict_support", F.size("p").cast("long").alias("patterns"), F.array_join(F.col("p.pattern"), ",").alias("listing"))


def maximal(patterns: DataFrame) -> DataFrame:
    """Patterns without any larger one."""
    return patterns.join(_containments(patterns, patterns).select("pattern").distinct(), "pattern", "left_anti")


def support_inversions(patterns: DataFrame) -> DataFrame:
    """Pairs in which the larger pattern has the higher support: downward closure does not hold."""
    return _containments(patterns, patterns, "super_sup > sup")
