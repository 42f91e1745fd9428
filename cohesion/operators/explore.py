"""What a user does with an answer: list, join and describe its patterns."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from cohesion.functions.density import pattern_text, tokens
from cohesion.operators.mine import Mined
from cohesion.operators.prepare import GraphDatabase


def embeddings(mined: Mined, patterns: DataFrame) -> DataFrame:
    """pattern, graph_id, vids (sorted): every dense set of the wanted ``patterns`` (column pattern)."""
    byte = lambda i: F.conv(F.hex(F.substring(F.col("members"), F.floor(i / 8).cast("int") + 1, F.lit(1))), 16, 10).cast("int")

    def has(i: Column) -> Column:
        return F.floor(byte(i) / F.pow(F.lit(2), i % 8)) % 2 == 1

    strict = mined.instances.filter("strict").join(patterns.select("pattern"), "pattern", "left_semi")
    rows = strict.join(mined.units.select("graph_id", "part", "cells"), ["graph_id", "part"])
    vids = F.transform(F.filter(F.col("cells"), lambda c, i: has(i)), lambda c: c["vid"])
    return rows.select("pattern", "graph_id", F.array_sort(vids).alias("vids"))


def embedded_edges(found: DataFrame, db: GraphDatabase) -> DataFrame:
    """pattern, graph_id, vids, src, dst: the edges inside each embedding."""
    ends = found.select("*", F.explode("vids").alias("src"))
    return ends.join(db.edges, ["graph_id", "src"]).filter(F.array_contains("vids", F.col("dst"))).select("pattern", "graph_id", "vids", "src", "dst")


def supporters(mined: Mined, patterns: DataFrame) -> DataFrame:
    """pattern, graph_id: the graphs that support each of ``patterns``."""
    return mined.instances.filter("strict").join(patterns.select("pattern"), "pattern", "left_semi").select("pattern", "graph_id").distinct()


def lattice_edges(lattice: DataFrame) -> DataFrame:
    """smaller, larger: pairs of patterns that differ by one label."""
    shorter = F.transform(F.sequence(F.lit(1), F.size("pattern")), lambda i: F.concat(F.slice("pattern", F.lit(1), i - 1), F.slice("pattern", i + 1, F.size("pattern"))))
    down = lattice.filter(F.size("pattern") > 1).select(F.col("pattern").alias("larger"), F.explode(F.array_distinct(shorter)).alias("smaller"))
    return down.join(lattice.select(F.col("pattern").alias("smaller")), "smaller", "left_semi").select("smaller", "larger")


def comovers(patterns: DataFrame) -> DataFrame:
    """label, other, patterns, support: labels that occur together in a pattern, and the highest support of one."""
    rows = patterns.select("pattern", "strict_support", F.posexplode("pattern").alias("i", "label"))
    pairs = rows.join(rows.select("pattern", F.col("i").alias("j"), F.col("label").alias("other")), "pattern").filter("i <> j")
    return pairs.select("pattern", "strict_support", "label", "other").distinct().groupBy("label", "other").agg(F.count("*").alias("patterns"), F.max("strict_support").alias("support"))


def feature_matrix(mined: Mined, patterns: DataFrame, graphs: DataFrame) -> DataFrame:
    """graph_id, digits: per graph a 0 or 1 for each pattern in canonical order, as input of a classifier or a clustering.

    The patterns of an answer are few; they become one literal array, so no graph meets a row per pattern.
    """
    names = [r.name for r in patterns.select(pattern_text("pattern").alias("name")).orderBy("name").collect()]
    held = supporters(mined, patterns).groupBy("graph_id").agg(F.collect_set(pattern_text("pattern")).alias("held"))
    rows = graphs.select("graph_id").distinct().join(held, "graph_id", "left")
    digit = lambda name: F.when(F.array_contains("held", name), "1").otherwise("0")
    return rows.select("graph_id", F.array_join(F.transform(F.array(*map(F.lit, names)).cast("array<string>"), digit), "").alias("digits"))


def annotated(patterns: DataFrame, known: DataFrame) -> DataFrame:
    """label, guess, votes: for labels without an annotation, the value that most annotated members of their patterns have.

    ``known`` is (label, value). A member counts once per pattern; of equal values the least is taken.
    """
    members = patterns.filter(F.size("pattern") > 1).select("pattern", F.explode(F.array_distinct("pattern")).alias("label"))
    marked = members.join(known, "label", "left")
    votes = marked.filter("value is null").select("pattern", "label").join(marked.filter("value is not null").select("pattern", "value"), "pattern").groupBy("label", "value").agg(F.count("*").alias("votes"))
    rank = F.row_number().over(Window.partitionBy("label").orderBy(F.desc("votes"), "value"))
    return votes.withColumn("rank", rank).filter("rank = 1").select("label", F.col("value").alias("guess"), "votes")


def member_series(found: DataFrame, series: DataFrame) -> DataFrame:
    """pattern, graph_id, vid, bucket, share: each member's series over its highest value."""
    members = found.select("pattern", "graph_id", F.explode("vids").alias("vid")).distinct()
    rows = members.join(series, ["graph_id", "vid"])
    return rows.withColumn("share", F.round(F.col("value") / F.max("value").over(Window.partitionBy("pattern", "graph_id", "vid")), 6)).select("pattern", "graph_id", "vid", "bucket", "share")


def multiplicities(patterns: DataFrame) -> DataFrame:
    """pattern, label, n: how often a label occurs in a pattern (a map, taken apart)."""
    counts = F.map_from_entries(F.transform(F.array_distinct("pattern"), lambda x: F.struct(x, F.size(F.filter("pattern", lambda y: y == x)).cast("long"))))
    return patterns.select("pattern", F.explode(counts).alias("label", "n"))


def top_per_size(patterns: DataFrame) -> DataFrame:
    """The most supported patterns of each size, all of equals."""
    rank = F.dense_rank().over(Window.partitionBy("size").orderBy(F.desc("strict_support")))
    return patterns.withColumn("rank", rank).filter("rank = 1").drop("rank")


def rough_supports(patterns: DataFrame, db: GraphDatabase) -> DataFrame:
    """pattern, rough_support by definition: graphs that have every label often enough, whatever their edges."""
    wanted = patterns.select("pattern", F.explode(tokens(F.col("pattern"))).alias("token"), F.size("pattern").alias("k"))
    order = Window.partitionBy("graph_id", "label").orderBy("vid")
    held = db.vertices.select("graph_id", F.concat_ws("#", "label", F.row_number().over(order).cast("string")).alias("token"))
    return wanted.join(held, "token").groupBy("pattern", "k", "graph_id").agg(F.count("*").alias("n")).filter("n = k").groupBy("pattern").agg(F.count("*").alias("rough_support"))
