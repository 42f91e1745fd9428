"""Units of search: a block of root vertices with all that a group growing from them can need.

A group of density one half or more has diameter two at most, so what grows from a root lies among the
root and the later vertices within two steps of it. A graph of at most ``ROOTS`` vertices is one unit;
a larger one is dealt into blocks of roots, each with the induced subgraph of its roots'
surroundings, so that neither one row nor one task holds a large graph. Order is by label, then vid.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cohesion.operators.prepare import GraphDatabase

ROOTS = 512
UNIT = "graph_id long, part int, cells array<struct<label:string,vid:bigint,root:boolean>>, links array<struct<src:bigint,dst:bigint>>"


def _packed(vertices: DataFrame, links: DataFrame) -> DataFrame:
    cells = vertices.groupBy("graph_id", "part").agg(F.array_sort(F.collect_list(F.struct("label", "vid", "root"))).alias("cells"))
    ends = links.groupBy("graph_id", "part").agg(F.collect_list(F.struct("src", "dst")).alias("links"))
    none = F.array().cast("array<struct<src:bigint,dst:bigint>>")
    return cells.join(ends, ["graph_id", "part"], "left").select("graph_id", "part", "cells", F.coalesce("links", none).alias("links"))


def surroundings(roots: DataFrame, vertices: DataFrame, edges: DataFrame) -> DataFrame:
    """graph_id, part, vid, label, root: the roots (graph_id, part, vid, label) and the later vertices within two steps."""
    here = vertices.select("graph_id", F.col("vid").alias("to"), F.col("label").alias("to_label"))
    arcs = edges.select("graph_id", F.explode(F.array(F.struct(F.col("src").alias("vid"), F.col("dst").alias("to")), F.struct(F.col("dst").alias("vid"), F.col("src").alias("to")))).alias("a")).select("graph_id", "a.*").join(here, ["graph_id", "to"])

    def step(reached: DataFrame) -> DataFrame:
        out = reached.join(arcs, ["graph_id", "vid"]).filter(F.struct("to_label", "to") > F.col("least"))
        return out.groupBy("graph_id", "part", F.col("to").alias("vid"), F.col("to_label").alias("label")).agg(F.min("least").alias("least"))

    start = roots.withColumn("least", F.struct(F.col("label").alias("to_label"), F.col("vid").alias("to")))
    first = step(start)
    marks = [frame.select("graph_id", "part", "vid", "label", F.lit(root).alias("root")) for frame, root in ((start, True), (first, False), (step(first), False))]
    return marks[0].unionByName(marks[1]).unionByName(marks[2]).groupBy("graph_id", "part", "vid", "label").agg(F.max("root").alias("root"))


def root_units(db: GraphDatabase, two_steps: bool = True, roots: int = ROOTS) -> DataFrame:
    """Units of ``db``, whose edges may dangle; without ``two_steps`` a unit has its whole graph beside its roots.

    Edges are moved once, by their graph: the search leaves out what dangles, which spares joins with both ends.
    """
    sizes = db.vertices.groupBy("graph_id").agg(F.count("*").alias("n"))
    large = sizes.filter(F.col("n") > roots).select("graph_id", F.ceil(F.col("n") / roots).cast("int").alias("parts"))
    whole = lambda frame: frame.withColumn("part", F.lit(0))
    if (db.largest is not None and db.largest <= roots) or not large.limit(1).count():
        return _packed(whole(db.vertices).withColumn("root", F.lit(True)), whole(db.edges))
    rest = lambda frame: whole(frame.join(large, "graph_id", "left_anti"))
    dealt = db.vertices.join(large, "graph_id")
    own = F.pmod(F.xxhash64("vid"), F.col("parts")).cast("int")
    vertices, edges = db.vertices.join(large, "graph_id", "left_semi"), db.edges.join(large, "graph_id", "left_semi")
    if two_steps:
        around = surroundings(dealt.select("graph_id", own.alias("part"), "vid", "label"), vertices, edges)
    else:
        around = dealt.select("graph_id", "vid", "label", own.alias("own"), F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part")).select("graph_id", "part", "vid", "label", (F.col("own") == F.col("part")).alias("root"))
    end = around.select("graph_id", "part", "vid")
    links = edges.join(end.withColumnRenamed("vid", "src"), ["graph_id", "src"]).join(end.withColumnRenamed("vid", "dst"), ["graph_id", "part", "dst"])
    return _packed(rest(db.vertices).withColumn("root", F.lit(True)).unionByName(around), rest(db.edges).unionByName(links))
