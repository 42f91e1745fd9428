"""Graph databases: normalising, reducing and indexing.

A database is a pair of tables, ``vertices`` (graph_id, vid, label) and ``edges`` (graph_id, src,
dst) with src < dst. Every index is a DataFrame built with one exchange on graph_id. Joins with label or pattern
lists carry no hint: the adaptive planner broadcasts a side by its measured size, or shuffles.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from cohesion.plans.lineage import stored


@dataclass(frozen=True)
class GraphDatabase:
    """``count`` is the number of graphs where it is known, graphs that have lost all their vertices included;
    ``largest`` is a known bound of the vertices of a graph; ``groups`` (graph_id, key, vid), where given, says that the
    edges are the pairs of a graph's vertices that share a key."""

    vertices: DataFrame
    edges: DataFrame
    count: int | None = None
    largest: int | None = None
    groups: DataFrame | None = None

    @property
    def graphs(self) -> int:
        """Number of graphs, those without edges included."""
        return self.count if self.count is not None else self.vertices.select("graph_id").distinct().count()

    def kept(self) -> GraphDatabase:
        """The same database, written to the shared folder once and read from there; of edges that groups make, the groups are."""
        vertices = stored(self.vertices)
        graphs, largest = vertices.groupBy("graph_id").agg(F.count("*").alias("n")).agg(F.count("*"), F.coalesce(F.max("n"), F.lit(0))).first()
        groups = None if self.groups is None else stored(self.groups)
        return GraphDatabase(vertices, stored(self.edges) if groups is None else self.edges, graphs if self.count is None else self.count, largest, groups)


def normalise(vertices: DataFrame, edges: DataFrame, closed: bool = False, once: bool = False) -> GraphDatabase:
    """Typed columns, no loops, no repeated, one-sided or dangling edges.

    Rows without an id are left out. A vertex without a label, or with two, is an error when the
    rows are read. ``closed`` promises that all ends of edges are vertices, which saves two joins,
    ``once`` that no edge is repeated, which saves an exchange of all edges.
    """
    v = vertices.select(F.col("graph_id").cast("long"), F.col("vid").cast("long"), F.col("label").cast("string")).filter("graph_id is not null and vid is not null")
    least, most = F.min("label"), F.max("label")
    one = F.when(least.isNull() | (F.count("label") < F.count("*")), F.raise_error(F.lit("a vertex has no label"))).when(least != most, F.raise_error(F.lit("a vertex has two labels"))).otherwise(least)
    v = v.groupBy("graph_id", "vid").agg(one.alias("label"))
    e = edges.select(F.col("graph_id").cast("long"), F.least("src", "dst").cast("long").alias("src"), F.greatest("src", "dst").cast("long").alias("dst")).filter("src < dst")
    e = e if once else e.distinct()
    if not closed:
        ends = v.select("graph_id", "vid")
        e = e.join(ends.withColumnRenamed("vid", "src"), ["graph_id", "src"], "left_semi").join(ends.withColumnRenamed("vid", "dst"), ["graph_id", "dst"], "left_semi").select("graph_id", "src", "dst")
    return GraphDatabase(v, e)


def label_support(db: GraphDatabase) -> DataFrame:
    """label, rough_support: the graphs in which each label occurs."""
    return db.vertices.select("label", "graph_id").distinct().groupBy("label").agg(F.count("*").alias("rough_support"))


def reduce_vertices(db: GraphDatabase, min_sup: int) -> GraphDatabase:
    """Without vertices of labels in fewer than ``min_sup`` graphs; edges may dangle, every graph still counts."""
    labels = label_support(db).filter(F.col("rough_support") >= min_sup).select("label")
    v = db.vertices.join(labels, "label", "left_semi").select("graph_id", "vid", "label")
    return GraphDatabase(v, db.edges, db.count, db.largest, db.groups)


def reduce_database(db: GraphDatabase, min_sup: int) -> GraphDatabase:
    """The same, without the edges of the vertices that are gone."""
    v = reduce_vertices(db, min_sup).vertices
    ends = v.select("graph_id", "vid")
    e = db.edges.join(ends.withColumnRenamed("vid", "src"), ["graph_id", "src"], "left_semi").join(ends.withColumnRenamed("vid", "dst"), ["graph_id", "dst"], "left_semi")
    return GraphDatabase(v, e.select("graph_id", "src", "dst"), db.count, db.largest)


def clique_edges(db: GraphDatabase, min_sup: int) -> GraphDatabase:
    """Without the edges whose pair of labels is linked in fewer than ``min_sup`` graphs: no clique of a frequent pattern has one.

    Strict supports at density one stay as they are; rough ones and counts of sets may fall.
    """
    ends = db.vertices.select("graph_id", F.col("vid").alias("src"), F.col("label").alias("a"))
    named = db.edges.join(ends, ["graph_id", "src"]).join(ends.select("graph_id", F.col("src").alias("dst"), F.col("a").alias("b")), ["graph_id", "dst"])
    named = named.select("graph_id", "src", "dst", F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
    often = named.select("graph_id", "a", "b").distinct().groupBy("a", "b").agg(F.count("*").alias("n")).filter(F.col("n") >= min_sup)
    return GraphDatabase(db.vertices, named.join(often, ["a", "b"], "left_semi").select("graph_id", "src", "dst"), db.count, db.largest)


def vertex_index(db: GraphDatabase) -> DataFrame:
    """graph_id, pos, vid, label: positions in order of label and vid."""
    order = Window.partitionBy("graph_id").orderBy("label", "vid")
    return db.vertices.select("graph_id", (F.row_number().over(order) - 1).alias("pos"), "vid", "label")


def adjacency(db: GraphDatabase, index: DataFrame | None = None) -> DataFrame:
    """graph_id, pos, neighbours (sorted positions), degree: every edge stands at both ends."""
    index = vertex_index(db) if index is None else index
    a = index.select("graph_id", F.col("vid").alias("src"), F.col("pos").alias("a"))
    b = index.select("graph_id", F.col("vid").alias("dst"), F.col("pos").alias("b"))
    pairs = db.edges.join(a, ["graph_id", "src"]).join(b, ["graph_id", "dst"]).select("graph_id", F.explode(F.array(F.struct(F.col("a").alias("pos"), F.col("b").alias("to")), F.struct(F.col("b").alias("pos"), F.col("a").alias("to")))).alias("e"))
    out = pairs.groupBy("graph_id", "e.pos").agg(F.array_sort(F.collect_list("e.to")).alias("neighbours"))
    return out.withColumn("degree", F.size("neighbours").cast("long"))


def label_index(db: GraphDatabase, index: DataFrame | None = None) -> DataFrame:
    """label, graph_id, start_pos, end_pos: a label's vertices are one closed range per graph."""
    return (vertex_index(db) if index is None else index).groupBy("label", "graph_id").agg(F.min("pos").alias("start_pos"), F.max("pos").alias("end_pos"))


def index_cells(db: GraphDatabase) -> DataFrame:
    """The space measure: 3 * support + 1 cells per label, two cells per edge."""
    labels = label_support(db).agg(F.coalesce(F.sum(F.col("rough_support") * 3 + 1), F.lit(0)).cast("long").alias("label_cells"))
    return labels.crossJoin(db.edges.agg((F.count("*") * 2).alias("adjacency_cells")))


def profile(db: GraphDatabase) -> DataFrame:
    """Graphs, vertices, distinct labels and edges of a database, as one row."""
    v = db.vertices.agg(F.count_distinct("graph_id").alias("graphs"), F.count("*").alias("vertices"), F.count_distinct("label").alias("labels"))
    return v.crossJoin(db.edges.agg(F.count("*").alias("edges")))
