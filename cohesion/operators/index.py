"""Stored indexes: built once at the lowest threshold of interest, read by every search at or above it.

An index is a folder of Parquet tables: ``vertices`` (positions by label), ``adjacency`` (every edge at
both ends), ``labels`` (per label and graph one closed range of positions, in buckets by the label's
hash, sorted by label) and ``about`` (threshold and number of graphs). A search on it never reads
the source again. Lookups go through one of the ``STORAGE`` tiers, which give equal answers.
"""

from __future__ import annotations

import time
from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from cohesion.operators.prepare import GraphDatabase, adjacency, index_cells, label_index, label_support, reduce_database, vertex_index

BUCKETS = 16
#: Where lookups read: the source anew for each, memory, adjacency on disk, both on disk, or disk by the label's bucket.
STORAGE = ("scan", "memory", "adjacency_disk", "all_disk", "label_lookup")


def _bucket(label: Column) -> Column:
    return F.pmod(F.xxhash64(label), F.lit(BUCKETS)).cast("int")


def build_index(db: GraphDatabase, min_sup: int, path: str) -> StoredIndex:
    """Writes the index of ``db``, reduced to the labels in ``min_sup`` graphs, to ``path``."""
    spark = db.vertices.sparkSession
    graphs = db.graphs
    reduced = reduce_database(db, min_sup)
    vertex_index(reduced).write.parquet(f"{path}/vertices")
    vertices = spark.read.parquet(f"{path}/vertices")
    numbered = GraphDatabase(vertices, reduced.edges, graphs)
    adjacency(numbered, vertices).sortWithinPartitions("graph_id", "pos").write.parquet(f"{path}/adjacency")
    label_index(numbered, vertices).withColumn("bucket", _bucket(F.col("label"))).repartition("bucket").sortWithinPartitions("bucket", "label", "graph_id").write.partitionBy("bucket").parquet(f"{path}/labels")
    spark.createDataFrame([(min_sup, graphs)], "min_sup long, graphs long").coalesce(1).write.parquet(f"{path}/about")
    return StoredIndex(spark, path, min_sup, graphs)


def open_index(spark: SparkSession, path: str, min_sup: int) -> StoredIndex:
    """The index at ``path`` for searches at ``min_sup``, which must not lie below the one it was built at."""
    about = spark.read.parquet(f"{path}/about").first()
    if min_sup < about.min_sup:
        raise ValueError(f"this index was built for min_sup {about.min_sup} or more, not {min_sup}")
    return StoredIndex(spark, path, min_sup, about.graphs)


@dataclass(frozen=True)
class StoredIndex:
    spark: SparkSession
    path: str
    min_sup: int
    graphs: int

    def table(self, name: str) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/{name}")

    @cached_property
    def frequent_labels(self) -> DataFrame:
        """label, rough_support: the length of a label's list of graphs, where it reaches ``min_sup``."""
        return self.table("labels").groupBy("label").agg(F.count("*").alias("rough_support")).filter(F.col("rough_support") >= self.min_sup)

    def database(self) -> GraphDatabase:
        """The reduced database, from the index alone; a vertex's id is its stored position."""
        kept = self.table("vertices").join(self.frequent_labels.select("label"), "label", "left_semi").select("graph_id", F.col("pos").cast("long").alias("vid"), "label")
        edges = self.table("adjacency").select("graph_id", F.col("pos").cast("long").alias("src"), F.explode("neighbours").alias("dst")).filter("src < dst")
        return GraphDatabase(kept, edges.select("graph_id", "src", F.col("dst").cast("long").alias("dst")), self.graphs)

    def hosts_of(self, label: str, storage: str = "label_lookup") -> DataFrame:
        """graph_id, start_pos, end_pos of the graphs that have ``label``."""
        if storage == "scan":
            rows = self.table("vertices").filter(F.col("label") == label).groupBy("graph_id").agg(F.min("pos").alias("start_pos"), F.max("pos").alias("end_pos"))
            return rows.select("graph_id", "start_pos", "end_pos")
        rows = self.table("labels").filter(F.col("label") == label)
        if storage == "label_lookup":  # prunes the folders of all other buckets
            rows = rows.filter(F.col("bucket") == self.spark.range(1).select(_bucket(F.lit(label))).first()[0])
        elif storage in ("memory", "adjacency_disk"):
            rows = self._held["labels"].filter(F.col("label") == label)
        elif storage != "all_disk":
            raise ValueError(f"storage must be one of {STORAGE}")
        return rows.select("graph_id", "start_pos", "end_pos")

    def neighbours_of(self, graph_id: int, pos: int, storage: str = "all_disk") -> DataFrame:
        """neighbours of one position: one adjacency list, found by the row groups' bounds on disk."""
        held = self._held["adjacency"] if storage == "memory" else self.table("adjacency")
        return held.filter((F.col("graph_id") == graph_id) & (F.col("pos") == pos)).select("neighbours")

    @cached_property
    def _held(self) -> dict[str, DataFrame]:
        # Under a plan of their own, so that lookups on disk are not answered from memory.
        return {name: self.table(name).withColumn("held", F.lit(True)).persist() for name in ("labels", "adjacency")}

    def size(self) -> int:
        """Bytes on disk."""
        place = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(self.path)
        return place.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(place).getLength()


def measure_index(db: GraphDatabase, min_sup: int, path: str) -> dict[str, float]:
    """Seconds to build an index, its bytes, and the cells that the space formula counts."""
    began = time.perf_counter()
    index = build_index(db, min_sup, path)
    seconds = time.perf_counter() - began
    cells = index_cells(reduce_database(db, min_sup)).first()
    return {"seconds": seconds, "bytes": index.size(), "label_cells": cells.label_cells, "adjacency_cells": cells.adjacency_cells}


def edge_label_index(db: GraphDatabase) -> DataFrame:
    """label_a, label_b, graphs: the contrast that indexes edges by their ends' labels."""
    end = lambda name, vid: db.vertices.select("graph_id", F.col("vid").alias(vid), F.col("label").alias(name))
    pairs = db.edges.join(end("a", "src"), ["graph_id", "src"]).join(end("b", "dst"), ["graph_id", "dst"])
    return pairs.select("graph_id", F.least("a", "b").alias("label_a"), F.greatest("a", "b").alias("label_b")).distinct().groupBy("label_a", "label_b").agg(F.count("*").alias("graphs"))


def label_ranges(db: GraphDatabase) -> DataFrame:
    """Every vertex with the range of its label in its graph: a range join on the graph's own rows."""
    rows, ranges = vertex_index(db), label_index(db).withColumnRenamed("label", "range_label")
    return rows.join(ranges, (rows.graph_id == ranges.graph_id) & (rows.pos >= ranges.start_pos) & (rows.pos <= ranges.end_pos)).select(rows.graph_id, "pos", "label", "range_label")


def supports_from(index: StoredIndex) -> DataFrame:
    """The label supports that an index gives without reading the source."""
    return label_support(index.database())
