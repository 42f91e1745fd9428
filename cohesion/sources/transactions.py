"""Graph databases as text: one record per graph, ``t # id``, then ``v vid label`` and ``e src dst`` lines.

Labels are percent-encoded, so any label fits on a line. A record is one row of text, split by Spark at the
``t #`` marks, so a file of any size is read by many tasks; nothing needs a user function.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cohesion.operators.prepare import GraphDatabase

_MARK = "t # "


def records(db: GraphDatabase) -> DataFrame:
    """One row (value) per graph."""
    vertices = db.vertices.groupBy("graph_id").agg(F.array_sort(F.collect_list(F.struct("vid", F.url_encode("label").alias("label")))).alias("v"))
    edges = db.edges.groupBy("graph_id").agg(F.array_sort(F.collect_list(F.struct("src", "dst"))).alias("e"))
    rows = vertices.join(edges, "graph_id", "left")
    lines = F.concat(
        F.array(F.concat(F.lit(_MARK), F.col("graph_id").cast("string"))),
        F.transform("v", lambda x: F.concat_ws(" ", F.lit("v"), x["vid"].cast("string"), x["label"])),
        F.coalesce(F.transform("e", lambda x: F.concat_ws(" ", F.lit("e"), x["src"].cast("string"), x["dst"].cast("string"))), F.array().cast("array<string>")),
    )
    return rows.select(F.array_join(lines, "\n").alias("value"))


def write(db: GraphDatabase, path: str) -> None:
    records(db).write.text(path)


def read(spark: SparkSession, path: str) -> GraphDatabase:
    """The database that ``write`` wrote to ``path``."""
    rows = spark.read.option("lineSep", _MARK).text(path).filter("trim(value) <> ''")
    cut = rows.select(F.split(F.regexp_replace("value", "\n+$", ""), "\n").alias("lines")).select(F.col("lines")[0].cast("long").alias("graph_id"), F.slice("lines", F.lit(2), F.size("lines")).alias("lines"))

    def of(kind: str) -> DataFrame:
        parts = cut.select("graph_id", F.explode(F.filter("lines", lambda x: F.startswith(x, F.lit(f"{kind} ")))).alias("line"))
        return parts.select("graph_id", F.split("line", " ", 3).alias("p"))

    vertices = of("v").select("graph_id", F.col("p")[1].cast("long").alias("vid"), F.url_decode(F.col("p")[2]).alias("label"))
    return GraphDatabase(vertices, of("e").select("graph_id", F.col("p")[1].cast("long").alias("src"), F.col("p")[2].cast("long").alias("dst")))
