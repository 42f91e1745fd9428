"""Streams of events as producers of graphs: windows, late rows, repeated rows, running supports.

The methods are for finished databases; a stream only makes graphs for them. Event time is ``ts``
read as UTC. A window is emitted once, after the watermark has passed its end; rows later than the watermark are
dropped. ``finished`` runs a stream over all input there is and returns what it wrote.
"""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from cohesion.operators.prepare import GraphDatabase, normalise
from cohesion.plans.lineage import shared_folder
from cohesion.sources.graphs import met

DELAY = "1 hour"


def event_stream(spark: SparkSession, folder: str, names: str = "*.parquet", files: int = 1) -> DataFrame:
    """Events from the Parquet files called ``names`` as they appear in ``folder``; repeated event_ids within the watermark are dropped."""
    kind = spark.read.option("pathGlobFilter", names).parquet(folder).schema
    rows = spark.readStream.schema(kind).option("maxFilesPerTrigger", files).option("pathGlobFilter", names).parquet(folder)
    rows = rows.withColumn("ts", F.col("ts").cast("timestamp")).filter("ts is not null and user_id is not null")
    return rows.withWatermark("ts", DELAY).dropDuplicatesWithinWatermark(["event_id"])


def windowed(events: DataFrame, span: Column) -> DataFrame:
    """start, stop, event_type, users, events of every window."""
    out = events.groupBy(span.alias("w"), "event_type").agg(F.array_sort(F.collect_set("user_id")).alias("users"), F.count("*").alias("events"))
    return out.select(F.col("w.start").alias("start"), F.col("w.end").alias("stop"), "event_type", "users", "events")


def tumbling(events: DataFrame, length: str = "1 hour") -> DataFrame:
    return windowed(events, F.window("ts", length))


def sliding(events: DataFrame, length: str = "7 days", step: str = "1 day") -> DataFrame:
    return windowed(events, F.window("ts", length, step))


def sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """user_id, start, stop, events: a user's events with no gap between them."""
    out = events.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("events"))
    return out.select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("stop"), "events")


def finished(stream: DataFrame, name: str) -> DataFrame:
    """The stream run over all input there is, in append mode, and what it wrote."""
    spark = stream.sparkSession
    place = f"{shared_folder(spark)}/stream-{name}-{uuid.uuid4().hex}"
    query = stream.writeStream.format("parquet").option("path", f"{place}/rows").option("checkpointLocation", f"{place}/state").outputMode("append").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{place}/rows")


def day_graphs(hours: DataFrame) -> GraphDatabase:
    """Graphs of days from finished hourly windows: users linked if they did the same kind of thing in one hour."""
    rows = hours.select(F.unix_date(F.to_date("start")).cast("long").alias("graph_id"), F.unix_seconds("start").alias("hour"), F.coalesce("event_type", F.lit("")).alias("event_type"), F.col("event_type").isNull().alias("untyped"), F.explode("users").alias("vid"))
    vertices = rows.select("graph_id", "vid").distinct().withColumn("label", F.concat(F.lit("u"), F.col("vid").cast("string")))
    return normalise(vertices, met(rows, ["hour", "event_type", "untyped"]), closed=True, once=True)


def merged_supports(batch: DataFrame, path: str, number: int) -> None:
    """One micro-batch's (label, graph_id) pairs, written under its number: a batch that runs again replaces itself."""
    batch.select("label", "graph_id").distinct().write.mode("overwrite").parquet(f"{path}/batch={number}")


def running_supports(events: DataFrame) -> DataFrame:
    """label, rough_support: in how many days each user occurs, kept up batch by batch and read at the end."""
    spark = events.sparkSession
    place = f"{shared_folder(spark)}/stream-supports-{uuid.uuid4().hex}"
    pairs = events.select(F.concat(F.lit("u"), F.col("user_id").cast("string")).alias("label"), F.unix_date(F.to_date("ts")).cast("long").alias("graph_id"))
    query = pairs.writeStream.foreachBatch(lambda batch, number: merged_supports(batch, f"{place}/rows", number)).option("checkpointLocation", f"{place}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    held = spark.read.schema("label string, graph_id long, batch long").parquet(f"{place}/rows")
    return held.select("label", "graph_id").distinct().groupBy("label").agg(F.count("*").alias("rough_support"))
