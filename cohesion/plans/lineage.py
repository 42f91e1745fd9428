"""Lineage cuts that survive lost executors, and broadcasts behind a check of size.

Everything that is read more than once, or that grows round by round, goes to the shared folder
the session names in ``spark.checkpoint.dir``. Only where that setting is absent (tests, a
notebook) is a folder of the driver used.
"""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, BinaryType, DataType, StringType, StructType

#: Rows and bytes up to which a side is broadcast; beyond either Spark shuffles.
BROADCAST_ROWS, BROADCAST_BYTES = 400_000, 64 << 20


def shared_folder(spark: SparkSession) -> str:
    """The checkpoint folder of this session, set to a temporary one only where none is named."""
    context = spark.sparkContext
    holder = context._jsc.sc().getCheckpointDir()
    if holder.isEmpty():
        named = spark.conf.get("spark.checkpoint.dir", None)
        if named is None:
            named = tempfile.mkdtemp(prefix="cohesion-checkpoint-")
            atexit.register(shutil.rmtree, named, ignore_errors=True)
        context.setCheckpointDir(named)
        holder = context._jsc.sc().getCheckpointDir()
    return holder.get()


def cut(frame: DataFrame) -> DataFrame:
    """A reliable checkpoint: the plan ends here and its rows lie in the shared folder."""
    shared_folder(frame.sparkSession)
    return frame.checkpoint(eager=True)


def _path(spark: SparkSession, path: str):
    jvm = spark.sparkContext._jvm
    place = jvm.org.apache.hadoop.fs.Path(path)
    return place, place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())


def stored(frame: DataFrame) -> DataFrame:
    """The same rows, written as Parquet to the shared folder and read again (columns prune)."""
    spark = frame.sparkSession
    path = f"{shared_folder(spark)}/table-{uuid.uuid4().hex}"
    frame.write.parquet(path)
    place, system = _path(spark, path)
    system.deleteOnExit(place)
    return spark.read.schema(frame.schema).parquet(path)


def removed(spark: SparkSession, path: str) -> None:
    """Deletes a folder of the shared storage whose rows nothing reads any more."""
    place, system = _path(spark, path)
    system.delete(place, True)


def _bytes(value: Column, kind: DataType) -> Column:
    if isinstance(kind, (StringType, BinaryType)):
        return F.coalesce(F.octet_length(value), F.lit(0)) + 16
    if isinstance(kind, ArrayType):
        return F.coalesce(F.aggregate(value, F.lit(0), lambda n, x: n + _bytes(x, kind.elementType)), F.lit(0)) + 16
    if isinstance(kind, StructType):
        return sum((_bytes(value[f.name], f.dataType) for f in kind.fields), F.lit(16))
    return F.lit(8)


def small(frame: DataFrame, rows: int = BROADCAST_ROWS, most: int = BROADCAST_BYTES) -> DataFrame:
    """``frame`` with a broadcast hint if its rows and bytes were counted and found to be few."""
    width = sum((_bytes(F.col(f"`{f.name}`"), f.dataType) for f in frame.schema.fields), F.lit(0))
    count, size = frame.agg(F.count("*"), F.coalesce(F.sum(width), F.lit(0))).first()
    return F.broadcast(frame) if count <= rows and size <= most else frame
