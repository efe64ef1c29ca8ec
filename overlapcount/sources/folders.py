"""Where intermediate files may go."""

from __future__ import annotations

import atexit
import gc
import os
import uuid
import weakref

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """The folder that ``spark.checkpoint.dir`` names; a folder beside the warehouse where none is set and all is local."""
    context = spark.sparkContext
    if folder := context.getConf().get("spark.checkpoint.dir") or context.getCheckpointDir():
        return folder
    if not context.master.startswith("local[") and context.master != "local":
        raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
    return os.path.join(spark.conf.get("spark.sql.warehouse.dir").removeprefix("file:"), "checkpoints")


def fresh_folder(spark: SparkSession, name: str) -> str:
    return f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"


def remove(spark: SparkSession, path: str) -> None:
    """Deletes a folder of intermediate files, wherever Spark keeps it."""
    context = spark.sparkContext
    where = context._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(context._jsc.hadoopConfiguration()).delete(where, True)


_written: weakref.WeakKeyDictionary[DataFrame, str] = weakref.WeakKeyDictionary()
_left: set[str] = set()


def written(frame: DataFrame, name: str = "table") -> DataFrame:
    """The frame as a table in the shared folder, which cuts its lineage and survives lost executors.

    ``discard`` deletes it; what nobody discards goes when the driver's Python ends.
    """
    spark = frame.sparkSession
    path = fresh_folder(spark, name)
    frame.write.parquet(path)
    out = spark.read.schema(frame.schema).parquet(path)
    _written[out] = path
    if not _left:
        atexit.register(_clear)
    _left.add(path)
    return out


def discard(*frames: DataFrame) -> None:
    """Deletes the tables behind frames that ``written`` returned; others are left alone."""
    for f in frames:
        if path := _written.pop(f, None):
            remove(f.sparkSession, path)
            _left.discard(path)


def collected(spark: SparkSession) -> None:
    """Collects the driver's garbage, in Python and then in Spark's JVM.

    Spark gives up shuffle files, broadcasts and what it knows of ended jobs only then, so that loops of many jobs
    would keep all of theirs, and the driver's heap would grow with the number of their tasks.
    """
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def discard_later(path: str) -> None:
    """Deletes a folder when the driver's Python ends."""
    if not _left:
        atexit.register(_clear)
    _left.add(path)


def _clear() -> None:
    spark = SparkSession.getActiveSession()
    for path in list(_left) if spark is not None and spark.sparkContext._jsc is not None else ():
        remove(spark, path)
    _left.clear()
