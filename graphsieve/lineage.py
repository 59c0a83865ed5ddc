"""Cutting lineage: intermediate tables in the folder that driver and executors share."""

from __future__ import annotations

import atexit
import re
import shutil
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

#: For each open scratch() the tables that were cut inside it.
_scopes: list[list[str]] = []


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share; where none is configured, a temporary one, in local mode only."""
    context = spark.sparkContext._jsc.sc()
    known = context.getCheckpointDir()
    if known.isDefined():
        return known.get()
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if not folder:
        if not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        local = tempfile.mkdtemp(prefix="graphsieve-")
        atexit.register(shutil.rmtree, local, True)
        folder = f"file://{local}"
    spark.sparkContext.setCheckpointDir(folder)
    return context.getCheckpointDir().get()


def _place(spark: SparkSession, path: str) -> tuple[object, object]:
    place = spark._jvm.org.apache.hadoop.fs.Path(path)
    return place, place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())


def discard_at_exit(spark: SparkSession, path: str) -> None:
    """Have a written path deleted when the driver's JVM ends."""
    place, files = _place(spark, path)
    files.deleteOnExit(place)


def cut(df: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """Write df as a table in the shared folder and read it back: lost executors cost no recomputation.

    by: columns whose values become folders, so that a filter on them reads only theirs. The files are deleted at
    the end of the innermost scratch(), or else when the driver's JVM ends.
    """
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/table-{uuid.uuid4().hex}"
    writer = df.write.option("compression", "zstd")
    (writer.partitionBy(*by) if by else writer).parquet(path)
    discard_at_exit(spark, path)
    if _scopes:
        _scopes[-1].append(path)
    return spark.read.schema(df.schema).parquet(path)


@contextmanager
def scratch(spark: SparkSession) -> Iterator[None]:
    """Delete, at the end, the tables that were cut inside; nothing that reads them may be used after it."""
    _scopes.append([])
    try:
        yield
    finally:
        for path in _scopes.pop():
            place, files = _place(spark, path)
            files.delete(place, True)
