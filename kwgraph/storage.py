"""Shared storage: tables that cut lineage, in the folder all executors see."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir where it is set. Without it, a temporary folder if driver and executors are one machine (local masters, as in
    tests); elsewhere an error, since executors could not see that folder."""
    where = spark.conf.get("spark.checkpoint.dir", None)
    if where:
        return where.rstrip("/")
    context = spark.sparkContext
    if not context.getCheckpointDir():
        if not context.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        context.setCheckpointDir("file://" + tempfile.mkdtemp(prefix="shared_"))
    return str(context.getCheckpointDir()).rstrip("/")


_TRACKED: list[list[str]] = []


@contextmanager
def tracking() -> Iterator[list[str]]:
    """Collects the paths of tables written within."""
    _TRACKED.append([])
    try:
        yield _TRACKED[-1]
    finally:
        _TRACKED.pop()


def remove(spark: SparkSession, paths: list[str]) -> None:
    """Deletes tables whose readers are done."""
    for path in paths:
        target = spark._jvm.org.apache.hadoop.fs.Path(path)
        target.getFileSystem(spark._jsc.hadoopConfiguration()).delete(target, True)
    paths.clear()


def working_path(spark: SparkSession, kind: str, tag: str) -> str:
    """A new path in the shared folder. What is written there goes when the application ends, or before with remove()."""
    path = f"{shared_dir(spark)}/{kind}/{uuid.uuid4().hex}_{tag}"
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    files = target.getFileSystem(spark._jsc.hadoopConfiguration())
    files.mkdirs(target.getParent())
    files.deleteOnExit(target)
    for made in _TRACKED:
        made.append(path)
    return path


_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


@contextmanager
def shuffles_end(spark: SparkSession) -> Iterator[None]:
    """Shuffle files of statements run within go when each statement ends, not when the driver's memory happens to be collected, which on
    large tables is too late for the disk. Versions of Spark without the setting ignore it."""
    before = spark.conf.get(_CLEANUP, None)
    spark.conf.set(_CLEANUP, "true")
    try:
        yield
    finally:
        spark.conf.unset(_CLEANUP) if before is None else spark.conf.set(_CLEANUP, before)


def materialize(df: DataFrame, tag: str) -> DataFrame:
    """Writes ``df`` and reads it back: later plans start at a table of known size, so Spark broadcasts it only
    if it is under the threshold, and a lost executor costs no more than re-reading. The shuffles behind it are gone when it is written."""
    spark = df.sparkSession
    path = working_path(spark, "tables", tag)
    with shuffles_end(spark):
        df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)
