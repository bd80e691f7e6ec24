"""Intermediate tables in the folder that all executors share."""

from __future__ import annotations

import atexit
import shutil
import uuid

from pyspark.sql import DataFrame, SparkSession

_made: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """The cluster's checkpoint folder, else the session's, else a folder in the warehouse; never a machine's own temporary one."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not named:
        current = spark.sparkContext._jsc.sc().getCheckpointDir()
        named = current.get() if current.isDefined() else None
    return (named or spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/partialsky").rstrip("/")


def new_path(spark: SparkSession, what: str) -> str:
    """A path that nothing else uses; ``discard`` removes it."""
    path = f"{shared_dir(spark)}/{what}-{uuid.uuid4().hex}"
    _made.append(path)
    return path


def written(df: DataFrame, what: str, **options) -> DataFrame:
    """The frame written as a table and read again: computed once, lineage cut."""
    path = new_path(df.sparkSession, what)
    df.write.options(**options).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def discard(spark: SparkSession, keep: int = 0) -> int:
    """Removes the tables made so far, but for the first ``keep``; frames that read them are no longer valid."""
    gone, _made[keep:] = _made[keep:], []
    hadoop = spark.sparkContext._jsc.hadoopConfiguration()
    for path in gone:
        at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(hadoop).delete(at, True)
    return len(gone)


def made() -> int:
    """How many tables stand, a mark for ``discard``."""
    return len(_made)


@atexit.register
def _leave() -> None:
    """On one machine, what a process made goes with it; on a cluster the session that ends calls ``discard``."""
    for path in _made:
        local = path.removeprefix("file://").removeprefix("file:")
        if local.startswith("/"):
            shutil.rmtree(local, ignore_errors=True)
