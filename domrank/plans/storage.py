"""Stored intermediate tables in the folder that driver and executors share."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable
from contextvars import ContextVar

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """Folder that driver and executors share: `spark.checkpoint.dir`. A folder of this machine stands in for it only where
    driver and executors are one process."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="ckpt_"))
        base = spark.sparkContext.getCheckpointDir()
    return base


#: Tables written since the innermost `settled` of this thread began.
_WRITTEN: ContextVar[list | None] = ContextVar("written", default=None)


def stored(df: DataFrame, label: str) -> DataFrame:
    """Write `df` to the shared folder as Parquet and read it back: cuts lineage and survives lost executors."""
    path = f"{shared_dir(df.sparkSession)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    if _WRITTEN.get() is not None:
        _WRITTEN.get().append(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def removed(spark: SparkSession, path: str) -> None:
    """Delete a folder through its own file system, so that remote stores work too."""
    place = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(place, True)


def settled(spark: SparkSession, make: Callable[[], DataFrame], label: str) -> DataFrame:
    """The rows of `make()`, stored; tables stored on the way to them are deleted once they are written."""
    outer, written = _WRITTEN.get(), []
    token = _WRITTEN.set(written)
    try:
        out = stored(make(), label)
    finally:
        _WRITTEN.reset(token)
    for path in written[:-1]:
        removed(spark, path)
    if outer is not None:
        outer.append(written[-1])
    return out
