"""Helpers that several operators share: the shared working folder, stored tables, Arrow text access."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.storage import settled, shared_dir, stored  # noqa: F401


_RESIDENT: dict = {}


def resident(key=None, make=None):
    """The one memo that a reused Python worker holds between tasks: that of `key`, made where it isn't held.

    Asking for another key, or for none, lets the former go, so that a job's stages don't add up in a worker's memory."""
    if key not in _RESIDENT:
        _RESIDENT.clear()
        if make is not None:
            _RESIDENT[key] = make()
    return _RESIDENT.get(key)


def buckets_for(spark: SparkSession, per_partition: int = 8) -> int:
    """Bucket count that follows the shuffle width, which the cluster sets by its input."""
    return max(16, int(spark.conf.get("spark.sql.shuffle.partitions")) * per_partition)


def narrowed(df: DataFrame, *columns: str) -> DataFrame:
    """Only the named columns, whatever else (or whatever case) the input carries."""
    return df.select(*[F.col(c) for c in columns])


def fresh_name(df: DataFrame, base: str) -> str:
    """A column name that no column of `df` has, in whatever case."""
    taken = {c.lower() for c in df.columns}
    while base.lower() in taken:
        base += "_"
    return base


def text_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(all bytes, n+1 offsets) of a string column; a null is an empty text."""
    values = column.fill_null("").cast(pa.large_string())
    offsets = np.frombuffer(values.buffers()[1], np.int64)[values.offset : values.offset + len(values) + 1]
    data = values.buffers()[2]
    flat = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return flat[offsets[0] : offsets[-1]], offsets - offsets[0]
