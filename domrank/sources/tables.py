"""Loading tables and saving points."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

FORMATS = ("parquet", "csv", "json", "orc")


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def spread(df: DataFrame, key: str) -> DataFrame:
    """The rows of a scan in as many partitions as there are cores at least: a file of a few MB comes as one."""
    cores = df.sparkSession.sparkContext.defaultParallelism
    return df if df._jdf.queryExecution().toRdd().getNumPartitions() >= cores else df.repartition(cores, key)


def save_points(points: DataFrame, path: str, fmt: str = "parquet") -> None:
    if fmt not in FORMATS:
        raise ValueError(f"unknown format {fmt}")
    points.write.format(fmt).mode("overwrite").save(path)


def load_points(spark: SparkSession, path: str, fmt: str, schema) -> DataFrame:
    return spark.read.format(fmt).schema(schema).load(path)


def save_catalog_table(points: DataFrame, name: str, key: str, buckets: int = 8) -> DataFrame:
    """A bucketed, sorted table of the session's catalog: joins on the key need no shuffle."""
    points.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(name)
    return points.sparkSession.table(name)
