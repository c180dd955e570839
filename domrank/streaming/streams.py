"""Continuous forms: windows of points and their best rows, late and repeated rows, score stores and skylines kept up."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators.store import ScoreStore
from ..plans.planner import topk_grouped
from ..plans.storage import removed, shared_dir, stored


def stream_table(spark: SparkSession, path: str, schema, files_per_batch: int = 1, bytes_per_batch: int | None = None) -> DataFrame:
    """A Parquet folder or glob as a stream, so many files a batch, or so many bytes of files of any number."""
    most = ("maxBytesPerTrigger", bytes_per_batch) if bytes_per_batch else ("maxFilesPerTrigger", files_per_batch)
    return spark.readStream.schema(schema).option(*most).parquet(path)


def event_times(events: DataFrame) -> DataFrame:
    return events.withColumn("ts", F.col("ts").cast("timestamp"))


def user_points(events: DataFrame, window) -> DataFrame:
    """Each user's activity in a window: events and cents, both large preferred (negated)."""
    grouped = events.groupBy(window.alias("win"), "user_id").agg(F.count("*").alias("n"), F.sum(F.round(F.col("value") * 100).cast("long")).alias("cents"))
    return grouped.select(F.col("win.start").alias("start"), F.col("user_id").cast("long").alias("pid"), (-F.col("n")).alias("x1"), (-F.col("cents")).alias("x2"))


def windows(kind: str, column: str = "ts"):
    """tumbling, sliding or session windows of a day, a week by days, or gaps of six hours."""
    return {"tumbling": lambda: F.window(column, "7 days"), "sliding": lambda: F.window(column, "14 days", "7 days"), "session": lambda: F.session_window(column, "6 hours")}[kind]()


def windowed_topk(points: DataFrame, k: int) -> DataFrame:
    """The k best users of each window."""
    return topk_grouped(points.select(F.unix_timestamp("start").alias("grp"), "pid", "x1", "x2"), 2, k, "grp").select(F.timestamp_seconds("grp").alias("start"), "rank", "pid", "score")


def run_windows(spark: SparkSession, stream: DataFrame, kind: str, k: int, lateness: str = "1 hour", unique: list[str] | None = None) -> DataFrame:
    """Run a stream to its end: windows close behind the watermark, closed windows are ranked. (start, rank, pid, score)"""
    events = event_times(stream).withWatermark("ts", lateness)
    if unique:
        events = events.dropDuplicatesWithinWatermark(unique)
    out, place = (f"{shared_dir(spark)}/{kept}-{uuid.uuid4().hex}" for kept in ("windows", "offsets"))
    points = user_points(events, windows(kind))
    query = points.writeStream.outputMode("append").format("parquet").option("path", out).option("checkpointLocation", place).trigger(availableNow=True).start()
    query.awaitTermination()
    removed(spark, place)
    return windowed_topk(spark.read.schema(points.schema).parquet(out), k)


def keep_scores(stream: DataFrame, store: ScoreStore, checkpoint: str, key: str = "op") -> ScoreStore:
    """Apply micro-batches of inserts (op = 'i') and deletes (op = 'd') to a score store."""
    state = {"store": store}
    names = [c for c in store.rows.columns if c != "score"]

    def apply(batch: DataFrame, _: int) -> None:
        batch = batch.persist()
        gone = batch.where(F.col(key) == "d")
        if gone.take(1):
            state["store"] = state["store"].delete(gone)
        fresh = batch.where(F.col(key) == "i").select(*names)
        if fresh.take(1):
            state["store"] = state["store"].insert(fresh)
        batch.unpersist()

    stream.writeStream.foreachBatch(apply).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
    return state["store"]


def keep_skyline(stream: DataFrame, d: int, checkpoint: str, empty: DataFrame) -> DataFrame:
    """The skyline of all points seen so far; only the skyline is state."""
    from ..operators.skyline import skyline

    state = {"sky": empty}

    def apply(batch: DataFrame, _: int) -> None:
        state["sky"] = stored(skyline(state["sky"].unionByName(batch.select(*empty.columns)), d), "sky")

    stream.writeStream.foreachBatch(apply).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
    return state["sky"]


def asof_scores(events: DataFrame, snapshots: DataFrame) -> DataFrame:
    """Each event with its user's last score at or before it: one union, one window by user."""
    both = events.select("pid", "ts", "event_id", F.lit(None).cast("long").alias("score"), F.lit(1).alias("o")).unionByName(snapshots.select("pid", "ts", F.lit(None).cast("long").alias("event_id"), "score", F.lit(0).alias("o")))
    last = F.last("score", ignorenulls=True).over(Window.partitionBy("pid").orderBy("ts", "o").rowsBetween(Window.unboundedPreceding, 0))
    return both.withColumn("score", last).where("o = 1").select("event_id", "pid", "ts", "score")
