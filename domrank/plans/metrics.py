"""Measures of runs: node accesses, page faults under an LRU buffer, charged time, thresholds and frontiers, curves, recall."""

from __future__ import annotations

from collections import OrderedDict

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators.frontier import RunStats

FAULT_SECONDS = 0.01


def lru_faults(log: list, capacity: int) -> int:
    """Misses of an access log in a buffer of `capacity` entries (at least one)."""
    buffer: OrderedDict = OrderedDict()
    faults = 0
    for _, _, level, block in log:
        key = (level, block)
        if key in buffer:
            buffer.move_to_end(key)
            continue
        faults += 1
        buffer[key] = True
        if len(buffer) > max(1, capacity):
            buffer.popitem(last=False)
    return faults


def io_seconds(faults: int) -> float:
    return faults * FAULT_SECONDS


def access_table(spark: SparkSession, stats: RunStats) -> DataFrame:
    return spark.createDataFrame(stats.log, "round int, role string, level int, block long")


def round_table(spark: SparkSession, stats: RunStats) -> DataFrame:
    rows = [(r["round"], r["step"], None if r["gamma"] is None else int(r["gamma"]), r["frontier"], r["pending"]) for r in stats.rounds]
    return spark.createDataFrame(rows, "round int, step string, gamma long, frontier long, pending long")


def faults_table(spark: SparkSession, runs: dict[str, RunStats], nodes: int, shares=(1, 2, 5, 10, 20)) -> DataFrame:
    """(method, buffer_pct, accesses, faults, io_seconds) for buffers of shares of the tree."""
    rows = [(m, p, s.accesses(), f := lru_faults(s.log, nodes * p // 100), io_seconds(f)) for m, s in runs.items() for p in shares]
    return spark.createDataFrame(rows, "method string, buffer_pct int, accesses int, faults int, io_seconds double")


def work_done(spark: SparkSession) -> tuple[float, int]:
    """(seconds of all tasks, shuffled bytes written) of the session so far, over its executors."""
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
    executors = spark.sparkContext._jsc.sc().statusStore().executorList(False)
    each = [executors.apply(i) for i in range(executors.size())]
    return sum(e.totalDuration() for e in each) / 1000, sum(e.totalShuffleWrite() for e in each)


def cost_rows(label: tuple, stats: RunStats, nodes: int, entries: int, cpu_seconds: float, task_seconds: float, shuffled: int, shares=(1, 2, 5, 10, 20)) -> list[tuple]:
    """(*label, buffer_pct, accesses, faults, io_seconds, cpu_seconds (of the driver), task_seconds, shuffle_bytes, points_scored,
    frontier_peak, pairs_peak, memory_pct) for each buffer size of a run."""
    peak = lambda name: max((r[name] for r in stats.rounds), default=0)
    return [(*label, p, stats.accesses(), f := lru_faults(stats.log, nodes * p // 100), io_seconds(f), cpu_seconds, task_seconds, shuffled, stats.scored, peak("frontier"), peak("pending"), memory_share(stats, entries)) for p in shares]


COST_SCHEMA = "buffer_pct int, accesses int, faults int, io_seconds double, cpu_seconds double, task_seconds double, shuffle_bytes long, points_scored long, frontier_peak long, pairs_peak long, memory_pct double"


def memory_share(stats: RunStats, entries: int) -> float:
    """Peak of visited entries held, in % of all entries."""
    return 100 * max((r["frontier"] for r in stats.rounds), default=0) / max(1, entries)


def score_curves(top: DataFrame, sky: DataFrame) -> DataFrame:
    """(place, top_score, skyline_score): both answers in falling order; both are as short as the skyline."""
    def placed(df, name):
        return df.select(F.row_number().over(Window.orderBy(F.desc("score"), "pid")).alias("place"), F.col("score").alias(name))

    return placed(top, "top_score").join(placed(sky, "skyline_score"), "place", "full")
