"""Materialised scores under inserts and deletes: a delta is scored once, and moves the counts of what dominates it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.dominance import columns, dominates
from ..plans.storage import stored
from .counting import SCAN_PAIRS, dyadic_scores, nested_loop_scores, score_scan


class ScoreStore:
    def __init__(self, rows: DataFrame, d: int):
        self.rows, self.d = rows, d

    @classmethod
    def create(cls, points: DataFrame, d: int) -> ScoreStore:
        return cls(stored(points.join(nested_loop_scores(points, d), "pid"), "scores"), d)

    def _moved(self, delta: DataFrame, step: int) -> DataFrame:
        """The rows with scores changed by what they dominate of the delta: a small one is sent to every task."""
        if self.rows.count() * delta.count() > SCAN_PAIRS:
            hits = dyadic_scores(self.rows, self.d, delta).withColumnRenamed("score", "_n")
            return self.rows.join(hits, "pid").withColumn("score", F.col("score") + step * F.col("_n")).drop("_n")
        few = delta.select(*(F.col(f"x{i + 1}").alias(f"y{i + 1}") for i in range(self.d)))
        hits = self.rows.join(F.broadcast(few), dominates(columns("x", self.d), columns("y", self.d))).groupBy("pid").agg(F.count("*").alias("_n"))
        return self.rows.join(hits, "pid", "left").withColumn("score", F.col("score") + step * F.coalesce("_n", F.lit(0))).drop("_n")

    def insert(self, delta: DataFrame) -> ScoreStore:
        """Add points with new pids. Where a scan of a delta would compare too many pairs, all rows are counted anew at once."""
        delta = delta.persist()
        names = [c for c in self.rows.columns if c != "score"]
        whole = self.rows.select(*names).unionByName(delta.select(*names))
        n = delta.count()
        if n * (n + self.rows.count()) > SCAN_PAIRS:
            return ScoreStore(stored(dyadic_scores(whole, self.d, keep=tuple(c for c in names if c != "pid")).select(*self.rows.columns), "scores"), self.d)
        fresh = delta.select(*names).join(score_scan(delta, whole, self.d), "pid")
        return ScoreStore(stored(self._moved(delta, 1).unionByName(fresh), "scores"), self.d)

    def delete(self, pids: DataFrame) -> ScoreStore:
        """Remove points by pid."""
        gone = self.rows.join(pids.select("pid").distinct(), "pid", "left_semi").persist()
        return ScoreStore(stored(self._moved(gone, -1).join(gone.select("pid"), "pid", "left_anti"), "scores"), self.d)

    def topk(self, k: int) -> DataFrame:
        return self.rows.orderBy(F.desc("score"), "pid").limit(k).select("pid", "score")
