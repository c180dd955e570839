"""Inexact or partial answers: the dominating-area shortlist, sampled scores with bounds, monotone functions."""

from __future__ import annotations

import math
from functools import reduce
from operator import mul

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.dominance import columns, dominates
from .counting import SCAN_PAIRS, dyadic_scores, score_scan


def area_shortlist(points: DataFrame, d: int, k: int, shortlist: int, domain: int) -> DataFrame:
    """(pid, score): exact counts of the `shortlist` points with the largest dominating area, coordinates in 0..domain."""
    area = reduce(mul, (F.lit(1.0) - F.col(f"x{i + 1}") / F.lit(float(domain)) for i in range(d)))
    few = points.orderBy(area.desc(), "pid").limit(shortlist).persist()
    return score_scan(few, points, d).orderBy(F.desc("score"), "pid").limit(k)


def recall(found: DataFrame, truth: DataFrame) -> float:
    """Share of a true answer's size that reaches its least score: ties count as hits."""
    least, size = truth.agg(F.min("score"), F.count("*")).first()
    return 1.0 if not size else min(1.0, found.where(F.col("score") >= F.lit(least)).count() / size)


def sample_size(n: int, eps: float, delta: float) -> int:
    """Points that bound every score of n to eps * n with probability 1 - delta."""
    return math.ceil(math.log(2 * max(n, 1) / delta) / (2 * eps * eps))


def topk_approx(points: DataFrame, d: int, k: int, keep: Column | None = None, eps: float = 0.05, delta: float = 0.01, seed: int = 0) -> DataFrame:
    """(pid, score, score_lo, score_hi): scaled counts against a sample, and bounds that hold for all points together with a
    probability of 1 - delta. The sample is the rows of least hash, as many as `eps` and `delta` need; or the rows that `keep`
    selects, whose number then sets the width of the bounds."""
    n = points.count()
    if keep is None:
        chosen = points.orderBy(F.xxhash64("pid", F.lit(seed)), "pid").limit(sample_size(n, eps, delta))
    else:
        chosen = points.where(keep)
    sample = chosen.select(*(f"x{i + 1}" for i in range(d))).persist()
    m = sample.count()
    if n * m > SCAN_PAIRS:
        hits = dyadic_scores(points, d, sample).withColumnRenamed("score", "c")
    else:
        few = sample.select(*(F.col(f"x{i + 1}").alias(f"y{i + 1}") for i in range(d)))
        hits = points.join(F.broadcast(few), dominates(columns("x", d), columns("y", d)), "inner").groupBy("pid").agg(F.count("*").alias("c"))
    scored = points.select("pid").join(hits, "pid", "left").select("pid", F.floor(F.coalesce("c", F.lit(0)) * n / max(m, 1)).cast("long").alias("score"))
    slack = 0 if m >= n else math.ceil(n * math.sqrt(math.log(2 * max(n, 1) / delta) / (2 * max(m, 1)))) + 1
    return scored.orderBy(F.desc("score"), "pid").limit(k).select("pid", "score", F.greatest(F.col("score") - slack, F.lit(0)).alias("score_lo"), F.least(F.col("score") + slack, F.lit(n)).alias("score_hi"))


def topk_ranked(df: DataFrame, expr: Column, k: int, pid: str = "pid") -> DataFrame:
    """The k rows with the least value of a monotone expression."""
    return df.select(F.col(pid).alias("pid"), expr.alias("value")).orderBy("value", "pid").limit(k)

