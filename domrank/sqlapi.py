"""SQL forms: a table function for one partition's worth of rows, and a planner-backed call over views."""

from __future__ import annotations

import re

import numpy as np
from pyspark.sql import DataFrame, Row, SparkSession
from pyspark.sql.functions import udtf

from .plans.planner import topk
from .spec import DominanceSpec, Pref

CALL = re.compile(r"\s*TOP\s+(\d+)\s+DOMINATING\s+FROM\s+(\w+)\s+BY\s+(\w+)\s+ON\s+(.+?)\s*(?:USING\s+(\w+)\s*)?;?\s*$", re.I | re.S)


@udtf(returnType="rank int, pid bigint, score bigint")
class TopDominating:
    """TABLE(t) PARTITION BY ...: rows (pid, x1, x2, ...) of one partition, in one task; k comes second."""

    def __init__(self):
        self.rows, self.k = [], 0

    def eval(self, row: Row, k: int):
        self.k = k
        self.rows.append(tuple(row))

    def terminate(self):
        x = np.array([[float(v) for v in r[1:]] for r in self.rows]) if self.rows else np.zeros((0, 1))
        scores = [int(((p <= x).all(1) & (p < x).any(1)).sum()) for p in x]
        order = sorted(range(len(self.rows)), key=lambda i: (-scores[i], self.rows[i][0]))[: self.k]
        for rank, i in enumerate(order, 1):
            yield rank, self.rows[i][0], scores[i]


def register(spark: SparkSession) -> None:
    spark.udtf.register("top_dominating", TopDominating)


def sql_topk(spark: SparkSession, text: str) -> DataFrame:
    """`TOP k DOMINATING FROM view BY key ON expr [MIN|MAX], ... [USING method]`, planned like `topk`."""
    found = CALL.match(text)
    if not found:
        raise ValueError("expected: TOP k DOMINATING FROM view BY key ON expr [MIN|MAX], ... [USING method]")
    k, view, key, dims, method = found.groups()
    prefs = []
    for part in dims.split(","):
        expr, _, sense = part.strip().rpartition(" ")
        prefs.append(Pref(expr.strip(), sense.lower()) if sense.lower() in ("min", "max") and expr else Pref(part.strip()))
    return topk(spark.table(view), DominanceSpec(prefs, key), int(k), method or "auto")
