"""Best-first search by upper bounds of boxes, in waves: exact bounds (points counted under the lower corner) or light ones
(no leaf read). Options: losers prune what they dominate; leaf points wait in a buffer until a batch is full."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.dominance import columns, dominates
from .frontier import RunStats, bound_light, score_batch
from .index import BlockIndex

PRUNERS = 256


def guided(index: BlockIndex, k: int, bound: str = "exact", pruner: bool = False, lazy: bool = False, batch: int = 4096, wave: int = 16, agg: str = "count", consumers: BlockIndex | None = None, stats: RunStats | None = None) -> DataFrame:
    """(pid, score) of the k best. `pruner` needs strictly monotone scores, so it is off for max and for two tables."""
    d, other = index.d, consumers or index
    spark = index.levels[0].sparkSession
    names = [f"x{i + 1}" for i in range(d)]
    pruner = pruner and agg != "max" and consumers is None
    best: list[tuple[int, object]] = []
    losers: list[tuple] = []
    buffer: DataFrame | None = None
    kind = "long"

    def bounds(boxes: DataFrame) -> DataFrame:
        corners = boxes.select(F.col("id").alias("pid"), *(F.col(f"lo{i + 1}").alias(f"x{i + 1}") for i in range(d)))
        got = score_batch(corners, other, agg, stats).withColumnRenamed("score", "bound") if bound == "exact" else bound_light(corners, other, agg)
        return boxes.join(got.select(F.col("pid").alias("id"), F.col("bound").alias("ub")), "id")

    def unpruned(rows: DataFrame, prefix: str) -> DataFrame:
        if not losers:
            return rows
        few = spark.createDataFrame(losers, schema)
        return rows.join(F.broadcast(few), dominates(columns("y", d), columns(prefix, d)), "left_anti")

    def gamma():
        return best[k - 1][1] if len(best) >= k else None

    def count(points: DataFrame) -> None:
        nonlocal best, losers, kind
        scored = score_batch(points, other, agg, stats)
        kind = dict(scored.dtypes)["score"]
        scored = scored.where("score IS NOT NULL").persist()
        if stats is not None:
            stats.scored += scored.count()
        got = [(r.pid, r.score) for r in scored.orderBy(F.desc("score"), "pid").limit(k).collect()]
        best = sorted(best + got, key=lambda r: (-r[1], r[0]))[:k]
        if pruner and gamma() is not None:
            total = sum((F.col(x) for x in names[1:]), F.col("x1"))
            lost = scored.where(F.col("score") < F.lit(gamma())).join(points, "pid").orderBy(total).limit(PRUNERS)
            losers = (losers + [tuple(r) for r in lost.select(*names).collect()])[-PRUNERS:]

    point = index.levels[0].select(F.col("id").alias("pid"), F.col("parent"), *(F.col(f"lo{i + 1}").alias(f"x{i + 1}") for i in range(d)))
    schema = point.select(*(F.col(x).alias(f"y{i + 1}") for i, x in enumerate(names))).schema
    top = index.top
    heap = {top: bounds(index.levels[-1]).persist()}
    while True:
        tops = []
        for level, rows in heap.items():
            live = rows if gamma() is None else rows.where(F.col("ub") >= F.lit(gamma()))
            tops += [(r.ub, level, r.id) for r in live.orderBy(F.desc_nulls_last("ub")).limit(wave).select("ub", "id").collect() if r.ub is not None]
        tops = sorted(tops, reverse=True)[:wave]
        if stats is not None:
            stats.rounds.append({"round": len(stats.rounds), "step": "wave", "gamma": gamma(), "frontier": sum(r.count() for r in heap.values()) + (buffer.count() if buffer is not None else 0), "pending": 0})
        if not tops:
            break
        for level in sorted({t[1] for t in tops}, reverse=True):
            ids = [t[2] for t in tops if t[1] == level]
            heap[level] = heap[level].where(~F.col("id").isin(ids)).persist()
            if stats is not None:
                stats.log += [(len(stats.rounds), "candidate", level, i) for i in ids]
            if level > 1:
                kids = unpruned(index.levels[level - 1].where(F.col("parent").isin(ids)), "lo")
                fresh = bounds(kids).persist()
                heap[level - 1] = heap[level - 1].unionByName(fresh).persist() if level - 1 in heap else fresh
                continue
            mine = unpruned(point.where(F.col("parent").isin(ids)), "x").select("pid", *names)
            if not lazy:
                count(mine.persist())
                continue
            buffer = (mine if buffer is None else buffer.union(mine)).persist()
            if buffer.count() >= batch or gamma() is None:
                count(buffer)
                buffer = None
    if buffer is not None:
        count(unpruned(buffer, "x"))
    return spark.createDataFrame(best[:k], f"pid long, score {kind}")
