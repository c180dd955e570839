"""Top-k by peeling skylines: the best point is on the skyline; once reported, only what it alone dominated can follow.

Points of one score leave together, as a tier. Where dominance doesn't lower the score strictly (maxima, two tables, weights
of zero), points under the last tier may tie with it; those with a smaller pid than the k-th known are scored as well."""

from __future__ import annotations

from functools import partial, reduce
from operator import and_

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.storage import stored
from .boxes import BATCH_PAIRS, catalog, log_reads, score_points, small
from .counting import score_scan
from .frontier import RunStats
from .frontier import score_batch as score_joined
from .index import BlockIndex
from .leaf_counts import SENT, counted, numeric, under_alone
from .skyline import index_points, skyline, skyline_filtered, skyline_indexed, skyline_within

#: Skyline points that one descent counts together.
BATCH = 8192
#: Corners of a tier that are sent as literals.
FEW = 16


def score_batch(points: DataFrame, index: BlockIndex, agg: str = "count", stats: RunStats | None = None, size: int = BATCH) -> DataFrame:
    """Scores by descents of `size` points each, in the order of the curve. Over a small catalog descents only differ in the
    nodes that they read, so one job counts for all, and its plan doesn't grow with their number."""
    if not small(index):
        return score_joined(points, index, agg, stats)
    if stats is not None:
        order = [c for c in ("leaf", "pid") if c in points.columns]
        rows = points.orderBy(*order).select(*(f"x{i + 1}" for i in range(index.d))).collect()
        stats.scored += len(rows)
        for at in range(0, len(rows), size):
            log_reads(rows[at : at + size], index, stats)
    return score_points(points, index, agg)


def _peel(points: DataFrame, first: DataFrame, d: int, k: int, score, constrained: bool, strict: bool, stats: RunStats | None, other: DataFrame | None = None) -> list[tuple[int, object]]:
    """`other`: rows, each of which raises the score of what dominates it; ties then dominate all of these that their corner does."""
    names = [f"x{i + 1}" for i in range(d)]
    keep = [c for c in points.columns if c in ("pid", *names, "leaf")]

    def scored(rows: DataFrame) -> DataFrame:
        return rows.select(*keep).join(score(rows).where("score IS NOT NULL"), "pid").select(*keep, "score")

    # Each round's pool and region are stored: both feed the next round several times over.
    pool, taken, gone, tier = stored(scored(first), "pool"), [], None, None
    while len(taken) < k:
        rows = pool.orderBy(F.desc("score"), "pid").limit(max(k, FEW + 1)).collect()
        if stats is not None:
            stats.rounds.append({"round": len(stats.rounds), "step": "peel", "gamma": taken[-1][1] if taken else None, "frontier": pool.count(), "pending": 0})
        if not rows:
            break
        top = rows[0].score
        rows = [r for r in rows if r.score == top]
        if taken and top < taken[-1][1]:
            tier = None
        tier = pool.where(F.col("score") == F.lit(top)) if tier is None else tier.union(pool.where(F.col("score") == F.lit(top)))
        best = pool.where(F.col("score") == F.lit(top))
        taken = sorted([*taken, *((r.pid, r.score) for r in rows)], key=lambda r: (-r[1], r[0]))
        if len(taken) >= k:
            break
        rest = pool.where(F.col("score") != F.lit(top))
        corners = [r[n] for r in rows for n in names] if len(rows) == 1 else best
        if constrained:
            fresh = skyline_within(points, d, corners, rest)
        else:
            gone = best.select("pid") if gone is None else gone.union(best.select("pid"))
            fresh = skyline(points.join(gone, "pid", "left_anti"), d)
        fresh = stored(fresh.join(rest.select("pid"), "pid", "left_anti").select(*points.columns), "region")
        pool = stored(rest.unionByName(scored(fresh)).coalesce(8), "pool") if fresh.take(1) else rest
    if len(taken) < k or strict:
        return taken[:k]
    gamma, last = taken[k - 1][1], taken[k - 1][0]
    known = pool.select("pid").union(F.broadcast(tier.select("pid")))
    corners = tier.where(F.col("score") == F.lit(gamma)).select(*names).distinct()
    under = skyline_corners(corners, d)
    tied = _under(d)
    if other is not None:
        least = other.join(F.broadcast(under), _under(d)).groupBy(*(f"y{i + 1}" for i in range(d))).agg(*(F.min(n).alias(f"m{i + 1}") for i, n in enumerate(names)))
        under = under.join(least, [f"y{i + 1}" for i in range(d)], "left")
        tied = reduce(and_, (F.col(f"m{i + 1}").isNull() | (F.col(n) <= F.col(f"m{i + 1}")) for i, n in enumerate(names)), tied)
    more = points.where(F.col("pid") < F.lit(last)).join(known, "pid", "left_anti").join(F.broadcast(under), tied, "left_semi")
    if more.take(1):
        ties = scored(more).where(F.col("score") == F.lit(gamma)).orderBy("pid").limit(k).collect()
        taken = sorted({*taken, *((r.pid, r.score) for r in ties)}, key=lambda r: (-r[1], r[0]))
    return taken[:k]


def _peel_counted(index: BlockIndex, first: DataFrame, k: int, size: int, stats: RunStats | None) -> list[tuple[int, int]] | None:
    """`_peel` by strict counts of a small catalog, the pool of scored points on the driver: a round reads the leaves that can hold
    what its tier alone dominated, and the leaves that these points meet. None if the pool or its pairs are too many for that."""
    leaf, names = catalog(index)[1], [f"x{i}" for i in range(index.d)]
    fresh = first.select("pid", "leaf", *(F.col(f"x{i + 1}").alias(n) for i, n in enumerate(names)))
    n = first.count()
    if n > SENT or n * int(leaf.cnt.sum()) > BATCH_PAIRS:
        return None
    pid, score, x, taken, fresh = np.zeros(0, np.int64), np.zeros(0, np.int64), None, [], fresh.toArrow()
    while True:
        if fresh.num_rows:
            more, order = np.stack([fresh.column(c).to_numpy() for c in names], 1), np.lexsort((fresh.column("pid").to_numpy(), fresh.column("leaf").to_numpy()))
            more = more[order]
            if stats is not None:
                stats.scored += len(more)
                for at in range(0, len(more), size):
                    log_reads(more[at : at + size].tolist(), index, stats)
            pid, x = np.concatenate((pid, fresh.column("pid").to_numpy()[order])), more if x is None else np.concatenate((x, more))
            score = np.concatenate((score, counted(more, index, leaf.ids, leaf.low, leaf.high, whole=True)[0]))
        if stats is not None:
            stats.rounds.append({"round": len(stats.rounds), "step": "peel", "gamma": taken[-1][1] if taken else None, "frontier": len(pid), "pending": 0})
        if not len(pid):
            return taken[:k]
        top = score == score.max()
        taken = sorted([*taken, *zip(pid[top].tolist(), score[top].tolist(), strict=True)], key=lambda r: (-r[1], r[0]))
        if len(taken) >= k:
            return taken[:k]
        corners, pid, score, x = x[top], pid[~top], score[~top], x[~top]
        fresh = under_alone(index, corners, x, leaf.ids, leaf.low, leaf.high)


def skyline_corners(corners: DataFrame, d: int) -> DataFrame:
    """The corners that no other corner dominates, as y1..yd: what lies under any of them lies under one of these."""
    return skyline(corners.coalesce(1), d).select(*(F.col(f"x{i + 1}").alias(f"y{i + 1}") for i in range(d)))


def _under(d: int):
    from ..functions.dominance import columns, dominates

    return dominates(columns("y", d), columns("x", d))


def _strict(points: DataFrame, agg: str, two_tables: bool) -> bool:
    """Whether a dominated point's score is always lower than its dominator's."""
    return not two_tables and (agg == "count" or agg == "sum" and not points.where("w <= 0").take(1))


def _raising(held: DataFrame, d: int, agg: str) -> DataFrame | None:
    """The rows that raise the count or sum of what dominates them; None where that isn't sure: for maxima and rounded sums."""
    if agg == "max" or agg == "sum" and held.schema["w"].dataType.typeName() in ("double", "float"):
        return None
    return (held.where("w > 0") if agg == "sum" else held).select(*(f"x{i + 1}" for i in range(d)))


def _answer(spark, taken, like: DataFrame) -> DataFrame:
    kind = like.schema["score"].dataType.simpleString()
    return spark.createDataFrame(taken, f"pid long, score {kind}")


def skyline_batch(index: BlockIndex, k: int, agg: str = "count", consumers: BlockIndex | None = None, constrained: bool = True, batch: int = BATCH, stats: RunStats | None = None) -> DataFrame:
    """The unscored skyline points in batches of `batch` along the curve, each batch in one descent."""
    points, other = index_points(index), consumers or index
    if agg == "count" and consumers is None and constrained and small(index) and numeric(index, catalog(index)[1].low, catalog(index)[1].high):
        taken = _peel_counted(index, skyline_indexed(index).persist(), k, batch, stats)
        if taken is not None:
            return points.sparkSession.createDataFrame(taken, "pid long, score long")
    score = partial(score_batch, index=other, agg=agg, stats=stats, size=batch)
    taken = _peel(points, skyline_indexed(index).persist(), index.d, k, score, constrained, _strict(points, agg, consumers is not None), stats, _raising(index_points(other), index.d, agg))
    return _answer(points.sparkSession, taken, score_batch(points.limit(0), other, agg))


def skyline_single(index: BlockIndex, k: int, agg: str = "count", consumers: BlockIndex | None = None, constrained: bool = True, stats: RunStats | None = None) -> DataFrame:
    """The baseline: a descent of its own for each skyline point."""
    return skyline_batch(index, k, agg, consumers, constrained, 1, stats)


def skyline_scan(points: DataFrame, d: int, k: int, agg: str = "count", consumers: DataFrame | None = None, mem_rows: int = 100_000, stats: RunStats | None = None) -> DataFrame:
    """Without any index: skylines by a filter pass, scores by scanning the rows against blocks of the batch."""
    points = points.persist()
    other = points if consumers is None else consumers

    def score(v: DataFrame) -> DataFrame:
        return score_scan(v, other, d, mem_rows, agg)

    taken = _peel(points, skyline_filtered(points, d).persist(), d, k, score, True, _strict(points, agg, consumers is not None), stats, _raising(other, d, agg))
    return _answer(points.sparkSession, taken, score(points.limit(0)))
