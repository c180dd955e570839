"""One call for every search: choice of method, variants, ranks, payload."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.analytic import p_partial, tree_shape
from ..operators.counting import dyadic_scores, grouped_scores, nested_loop_scores
from ..operators.frontier import RunStats
from ..operators.grid import grid_topk
from ..operators.index import BlockIndex, build_index
from ..operators import search_boxes, search_guided, traverse
from ..operators.boxes import TooManyPairs, small
from ..operators.search_skyline import skyline_batch, skyline_scan, skyline_single
from ..points import to_points
from ..spec import DominanceSpec

PAIR_BUDGET = 1_000_000_000
PEND_BUDGET = 5_000_000_000
INDEXED = ("skyline_single", "skyline_batch", "guided_exact", "guided_light", "traverse_bound", "traverse_level", "bulk_traverse")


def choose(n: int, d: int, leaf_rows: int, fanout: int) -> str:
    """By size and the cost model: all pairs when few, the level traversal while its predicted pairs fit, else the grid."""
    if n * n <= PAIR_BUDGET:
        return "nested_loop"
    shape = tree_shape(n, max(2, leaf_rows), d)
    side = shape[0][2]
    pend = (n / leaf_rows) ** 2 * p_partial(side, side, d)
    return "dyadic" if d <= 2 else "traverse_level" if pend <= PEND_BUDGET and d <= 5 else "grid"


def _weights_checked(points: DataFrame) -> None:
    if points.where("w < 0").take(1):
        raise ValueError("a sum needs weights of zero or more")


def topk_points(points: DataFrame, d: int, k: int, method: str = "auto", agg: str = "count", consumers: DataFrame | None = None, index: BlockIndex | None = None, consumer_index: BlockIndex | None = None, leaf_rows: int = 65536, fanout: int = 256, stats: RunStats | None = None, route: str = "auto", **opts) -> DataFrame:
    """(rank, pid, score) of the k best points, by (score desc, pid). `route`: "joined" keeps even a small catalog in Spark."""
    if k <= 0:
        return _ranked(points.select("pid", F.lit(0).cast("long").alias("score")).limit(0))
    if agg == "sum":
        _weights_checked(points if consumers is None else consumers)
    if method == "auto":
        method = choose(points.count(), d, leaf_rows, fanout)
        if method == "dyadic" and agg == "max":
            method = "traverse_level"
    if method == "nested_loop":
        whole = nested_loop_scores(points, d, consumers, agg)
        return _ranked(whole.where("score IS NOT NULL").orderBy(F.desc("score"), "pid").limit(k))
    if method == "dyadic":
        return _ranked(dyadic_scores(points, d, consumers, agg).orderBy(F.desc("score"), "pid").limit(k))
    if method not in (*INDEXED, "grid", "skyline_scan"):
        raise ValueError(f"unknown method {method}")
    if not points.take(1):
        return _ranked(points.select("pid", F.lit(0).cast("long").alias("score")))
    if consumers is not None and not consumers.take(1):
        return _ranked(points.orderBy("pid").limit(0 if agg == "max" else k).select("pid", F.lit(0).cast("long").alias("score")))
    if method == "grid":
        return _ranked(grid_topk(points, d, k, agg=agg, consumers=consumers, **opts))
    if method == "skyline_scan":
        return _ranked(skyline_scan(points, d, k, agg, consumers, stats=stats, **opts))
    index = index or build_index(points, d, leaf_rows, fanout)
    other = consumer_index
    if consumers is not None and other is None:
        other = build_index(consumers, d, leaf_rows, fanout)
    args = {"agg": agg, "stats": stats, "consumers": other, **opts}
    if method == "skyline_single":
        return _ranked(skyline_single(index, k, **args))
    if method == "skyline_batch":
        return _ranked(skyline_batch(index, k, **args))
    if route != "joined" and small(index, other or index):
        try:
            return _ranked(_searched(search_boxes.guided, search_boxes, method, index, k, args))
        except TooManyPairs:
            if stats is not None:
                stats.rounds.clear()
                stats.log.clear()
    return _ranked(_searched(search_guided.guided, traverse, method, index, k, args))


def _searched(guided, traversals, method: str, index: BlockIndex, k: int, args: dict) -> DataFrame:
    """A search over the catalog on the driver, or over the same tables by joins."""
    if method == "guided_exact":
        return guided(index, k, "exact", **args)
    if method == "guided_light":
        return guided(index, k, "light", **{"pruner": True, "lazy": True, **args})
    if method == "traverse_bound":
        return traversals.traverse_bound(index, k, **args)
    return traversals.traverse_level(index, k, **args)


def _ranked(found: DataFrame) -> DataFrame:
    """k rows at most reach this window."""
    return found.select(F.row_number().over(Window.orderBy(F.desc_nulls_last("score"), "pid")).alias("rank"), "pid", "score")


def topk(df: DataFrame, spec: DominanceSpec, k: int, method: str = "auto", consumers: DataFrame | None = None, consumer_spec: DominanceSpec | None = None, **opts) -> DataFrame:
    """The k best rows of a table; with `consumers`, rows are scored on the other table. Payload columns are joined last."""
    points = to_points(df, spec).persist()
    others = None if consumers is None else to_points(consumers, consumer_spec or spec).persist()
    agg = spec.agg
    if agg == "min":
        low, high = spec.domain or (0, 1)
        flip = lambda p: p.withColumn("w", F.lit(low + high) - F.col("w"))
        found = topk_points(flip(points), spec.d, k, method, "max", None if others is None else flip(others), **opts)
        found = found.withColumn("score", F.lit(low + high) - F.col("score"))
    else:
        found = topk_points(points, spec.d, k, method, agg, others, **opts)
    if spec.keep and spec.id_col:
        return F.broadcast(found).join(df.select(F.col(spec.id_col).cast("long").alias("pid"), *spec.keep), "pid").select("rank", "pid", "score", *spec.keep)
    return found


def topk_grouped(points: DataFrame, d: int, k: int, by: str, slices: int = 32) -> DataFrame:
    """(by, rank, pid, score) of the k best of each group, all groups in one job."""
    order = Window.partitionBy(by).orderBy(F.desc("score"), "pid")
    return grouped_scores(points, d, by, slices).withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select(by, "rank", "pid", "score")


def top_dominating(spec: DominanceSpec, k: int, **opts):
    """For DataFrame.transform."""
    return lambda df: topk(df, spec, k, **opts)


def explain_topk(points: DataFrame, d: int, k: int, **opts) -> dict:
    """Method, rounds, entries read, largest frontier and pairs of a run."""
    stats = RunStats()
    n = points.count()
    method = opts.pop("method", "auto")
    method = choose(n, d, opts.get("leaf_rows", 65536), opts.get("fanout", 256)) if method == "auto" else method
    topk_points(points, d, k, method, stats=stats, **opts).collect()
    return {"method": method, "n": n, "rounds": len(stats.rounds), "reads": stats.accesses(), "frontier": max((r["frontier"] for r in stats.rounds), default=0), "pairs": max((r["pending"] for r in stats.rounds), default=0), "height": math.ceil(math.log(max(n, 2), opts.get("fanout", 256)))}
