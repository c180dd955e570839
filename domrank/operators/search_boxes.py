"""Searches over a small catalog: decisions on the driver, points in Spark.

`traverse_level` opens a whole level at a time; `traverse_bound` the `wave` candidates with the highest upper bounds;
`guided` is best-first by bounds that are computed in full when a box is met. Leaf candidates wait until no box above the
threshold is left or a wave is full, and are then read by one job.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .boxes import BELOW, Boxes, _checked, catalog, light_bounds, note, point_scores, score_small, value_kind
from .frontier import RunStats
from .index import BlockIndex
from .leaf_counts import counted, numeric

#: Corners of a level that are scored together, along the curve.
CORNERS = 8192
#: Pairs of a leaf's points and pending boxes up to which points are read before corners are scored.
CORNER_PAIRS = 20_000_000


def _frame(index: BlockIndex, other: BlockIndex, agg: str, best: list) -> DataFrame:
    return index.levels[0].sparkSession.createDataFrame(best, f"pid long, score {value_kind(other, agg)}")


def _merged(best: list, more: list, k: int) -> list:
    return sorted(best + more, key=lambda r: (-r[1], r[0]))[:k]


def _seeded(index: BlockIndex, other: BlockIndex, leaves: Boxes, gamma, k: int) -> float:
    """A better threshold before all live leaves are read: the k-th score of the points of the most promising ones, those with
    the highest middle of their bounds."""
    if leaves.agg == "max" or len(leaves.cand) < 8:
        return gamma
    order = np.argsort(leaves.lb + leaves.ub, kind="stable")[::-1]
    few = int(np.searchsorted(np.cumsum(leaves.p[1].cnt[leaves.cand[order]]), k)) + 1
    if few * 4 > len(order):
        return gamma
    chosen = np.zeros(len(leaves.cand), bool)
    chosen[order[:few]] = True
    best = point_scores(index, other, leaves.part(chosen), gamma, k)
    return max(gamma, best[k - 1][1]) if len(best) >= k else gamma


def _cornered(index: BlockIndex, other: BlockIndex, leaves: Boxes, gamma, k: int) -> float:
    """Drops leaves whose lower corner scores less than the threshold, which a point of the leaf can't exceed: exact scores of
    corners, of higher boxes first. The points of the best corners raise the threshold before the last leaves are dropped.
    Taken where points would meet more than CORNER_PAIRS boxes, and not in runs with an access log, which cost the plain order."""
    p, waiting = leaves.p, True
    for level in range(len(p) - 1, 0, -1):
        if int(p[1].cnt[leaves.cand][leaves.pair_c].sum()) <= CORNER_PAIRS:
            break
        box = np.asarray(leaves.cand)
        for up in range(1, level):
            box = np.searchsorted(p[up + 1].ids, p[up].parents[box])
        rows = np.unique(box)
        ids = index.levels[level].sparkSession.createDataFrame([(int(i),) for i in p[level].ids[rows]], "id long")
        corners = index.levels[level].join(F.broadcast(ids), "id").select(F.col("id").alias("pid"), *(F.col(f"lo{i + 1}").alias(f"x{i + 1}") for i in range(index.d)))
        got = {r.pid: r.score for r in score_small(corners, other, leaves.agg).collect()}
        reach = np.array([BELOW if got[i] is None else got[i] for i in p[level].ids[box].tolist()], object)
        if waiting and level <= 2:
            waiting, order = False, np.argsort(reach, kind="stable")[::-1]
            few = int(np.searchsorted(np.cumsum(p[1].cnt[leaves.cand[order]]), k)) + 8
            chosen = np.zeros(len(order), bool)
            chosen[order[:few]] = True
            best = point_scores(index, other, leaves.part(chosen), gamma, k)
            gamma = max(gamma, best[k - 1][1]) if len(best) >= k else gamma
        leaves.keep((reach >= gamma).astype(bool))
    return gamma


def traverse_level(index: BlockIndex, k: int, agg: str = "count", consumers: BlockIndex | None = None, stats: RunStats | None = None) -> DataFrame:
    other = consumers or index
    state, gamma = Boxes(index, other, agg), BELOW
    while True:
        gamma = max(gamma, state.gamma(k))
        state.keep(state.ub >= gamma)
        note(stats, f"levels {state.c}, {state.t}", gamma, len(state.cand), len(state.pair_c))
        if state.c == 1 and state.t == 1:
            gamma = _seeded(index, other, state, gamma, k)
            state.keep(state.ub >= gamma)
            gamma = gamma if stats is not None else _cornered(index, other, state, gamma, k)
            return _frame(index, other, agg, point_scores(index, other, state, gamma, k, stats))
        if state.c >= state.t and state.c > 1:
            state.read(stats, "candidate")
            state.open_candidates()
        else:
            state.read(stats, "counter")
            state.open_counters()


def traverse_bound(index: BlockIndex, k: int, agg: str = "count", wave: int = 16, consumers: BlockIndex | None = None, stats: RunStats | None = None) -> DataFrame:
    other = consumers or index
    states, best, gamma = [Boxes(index, other, agg)], [], BELOW
    while states:
        sure = [s.gamma(k) for s in states]
        gamma = max([gamma, *sure, *([best[k - 1][1]] if len(best) >= k else [])])
        states = [s for s in (s.keep(s.ub >= gamma) for s in states) if len(s.cand)]
        note(stats, "wave", gamma, sum(len(s.cand) for s in states) + len(best), sum(len(s.pair_c) for s in states))
        if not states:
            break
        tops = np.sort(np.concatenate([s.ub for s in states]))[::-1]
        cut = tops[min(wave, len(tops)) - 1]
        fresh = []
        for s in states:
            chosen = s.ub >= cut
            if not chosen.any():
                fresh.append(s)
                continue
            opened = s.part(chosen)
            if not chosen.all():
                fresh.append(s.keep(~chosen))
            if opened.c > 1 and opened.c >= opened.t:
                opened.read(stats, "candidate")
                opened.open_candidates()
            elif opened.t > 1:
                opened.read(stats, "counter")
                opened.open_counters()
            else:
                best = _merged(best, point_scores(index, other, opened, gamma, k, stats), k)
                wave *= 2  # each such step is a job: where little is pruned, their number stays logarithmic
                continue
            fresh.append(opened)
        states = fresh
    return _frame(index, other, agg, best)


def _opened(index: BlockIndex, other: BlockIndex, agg: str, leaves: np.ndarray) -> Boxes:
    """Leaves against all leaves of the other side, by their boxes."""
    state = object.__new__(Boxes)
    state.p, state.a, state.agg, state.value = catalog(index), catalog(other), agg, "cnt" if agg == "count" else "wsum" if agg == "sum" else "wmax"
    state.c = state.t = 1
    n, m = len(leaves), len(state.a[1].ids)
    _checked(n * m)
    state.cand, state.base = leaves, state._unsure(n)
    state.pair_c, state.pair_t = np.repeat(np.arange(n), m), np.tile(np.arange(m), n)
    state._classify()
    return state


def guided(index: BlockIndex, k: int, bound: str = "exact", pruner: bool = False, lazy: bool = False, batch: int = 64, wave: int = 16, agg: str = "count", consumers: BlockIndex | None = None, stats: RunStats | None = None) -> DataFrame:
    """`pruner`: boxes under a loser's corner are dropped (strictly monotone scores only: not for max or two tables);
    `lazy`: leaves wait until `batch` of them are read together."""
    other, levels = consumers or index, catalog(index)
    pruner = pruner and agg != "max" and consumers is None
    d = index.d
    best, losers, waiting = [], np.zeros((0, d)), np.zeros(0, np.int64)
    counts = agg == "count" and all(numeric(i, *(a for level in catalog(i)[1:] for a in (level.low, level.high))) for i in (index, other))
    scored: dict[int, np.ndarray] = {}

    def corner_counts(level: int, rows: np.ndarray) -> np.ndarray:
        """Exact counts of corners: with those of a level that are asked for, one job counts for their neighbours as well."""
        known, leaf = scored.setdefault(level, np.full(len(levels[level].ids), -1)), catalog(other)[1]
        for block in np.unique(rows[known[rows] < 0] // CORNERS).tolist():
            some = slice(block * CORNERS, (block + 1) * CORNERS)
            known[some] = counted(levels[level].low[some], other, leaf.ids, leaf.low, leaf.high, whole=True)[0]
        return known[rows]

    def bounds(level: int, rows: np.ndarray) -> np.ndarray:
        low = levels[level].low[rows]
        if bound == "light":
            return light_bounds(low, catalog(other), agg, stats)
        if stats is not None:
            light_bounds(low, catalog(other), stats=stats, leaves=True)
        if counts:
            return corner_counts(level, rows)
        ids = levels[level].ids[rows].tolist()
        corners = index.levels[level].where(F.col("id").isin(ids)).select(F.col("id").alias("pid"), *(F.col(f"lo{i + 1}").alias(f"x{i + 1}") for i in range(d)))
        got = {r.pid: r.score for r in score_small(corners, other, agg).collect()}
        return np.array([BELOW if got[i] is None else got[i] for i in ids])

    def live(level: int, rows: np.ndarray) -> np.ndarray:
        if not len(losers):
            return rows
        low = levels[level].low[rows]
        under = (losers[None] <= low[:, None]).all(2) & (losers[None] < low[:, None]).any(2)
        return rows[~under.any(1)]

    def count(rows: np.ndarray) -> None:
        nonlocal best, losers
        best = _merged(best, point_scores(index, other, _opened(index, other, agg, rows), gamma(), k, stats), k)
        if pruner and len(best) == k:
            leaf = levels[1]
            reach = light_bounds(leaf.low, catalog(other), agg)
            losers = leaf.high[np.flatnonzero(reach < gamma())[:256]]

    def gamma():
        return best[k - 1][1] if len(best) >= k else BELOW

    top = len(levels) - 1
    rows = np.arange(len(levels[top].ids))
    heap = [(u, top, r) for u, r in zip(bounds(top, rows).tolist(), rows.tolist(), strict=True)]
    while heap or len(waiting):
        heap = sorted((h for h in heap if h[0] >= gamma()), reverse=True)
        note(stats, "wave", gamma(), len(heap) + len(waiting), 0)
        taken, heap = heap[:wave], heap[wave:]
        for level in sorted({t[1] for t in taken}, reverse=True):
            mine = np.array([t[2] for t in taken if t[1] == level], np.int64)
            if level == 1:
                waiting = np.concatenate((waiting, mine))
                continue
            if stats is not None:
                stats.log += [(len(stats.rounds), "candidate", level, int(levels[level].ids[i])) for i in mine]
            _, kids = levels[level - 1].children(levels[level].ids[mine])
            kids = live(level - 1, kids)
            heap += [(u, level - 1, r) for u, r in zip(bounds(level - 1, kids).tolist(), kids.tolist(), strict=True)]
        if len(waiting) and (not lazy or not taken or len(waiting) >= batch or len(best) < k):
            count(live(1, waiting) if lazy else waiting)
            waiting = np.zeros(0, np.int64)
    return _frame(index, other, agg, best)
