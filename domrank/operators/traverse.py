"""Lazy-bound traversals: by level (all entries of the highest level at once) or by the highest upper bound, in waves."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.storage import stored
from .frontier import Frontier, RunStats, candidates, expand_candidates, expand_counters, start
from .index import BlockIndex


def _noted(f: Frontier, k: int, stats: RunStats | None, what: str) -> Frontier:
    f = f.pruned(k)
    if stats is not None:
        stats.rounds.append({"round": len(stats.rounds), "step": what, "gamma": f.gamma(k), "frontier": f.cands.count(), "pending": f.pend.count()})
    return f


def _read(f: Frontier, stats: RunStats | None, role: str, level: int) -> None:
    if stats is not None:
        ids = f.cands.select(F.col("cand").alias("i")) if role == "candidate" else f.pend.select(F.col("ctr").alias("i")).distinct()
        stats.log += [(len(stats.rounds), role, level, r.i) for r in ids.collect()]


def ranked(f: Frontier, k: int) -> DataFrame:
    return f.cands.where("lb IS NOT NULL").orderBy(F.desc("lb"), "cand").limit(k).select(F.col("cand").alias("pid"), F.col("lb").alias("score"))


def traverse_level(index: BlockIndex, k: int, agg: str = "count", consumers: BlockIndex | None = None, stats: RunStats | None = None) -> DataFrame:
    """(pid, score) of the k best: every round opens a whole level on both sides, candidates first, and prunes after each."""
    other = consumers or index
    f = _noted(start(candidates(index.levels[-1], index.d), other.levels[-1], index.d, agg), k, stats, "start")
    c, t = index.top, other.top
    while c or t:
        if c >= t and c:
            _read(f, stats, "candidate", c)
            c -= 1
            f = _noted(expand_candidates(f, index.levels[c]), k, stats, f"candidates {c}")
        else:
            _read(f, stats, "counter", t)
            t -= 1
            f = _noted(expand_counters(f, other.levels[t]), k, stats, f"counters {t}")
    return ranked(f, k)


def traverse_bound(index: BlockIndex, k: int, agg: str = "count", wave: int = 16, consumers: BlockIndex | None = None, stats: RunStats | None = None) -> DataFrame:
    """The same answer, opening only the `wave` unresolved candidates with the highest upper bounds in a round."""
    other, d = consumers or index, index.d
    tables: dict[tuple[int, int], Frontier] = {(index.top, other.top): start(candidates(index.levels[-1], d), other.levels[-1], d, agg)}
    gamma = None
    while True:
        rows = []
        for (c, t), f in tables.items():
            rows += [(r.lb, r.cnt) for r in f.cands.where("lb IS NOT NULL").orderBy(F.desc("lb")).limit(k).select("lb", "cnt").collect()]
        need = k
        for lb, cnt in sorted(rows, key=lambda r: r[0], reverse=True):
            need -= cnt
            if need <= 0:
                gamma = lb if gamma is None else max(gamma, lb)
                break
        tops, live = [], 0
        for key, f in list(tables.items()):
            if gamma is not None:
                f = Frontier(f.cands.where(F.col("ub") >= F.lit(gamma)), f.pend.where(F.col("c_ub") >= F.lit(gamma)), d, agg, f.held)
            tables[key] = f
            if key != (0, 0):
                tops += [(r.ub, key, r.cand) for r in f.cands.orderBy(F.desc_nulls_last("ub")).limit(wave if key[0] else wave * 64).select("ub", "cand").collect()]
            live += f.cands.count() if stats is not None else 0
        if stats is not None:
            stats.rounds.append({"round": len(stats.rounds), "step": "wave", "gamma": gamma, "frontier": live, "pending": sum(f.pend.count() for f in tables.values())})
        tops = sorted((x for x in tops if x[0] is not None), key=lambda x: (x[0], -x[2]), reverse=True)[: wave * (1 if any(x[1][0] for x in tops) else 64)]
        if not tops:
            break
        for key in {x[1] for x in tops}:
            c, t = key
            ids = [x[2] for x in tops if x[1] == key]
            f, chosen = tables[key], F.col("cand").isin(ids)
            part = Frontier(f.cands.where(chosen), f.pend.where(chosen), d, agg, [])
            rest = Frontier(f.cands.where(~chosen), f.pend.where(~chosen), d, agg, f.held)
            if c >= t and c:
                _read(part, stats, "candidate", c)
                opened, to = expand_candidates(part, index.levels[c - 1]), (c - 1, t)
            else:
                _read(part, stats, "counter", t)
                opened, to = expand_counters(part, other.levels[t - 1]), (c, t - 1)
            tables[key] = rest
            if to in tables:
                old = tables[to]
                opened = Frontier(stored(old.cands.unionByName(opened.cands), "wave-cands"), stored(old.pend.unionByName(opened.pend), "wave-pend"), d, agg, old.held + opened.held)
            tables[to] = opened
    return ranked(tables[(0, 0)], k)
