"""Bounds of candidates against counters, refined by replacing entries with their children.

`cands` holds live candidates (cand, level, cnt, a1..ad, b1..bd, lb, ub), `pend` the pairs of a candidate and a counter entry
that it may dominate in part, with both boxes. A candidate's lower bound is what it surely dominates, its upper bound adds
all pending counters. Both kinds of step are equi-joins on a parent id; nothing is compared outside such pairs.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.dominance import box_relation, columns
from ..plans.storage import stored
from .index import LEVEL_BITS, BlockIndex

VALUES = {"count": "cnt", "sum": "wsum", "max": "wmax"}


@dataclass
class RunStats:
    """Measures of a run: a row a round, and the log of entries read (round, role, level, id)."""

    rounds: list[dict] = field(default_factory=list)
    log: list[tuple[int, str, int, int]] = field(default_factory=list)
    scored: int = 0

    def accesses(self) -> int:
        return len(self.log)


@dataclass
class Frontier:
    cands: DataFrame
    pend: DataFrame
    d: int
    agg: str
    held: list[DataFrame] = field(default_factory=list)

    def gamma(self, k: int):
        """The k-th best sure value; an entry stands for cnt points. None while fewer than k points are sure of any."""
        need = k
        for r in self.cands.where("lb IS NOT NULL").orderBy(F.desc("lb")).select("lb", "cnt").limit(k).collect():
            need -= r.cnt
            if need <= 0:
                return r.lb
        return None

    def pruned(self, k: int) -> Frontier:
        gamma = self.gamma(k)
        if gamma is None:
            return self
        live = self.cands.where(F.col("ub") >= F.lit(gamma))
        pend = self.pend.where(F.col("c_ub") >= F.lit(gamma))
        return Frontier(live, pend, self.d, self.agg, self.held)

    def release(self) -> None:
        for df in self.held:
            df.unpersist()


def _join(base: Column, more: Column, agg: str) -> Column:
    if agg == "max":
        return F.greatest(base, more)
    return base + F.coalesce(more, F.lit(0))


def _classified(fresh: DataFrame, pairs: DataFrame, d: int, agg: str) -> Frontier:
    """fresh: candidates with `base` in place of bounds; pairs: candidate and counter boxes, not yet compared.

    Both results are stored: each feeds the next step twice, so plans left to grow would double every round."""
    rel = box_relation(columns("a", d), columns("b", d), columns("p", d), columns("q", d))
    pairs = pairs.withColumn("rel", rel).where("rel <> 'N'")
    pairs = stored(pairs, "frontier-pairs")
    gather = F.max if agg == "max" else F.sum
    sums = pairs.groupBy("cand").agg(gather(F.when(F.col("rel") == "F", F.col("val"))).alias("_f"), gather(F.when(F.col("rel") == "P", F.col("val"))).alias("_p"))
    cands = fresh.join(sums, "cand", "left")
    cands = stored(cands.withColumn("lb", _join(F.col("base"), F.col("_f"), agg)).withColumn("ub", _join(F.col("lb"), F.col("_p"), agg)).drop("base", "_f", "_p"), "frontier-cands")
    keys = ["cand", *(f"{c}{i + 1}" for c in "ab" for i in range(d))]
    pend = pairs.where("rel = 'P'").drop("rel", "c_ub").join(cands.select("cand", F.col("ub").alias("c_ub"), F.col("lb").alias("c_lb")), "cand")
    if agg == "max":
        pend = pend.where(F.col("c_lb").isNull() | (F.col("val") > F.col("c_lb")))
    return Frontier(cands, pend.select(*keys, "ctr", *(f"{c}{i + 1}" for c in "pq" for i in range(d)), "val", "c_ub"), d, agg)


def _boxes(entries: DataFrame, d: int, low: str, high: str) -> list[Column]:
    return [*(F.col(f"lo{i + 1}").alias(f"{low}{i + 1}") for i in range(d)), *(F.col(f"hi{i + 1}").alias(f"{high}{i + 1}") for i in range(d))]


def counters(entries: DataFrame, d: int, agg: str) -> DataFrame:
    return entries.select(F.col("id").alias("ctr"), F.col("parent").alias("t_parent"), *_boxes(entries, d, "p", "q"), F.col(VALUES[agg]).alias("val"))


def candidates(entries: DataFrame, d: int) -> DataFrame:
    return entries.select(F.col("id").alias("cand"), F.col("parent").alias("c_parent"), *_boxes(entries, d, "a", "b"), "cnt")


def _zero(agg: str, like: DataFrame) -> Column:
    kind = like.schema["val"].dataType
    return F.lit(None).cast(kind) if agg == "max" else F.lit(0).cast("decimal(38,0)" if agg == "sum" and "decimal" in kind.simpleString() else "long" if "int" in kind.simpleString() else kind)


def start(fresh: DataFrame, top: DataFrame, d: int, agg: str) -> Frontier:
    """Candidates (cand, cnt, a.., b..) against the at most `fanout` entries of a top level."""
    ctr = counters(top, d, agg)
    fresh = fresh.drop("c_parent").withColumn("base", _zero(agg, ctr))
    pairs = fresh.select("cand", *(f"{c}{i + 1}" for c in "ab" for i in range(d))).crossJoin(F.broadcast(ctr.drop("t_parent")))
    return _classified(fresh, pairs, d, agg)


def expand_candidates(f: Frontier, entries: DataFrame) -> Frontier:
    """Each candidate by its children in `entries`."""
    kids = candidates(entries, f.d)
    corners = [f"{c}{i + 1}" for c in "ab" for i in range(f.d)]
    fresh = f.cands.select(F.col("cand").alias("c_parent"), F.col("lb").alias("base")).join(kids, "c_parent").drop("c_parent")
    pairs = f.pend.drop("c_ub", *corners).withColumnRenamed("cand", "c_parent").join(kids.drop("cnt"), "c_parent").drop("c_parent")
    return _classified(fresh, pairs, f.d, f.agg)


def expand_counters(f: Frontier, entries: DataFrame) -> Frontier:
    """Each pending counter by its children in `entries`."""
    kids = counters(entries, f.d, f.agg)
    keep = ["cand", *(f"{c}{i + 1}" for c in "ab" for i in range(f.d))]
    pairs = f.pend.select(*keep, F.col("ctr").alias("t_parent")).join(kids, "t_parent").drop("t_parent")
    return _classified(f.cands.withColumn("base", F.col("lb")).drop("lb", "ub"), pairs, f.d, f.agg)


def level_of(ids: Column) -> Column:
    return F.shiftright(ids, LEVEL_BITS)


def score_batch(points: DataFrame, index: BlockIndex, agg: str = "count", stats: RunStats | None = None) -> DataFrame:
    """Exact values of points (pid, x1..xd) over an index: one descent for all, counters only."""
    d = index.d
    fresh = points.select(F.col("pid").alias("cand"), *(F.col(f"x{i + 1}").alias(f"{c}{i + 1}") for c in "ab" for i in range(d)), F.lit(1).cast("long").alias("cnt"))
    f = start(fresh, index.levels[-1], d, agg)
    for level in range(index.top - 1, -1, -1):
        if stats is not None:
            stats.log += [(len(stats.rounds), "counter", level + 1, r.ctr) for r in f.pend.select("ctr").distinct().collect()]
        f = expand_counters(f, index.levels[level])
    return f.cands.select(F.col("cand").alias("pid"), F.col("lb").alias("score"))


def bound_light(points: DataFrame, index: BlockIndex, agg: str = "count") -> DataFrame:
    """Upper bounds that read no leaf: a leaf box that may hold a dominated point counts in full."""
    d = index.d
    fresh = points.select(F.col("pid").alias("cand"), *(F.col(f"x{i + 1}").alias(f"{c}{i + 1}") for c in "ab" for i in range(d)), F.lit(1).cast("long").alias("cnt"))
    f = start(fresh, index.levels[-1], d, agg)
    for level in range(index.top - 1, 0, -1):
        f = expand_counters(f, index.levels[level])
    return f.cands.select(F.col("cand").alias("pid"), F.col("ub").alias("bound"))
