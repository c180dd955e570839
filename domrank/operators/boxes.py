"""The catalog of boxes on the driver: bounds refined level by level in numpy, points read by one Spark job.

A catalog has a row for `leaf_rows` points. While it is at most `MAX_BOXES` rows it is collected, like file statistics, and
searches decide on the driver which leaves to open and which pairs of leaves still matter; beyond that the same steps run as
joins (`frontier.py`). Bounds: a candidate's lower bound sums the entries it surely dominates, its upper bound adds those it
may dominate in part.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from decimal import Decimal

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.dominance import columns, dominates
from .counting import dyadic_scores
from .frontier import VALUES, RunStats
from .index import BlockIndex
from .leaf_counts import SENT, bounded, counted, numeric

MAX_BOXES = 200_000
#: Pairs of boxes that the driver holds at once.
MAX_PAIRS = 20_000_000
#: Corners that descend a catalog together.
CORNERS = 1024
#: Pairs of a batch's points and an index's points up to which the batch meets the index's boxes.
BATCH_PAIRS = 50_000_000_000
BELOW = float("-inf")
NO_WHOLE = -(1 << 63)


def _dominates(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return (a <= b).all(-1) & (a < b).any(-1)


def relation(e_low, e_high, f_low, f_high) -> tuple[np.ndarray, np.ndarray]:
    """(full, partial) masks of box pairs."""
    full = _dominates(e_high, f_low)
    return full, _dominates(e_low, f_high) & ~full


@dataclass
class Level:
    ids: np.ndarray
    parents: np.ndarray
    low: np.ndarray
    high: np.ndarray
    cnt: np.ndarray
    values: dict[str, np.ndarray]

    def children(self, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(position of the parent in ids, position of the child here)."""
        a, b = np.searchsorted(self.parents, ids, "left"), np.searchsorted(self.parents, ids, "right")
        n = b - a
        return np.repeat(np.arange(len(ids)), n), np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(a, n)


def exact(columns: list[list]) -> np.ndarray:
    """Columns as a matrix that compares as the values do: floats where none loses a digit, else whole numbers or objects."""
    columns = [[float(v) if isinstance(v, Decimal) and len(v.as_tuple().digits) <= 15 else v for v in c] for c in columns]
    whole = all(isinstance(v, int) for c in columns for v in c)
    if whole and all(-(1 << 62) < v < 1 << 62 for c in columns for v in c):
        kind = np.int64
    elif all(isinstance(v, float) or isinstance(v, int) and abs(v) <= 1 << 53 for c in columns for v in c):
        kind = np.float64
    else:
        kind = object
    out = np.empty((len(columns[0]) if columns else 0, len(columns)), kind)
    for i, c in enumerate(columns):
        out[:, i] = c
    return out


def catalog(index: BlockIndex) -> list[Level | None]:
    """Levels 1.. of an index as arrays (level 0 stays in Spark)."""
    kept = getattr(index, "_catalog", None)
    if kept is None:
        kept = [None]
        for entries in index.levels[1:]:
            rows = sorted(entries.collect(), key=lambda r: r.id)
            corner = lambda p, rows=rows: exact([[r[f"{p}{i + 1}"] for r in rows] for i in range(index.d)])
            values = {c: _values([r[c] for r in rows]) for c in VALUES.values()}
            kept.append(Level(np.array([r.id for r in rows], np.int64), np.array([r.parent for r in rows], np.int64), corner("lo"), corner("hi"), np.array([r.cnt for r in rows], np.int64), values))
        index._catalog = kept
    return kept


def _values(found: list) -> np.ndarray:
    """Whole numbers below 2^62 and floats as such, decimals as objects."""
    if all(isinstance(v, int) and abs(v) < 1 << 62 for v in found):
        return np.array(found, np.int64)
    return np.array(found, np.float64 if all(isinstance(v, float) for v in found) else object)


def small(*indexes: BlockIndex) -> bool:
    return all(getattr(i, "boxes", MAX_BOXES + 1) <= MAX_BOXES for i in indexes)


class TooManyPairs(Exception):
    """The pairs of boxes of a search outgrow the driver: the search goes on by joins."""


def _checked(pairs: int) -> None:
    if pairs > MAX_PAIRS:
        raise TooManyPairs(pairs)


class Boxes:
    """Live candidates of one level against counters of one level."""

    def __init__(self, index: BlockIndex, other: BlockIndex, agg: str):
        self.p, self.a, self.agg, self.value = catalog(index), catalog(other), agg, VALUES[agg]
        self.c, self.t = len(self.p) - 1, len(self.a) - 1
        n, m = len(self.p[-1].ids), len(self.a[-1].ids)
        self.cand, self.base = np.arange(n), self._unsure(n)
        self.pair_c, self.pair_t = np.repeat(np.arange(n), m), np.tile(np.arange(m), n)
        self._classify()

    def _unsure(self, n: int) -> np.ndarray:
        """Lower bounds before anything is compared: zero, and below any value for a maximum."""
        kind = self.a[1].values[self.value].dtype
        if self.agg != "max":
            return np.zeros(n, kind)
        return np.full(n, NO_WHOLE if kind == np.int64 else BELOW, kind)

    def unsure(self, value) -> bool:
        return self.agg == "max" and (value == NO_WHOLE or value == BELOW)

    def _classify(self) -> None:
        p, a = self.p[self.c], self.a[self.t]
        e, f = self.cand[self.pair_c], self.pair_t
        full, part = relation(p.low[e], p.high[e], a.low[f], a.high[f])
        values = a.values[self.value][f]
        self.lb, gather = self.base.copy(), np.maximum if self.agg == "max" else np.add
        gather.at(self.lb, self.pair_c[full], values[full])
        if self.agg == "max":
            part &= values > self.lb[self.pair_c]
        self.ub = self.lb.copy()
        gather.at(self.ub, self.pair_c[part], values[part])
        self.pair_c, self.pair_t = self.pair_c[part], self.pair_t[part]

    def keep(self, alive: np.ndarray) -> Boxes:
        place = np.cumsum(alive) - 1
        mine = alive[self.pair_c]
        self.pair_c, self.pair_t = place[self.pair_c[mine]], self.pair_t[mine]
        self.cand, self.lb, self.ub, self.base = self.cand[alive], self.lb[alive], self.ub[alive], self.base[alive]
        return self

    def gamma(self, k: int):
        order = np.argsort(self.lb, kind="stable")[::-1]
        reach = np.searchsorted(np.cumsum(self.p[self.c].cnt[self.cand[order]]), k)
        if reach >= len(order) or self.unsure(self.lb[order[reach]]):
            return BELOW
        return plain(self.lb[order[reach]])

    def part(self, chosen: np.ndarray) -> Boxes:
        twin = object.__new__(Boxes)
        twin.__dict__.update(self.__dict__)
        return twin.keep(chosen)

    def open_candidates(self) -> None:
        below = self.p[self.c - 1]
        parent, kid = below.children(self.p[self.c].ids[self.cand])
        by_parent = np.argsort(self.pair_c, kind="stable")
        starts, ends = np.searchsorted(self.pair_c[by_parent], parent, "left"), np.searchsorted(self.pair_c[by_parent], parent, "right")
        n = ends - starts
        _checked(int(n.sum()))
        at = by_parent[np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(starts, n)]
        self.pair_c, self.pair_t = np.repeat(np.arange(len(kid)), n), self.pair_t[at]
        self.base, self.cand, self.c = self.lb[parent], kid, self.c - 1
        self._classify()

    def open_counters(self) -> None:
        ids = self.a[self.t].ids[self.pair_t]
        parents = self.a[self.t - 1].parents
        _checked(int((np.searchsorted(parents, ids, "right") - np.searchsorted(parents, ids, "left")).sum()))
        which, kid = self.a[self.t - 1].children(ids)
        self.pair_c, self.pair_t, self.base, self.t = self.pair_c[which], kid, self.lb, self.t - 1
        self._classify()

    def read(self, stats: RunStats | None, role: str) -> None:
        if stats is not None:
            ids = self.p[self.c].ids[self.cand] if role == "candidate" else self.a[self.t].ids[np.unique(self.pair_t)]
            stats.log += [(len(stats.rounds), role, self.c if role == "candidate" else self.t, int(i)) for i in ids]


def plain(value):
    return value.item() if isinstance(value, np.generic) else value


def note(stats: RunStats | None, step: str, gamma, frontier: int, pending: int) -> None:
    if stats is not None:
        stats.rounds.append({"round": len(stats.rounds), "step": step, "gamma": None if gamma == BELOW else gamma, "frontier": int(frontier), "pending": int(pending)})


def point_scores(index: BlockIndex, other: BlockIndex, leaves: Boxes, gamma, k: int, stats: RunStats | None = None) -> list[tuple[int, object]]:
    """The k best points of the leaves in `leaves` (both sides at leaf level), exact.

    Points are first compared with the boxes of their leaf's pending counters, which raises the k-th sure score; what is
    left meets counter points in an equi-join on the counter's leaf."""
    d, agg, spark = index.d, leaves.agg, index.levels[0].sparkSession
    p, a = leaves.p[1], leaves.a[1]
    kind = value_kind(other, agg)
    leaves.read(stats, "candidate")
    if agg == "count" and numeric(index, p.low, p.high) and numeric(other, a.low, a.high) and int(p.cnt[leaves.cand].sum()) <= SENT:
        return _counted_points(index, other, leaves, gamma, k, stats)
    heads = spark.createDataFrame([(int(p.ids[c]), None if leaves.unsure(b) else lift(plain(b), kind)) for c, b in zip(leaves.cand, leaves.lb, strict=True)], f"parent long, base {kind}")
    pairs = spark.createDataFrame([(int(p.ids[leaves.cand[c]]), int(a.ids[t])) for c, t in zip(leaves.pair_c, leaves.pair_t, strict=True)], "parent long, ctr long")
    points = index.levels[0].select("parent", F.col("id").alias("pid"), *(F.col(f"lo{i + 1}").alias(f"a{i + 1}") for i in range(d))).join(F.broadcast(heads), "parent").persist()
    boxes = other.levels[1].select(F.col("id").alias("ctr"), *(F.col(f"{s}{i + 1}").alias(f"{t}{i + 1}") for s, t in (("lo", "p"), ("hi", "q")) for i in range(d)), F.col(VALUES[agg]).alias("val"))
    near = points.join(pairs.join(F.broadcast(boxes), "ctr"), "parent").where(dominates(columns("a", d), columns("q", d))).withColumn("sure", dominates(columns("a", d), columns("p", d))).persist()
    gather = F.max if agg == "max" else F.sum
    bounds = near.groupBy("pid").agg(gather(F.when(F.col("sure"), F.col("val"))).alias("_f"), gather(F.when(~F.col("sure"), F.col("val"))).alias("_p"))
    if agg == "max":
        lower, upper = F.greatest("base", F.col("_f").cast(kind)), F.greatest("base", F.col("_f").cast(kind), F.col("_p").cast(kind))
    else:
        lower = (F.col("base") + F.coalesce(F.col("_f").cast(kind), F.lit(0).cast(kind))).cast(kind)
        upper = (lower + F.coalesce(F.col("_p").cast(kind), F.lit(0).cast(kind))).cast(kind)
    bounded = points.join(bounds, "pid", "left").select("pid", lower.alias("lb"), upper.alias("ub")).persist()
    tops = [r.lb for r in bounded.where("lb IS NOT NULL").orderBy(F.desc("lb")).limit(k).select("lb").collect()]
    gamma = max(gamma, tops[k - 1]) if len(tops) >= k else gamma
    live = bounded if gamma == BELOW else bounded.where(F.col("ub") >= gamma)
    rest = near.where(~F.col("sure")).join(live.select("pid", "lb"), "pid")
    if agg == "max":
        rest = rest.where(F.col("lb").isNull() | (F.col("val") > F.col("lb")))
    if stats is not None:
        seen, n = rest.groupBy("ctr").agg(F.count("*").alias("n")).collect(), live.count()
        stats.log += [(len(stats.rounds), "counter", 1, r.ctr) for r in seen]
        stats.scored += n
        note(stats, "points", gamma, n, sum(r.n for r in seen))
    # Only leaves of pending pairs go into the join with their points.
    pending = spark.createDataFrame([(int(i),) for i in a.ids[np.unique(leaves.pair_t)]], "parent long")
    held = other.levels[0].join(F.broadcast(pending), "parent").select(F.col("parent").alias("ctr"), *(F.col(f"lo{i + 1}").alias(f"x{i + 1}") for i in range(d)), F.col(VALUES[agg]).alias("w0"))
    hits = rest.join(held, "ctr").where(dominates(columns("a", d), columns("x", d))).groupBy("pid").agg(gather("w0").alias("_h"))
    score = F.greatest("lb", F.col("_h").cast(kind)) if agg == "max" else F.col("lb") + F.coalesce(F.col("_h").cast(kind), F.lit(0).cast(kind))
    found = live.join(hits, "pid", "left").select("pid", score.alias("score")).where("score IS NOT NULL").orderBy(F.desc("score"), "pid").limit(k).collect()
    for df in (points, near, bounded):
        df.unpersist()
    return [(r.pid, r.score) for r in found]


def _counted_points(index: BlockIndex, other: BlockIndex, leaves: Boxes, gamma, k: int, stats: RunStats | None) -> list[tuple[int, int]]:
    """`point_scores` of counts, by the kernels of `leaf_counts`: a job over the leaves' points, and one over the pending leaves."""
    if not len(leaves.cand):
        return []
    p, a = leaves.p[1], leaves.a[1]
    order, by_leaf = np.argsort(leaves.cand, kind="stable"), np.argsort(leaves.pair_c, kind="stable")
    counts = np.bincount(leaves.pair_c, minlength=len(order))
    ends = np.cumsum(counts)
    near = np.concatenate([leaves.pair_t[by_leaf[ends[c] - counts[c] : ends[c]]] for c in order])
    starts = np.concatenate(([0], np.cumsum(counts[order])))
    pending, near = np.unique(near, return_inverse=True)
    low, high = a.low[pending], a.high[pending]
    found = bounded(index, p.ids[leaves.cand[order]], leaves.lb[order], starts, near.astype(np.int32), (low, high, a.cnt[pending]), gamma, k)
    pid, lb, ub = (found.column(c).to_numpy() for c in ("pid", "lb", "ub"))
    gamma = max(gamma, int(np.sort(lb)[-k])) if len(lb) >= k else gamma
    live = np.flatnonzero(ub >= gamma)
    points = np.stack([found.column(f"x{i}").to_numpy()[live] for i in range(index.d)], 1)
    open_ = np.flatnonzero(ub[live] > lb[live])
    hits, met = np.zeros(len(live), np.int64), np.zeros(len(pending), np.int64)
    if len(open_):
        hits[open_], met = counted(points[open_], other, a.ids[pending], low, high)
    if stats is not None:
        stats.log += [(len(stats.rounds), "counter", 1, int(i)) for i in a.ids[pending[met > 0]]]
        stats.scored += len(live)
        note(stats, "points", gamma, len(live), met.sum())
    score = lb[live] + hits
    best = np.lexsort((pid[live], -score))[:k]
    return list(zip(pid[live][best].tolist(), score[best].tolist(), strict=True))


def value_kind(index: BlockIndex, agg: str) -> str:
    """The type that scores are added up in: long, double, or a decimal of the weight's scale."""
    kind = index.levels[0].schema[VALUES[agg]].dataType
    if kind.typeName() == "decimal":
        return f"decimal(38,{kind.scale})"
    return "double" if kind.typeName() in ("double", "float") else "long"


def lift(value, kind: str):
    return Decimal(value) if kind.startswith("decimal") else float(value) if kind == "double" else int(value)


def score_small(points: DataFrame, index: BlockIndex, agg: str = "count") -> DataFrame:
    """(pid, score) of a small batch of points against an index whose catalog is small: one job, partial leaves only."""
    d = index.d
    boxes = index.levels[1].select(F.col("id").alias("ctr"), *(F.col(f"{s}{i + 1}").alias(f"{t}{i + 1}") for s, t in (("lo", "p"), ("hi", "q")) for i in range(d)), F.col(VALUES[agg]).alias("val"))
    near = points.select("pid", *(F.col(f"x{i + 1}").alias(f"a{i + 1}") for i in range(d))).join(F.broadcast(boxes), dominates(columns("a", d), columns("q", d))).withColumn("sure", dominates(columns("a", d), columns("p", d)))
    held = index.levels[0].select(F.col("parent").alias("ctr"), *(F.col(f"lo{i + 1}").alias(f"x{i + 1}") for i in range(d)), F.col(VALUES[agg]).alias("w0"))
    part = near.where(~F.col("sure")).drop("val").join(held, "ctr").where(dominates(columns("a", d), columns("x", d))).select("pid", F.col("w0").alias("val"))
    gather = F.max if agg == "max" else F.sum
    scores = near.where("sure").select("pid", "val").union(part).groupBy("pid").agg(gather("val").alias("score"))
    out = points.select("pid").join(scores, "pid", "left")
    return out if agg == "max" else out.withColumn("score", F.coalesce("score", F.lit(0).cast(scores.schema["score"].dataType)))


def score_points(points: DataFrame, index: BlockIndex, agg: str = "count", max_pairs: int = BATCH_PAIRS) -> DataFrame:
    """(pid, score) of a batch of any size: a large one (not for a maximum) by dyadic counting over the index's points."""
    points = points.persist()
    held = int(catalog(index)[1].cnt.sum()) if small(index) else index.levels[0].count()
    if agg == "max" or points.count() * held <= max_pairs:
        return score_small(points, index, agg)
    held = index.levels[0].select(*(F.col(f"lo{i + 1}").alias(f"x{i + 1}") for i in range(index.d)), F.col("wsum").alias("w"))
    return dyadic_scores(points, index.d, held, agg)


def score_all(points: DataFrame, d: int, make: Callable[[], BlockIndex], agg: str = "count", max_pairs: int = BATCH_PAIRS) -> DataFrame:
    """(pid, score) of all points of a table by the index of these points that `make` gives. Beyond `max_pairs` (not for a
    maximum) they are counted among themselves, without an index."""
    n = points.count()
    return score_small(points, make(), agg) if agg == "max" or n * n <= max_pairs else dyadic_scores(points, d, agg=agg)


def light_bounds(low: np.ndarray, other: list[Level | None], agg: str = "count", stats: RunStats | None = None, leaves: bool = False) -> np.ndarray:
    """Upper bounds of lower corners that read no leaf: what a corner may dominate in part counts in full.

    Corners descend the catalog together, a level at a time; a node is read where a corner may dominate it in part, and
    with `leaves` the leaves that an exact bound would read are noted as well."""
    parts = [_descended(low[at : at + CORNERS], other, agg, stats, leaves) for at in range(0, len(low), CORNERS)]
    return np.concatenate(parts) if parts else np.zeros(0, other[1].values[VALUES[agg]].dtype)


def _descended(low: np.ndarray, other: list[Level | None], agg: str, stats: RunStats | None, leaves: bool) -> np.ndarray:
    level, gather, kind = len(other) - 1, np.maximum if agg == "max" else np.add, other[1].values[VALUES[agg]].dtype
    total = np.full(len(low), (NO_WHOLE if kind == np.int64 else BELOW) if agg == "max" else 0, kind)
    m = len(other[level].ids)
    row, node = np.repeat(np.arange(len(low)), m), np.tile(np.arange(m), len(low))
    while True:
        a = other[level]
        full, part = relation(low[row], low[row], a.low[node], a.high[node])
        counts = full | part if level == 1 else full
        gather.at(total, row[counts], a.values[VALUES[agg]][node[counts]])
        row, node = row[part], node[part]
        if stats is not None and (level > 1 or leaves):
            stats.log += [(len(stats.rounds), "counter", level, int(i)) for i in a.ids[np.unique(node)]]
        if level == 1:
            return total
        which, node = other[level - 1].children(a.ids[node])
        row, level = row[which], level - 1


def log_reads(rows: list, index: BlockIndex, stats: RunStats) -> None:
    """Note the nodes that one descent for the exact scores of a batch of points reads."""
    levels = catalog(index)
    for at in range(0, len(rows), CORNERS):
        low = exact([[r[i] for r in rows[at : at + CORNERS]] for i in range(index.d)])
        light_bounds(low, levels, stats=stats, leaves=True)
