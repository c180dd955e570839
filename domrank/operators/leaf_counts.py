"""Counts of points against the leaves of an index, in numpy where the rows lie.

A batch of points is first bounded by the boxes of the counter leaves, in the tasks that read the points; what may still win is
sent to the tasks that read the counter leaves, and each of these counts its own rows. Nothing is joined and no pair of a point
and a box leaves a task. Coordinates are whole or floating numbers; other kinds, sums and maxima go by joins (`boxes.py`)."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .index import BlockIndex
from .skyline import skyline_rows

#: Comparisons that a task holds at once.
CELLS = 2_000_000
#: Leaves that are named in a filter; of more, tasks drop the rows of others themselves.
NAMED = 4096
#: Points that are sent to every task.
SENT = 2_000_000
#: Counts that every task sends to the driver; more are put together by a shuffle.
GATHERED = 16384
NUMBERS = ("byte", "short", "integer", "long", "float", "double")


def numeric(index: BlockIndex, *arrays: np.ndarray) -> bool:
    """Whether numpy compares the coordinates of an index and of its boxes as Spark does."""
    kinds = index.levels[0].schema
    return all(kinds[f"lo{i + 1}"].dataType.typeName() in NUMBERS for i in range(index.d)) and all(a.dtype != object for a in arrays)


def coordinates(index: BlockIndex) -> str:
    """The type that a matrix of an index's coordinates has."""
    return "double" if any(index.levels[0].schema[f"lo{i + 1}"].dataType.typeName() in ("float", "double") for i in range(index.d)) else "long"


def _over(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Which rows of x dominate which rows of y."""
    covers, better = np.ones((len(x), len(y)), bool), np.zeros((len(x), len(y)), bool)
    for i in range(x.shape[1]):
        covers &= x[:, i, None] <= y[None, :, i]
        better |= x[:, i, None] < y[None, :, i]
    return covers & better


def _steps(n: int, m: int):
    size = max(1, CELLS // max(1, m))
    return (slice(at, at + size) for at in range(0, n, size))


def _matrix(batch: pa.RecordBatch, first: int) -> np.ndarray:
    columns = [batch.column(i).to_numpy(zero_copy_only=False) for i in range(first, batch.num_columns)]
    return np.stack([c if c.dtype == np.float64 else c.astype(np.float64 if c.dtype == np.float32 else np.int64) for c in columns], 1)


def _by_leaf(batch: pa.RecordBatch, ids: np.ndarray):
    """(position of the leaf in ids, positions of its rows) for each of `ids` that has rows in a batch."""
    parent = batch.column(0).to_numpy()
    at = np.minimum(np.searchsorted(ids, parent), len(ids) - 1)
    mine = np.flatnonzero(ids[at] == parent)
    order = mine[np.argsort(at[mine], kind="stable")]
    heads = np.flatnonzero(np.diff(at[order], prepend=-1))
    return [(int(at[rows[0]]), rows) for rows in np.split(order, heads[1:]) if len(rows)]


def _rows(index: BlockIndex, ids: np.ndarray, *more: str) -> DataFrame:
    points = index.levels[0]
    if len(ids) <= NAMED:
        points = points.where(F.expr(f"parent IN ({', '.join(map(str, ids.tolist()))})"))
    return points.select("parent", *more, *(f"lo{i + 1}" for i in range(index.d)))


def bounded(index: BlockIndex, ids: np.ndarray, base: np.ndarray, starts: np.ndarray, near: np.ndarray, boxes: tuple[np.ndarray, np.ndarray, np.ndarray], gamma: float, k: int) -> pa.Table:
    """(pid, lb, ub, x0..) of the points of the leaves `ids` (rising) that may be among the k best: a leaf's pending counters are
    near[starts[i]:starts[i + 1]], rows of `boxes` (low, high, count). A task also drops what its own k best lower bounds beat."""
    low, high, cnt = boxes[0], boxes[1], boxes[2].astype(np.float64)  # counts below 2^53

    def run(batches):
        floor, best = gamma, np.zeros(0, np.int64)
        for batch in batches:
            pid, x, out = batch.column(1).to_numpy(), _matrix(batch, 2), []
            for c, rows in _by_leaf(batch, ids):
                t = near[starts[c] : starts[c + 1]]
                for step in _steps(len(rows), len(t)):
                    some = rows[step]
                    lb = base[c] + (_over(x[some], low[t]) @ cnt[t]).astype(np.int64)
                    ub = base[c] + (_over(x[some], high[t]) @ cnt[t]).astype(np.int64)
                    best = np.sort(np.concatenate((best, lb)))[-k:]
                    floor = max(floor, int(best[0])) if len(best) == k else floor
                    out.append((some, lb, ub))
            if out:
                rows, lb, ub = (np.concatenate(o) for o in zip(*out, strict=True))
                keep = ub >= floor
                x = x[rows[keep]]
                yield pa.record_batch([pa.array(a) for a in (pid[rows[keep]], lb[keep], ub[keep], *(np.ascontiguousarray(x[:, i]) for i in range(x.shape[1])))], ["pid", "lb", "ub", *(f"x{i}" for i in range(x.shape[1]))])

    return _rows(index, ids, "id").mapInArrow(run, f"pid long, lb long, ub long, {', '.join(f'x{i} {coordinates(index)}' for i in range(index.d))}").toArrow()


def _hits(points: np.ndarray, rows: np.ndarray, low: np.ndarray) -> np.ndarray:
    """How many of a leaf's rows each point dominates. A dimension in which a point lies at or below the leaf's least value needs
    no comparison; where one alone is left, the rows are sorted by it once."""
    under, strict = points <= low, (points < low).any(axis=1)
    open_ = np.where(strict, (~under) @ (1 << np.arange(points.shape[1])), 0)
    out = np.zeros(len(points), np.int64)
    for code in np.unique(open_).tolist():
        which = np.flatnonzero(open_ == code)
        dims = [i for i in range(points.shape[1]) if code >> i & 1]
        if len(dims) == 1:
            out[which] = len(rows) - np.searchsorted(np.sort(rows[:, dims[0]]), points[which, dims[0]], "left")
            continue
        for step in _steps(len(which), len(rows)):
            some = points[which[step]]
            if not code:  # the point may equal a row
                out[which[step]] = _over(some, rows).sum(axis=1)
                continue
            covers = np.ones((len(some), len(rows)), bool)
            for i in dims:
                covers &= some[:, i, None] <= rows[None, :, i]
            out[which[step]] = covers.sum(axis=1)
    return out


def counted(points: np.ndarray, other: BlockIndex, ids: np.ndarray, low: np.ndarray, high: np.ndarray, whole: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """(rows each point dominates, points that meet each leaf) over the leaves `ids` (rising) with the boxes low, high. A leaf that
    a point dominates in full counts only with `whole`, and is never met."""
    n = len(points)

    def run(batches):
        hits, met = np.zeros(n, np.int64), np.zeros(len(ids), np.int64)
        for batch in batches:
            x = _matrix(batch, 1)
            for t, rows in _by_leaf(batch, ids):
                full, reach = _over(points, low[t : t + 1])[:, 0], _over(points, high[t : t + 1])[:, 0]
                if whole:
                    hits[full] += len(rows)
                part = np.flatnonzero(reach & ~full)
                met[t] = len(part)
                if len(part):
                    hits[part] += _hits(points[part], x[rows], low[t])
        for of, found in enumerate((hits, met)):
            at = np.flatnonzero(found)
            yield pa.record_batch([pa.array(np.full(len(at), of, np.int32)), pa.array(at), pa.array(found[at])], ["of", "i", "n"])

    # A leaf's rows may lie in several tasks: hits add up, while the points that meet it are the same in each.
    found = _rows(other, ids).mapInArrow(run, "of int, i long, n long")
    if n + len(ids) > GATHERED:
        found = found.groupBy("of", "i").agg(F.sum("n").alias("s"), F.max("n").alias("m")).select("of", "i", F.when(F.col("of") == 0, F.col("s")).otherwise(F.col("m")).alias("n"))
    got = found.toArrow()
    of, i, number = (got.column(c).to_numpy() for c in ("of", "i", "n"))
    hits, met = np.zeros(n, np.int64), np.zeros(len(ids), np.int64)
    np.add.at(hits, i[of == 0], number[of == 0])
    np.maximum.at(met, i[of == 1], number[of == 1])
    return hits, met


def beaten(rows: np.ndarray, by: np.ndarray) -> np.ndarray:
    """Which rows some row of `by` dominates."""
    out = np.zeros(len(rows), bool)
    for step in _steps(len(by), max(1, len(rows))):
        rest = np.flatnonzero(~out)
        out[rest] = _over(by[step], rows[rest]).any(axis=0)
    return out


def under_alone(index: BlockIndex, corners: np.ndarray, rest: np.ndarray, ids: np.ndarray, low: np.ndarray, high: np.ndarray) -> pa.Table:
    """(pid, leaf, x0..) of the skyline of what some corner dominates and no row of `rest` does. Of the leaves `ids` (rising) with
    the boxes low, high, those that can't hold such a point aren't read."""
    some = rest[:: max(1, len(rest) // 1024)]
    open_ = np.flatnonzero(~beaten(low, some))
    open_ = open_[[bool((corners <= h).all(axis=1).any()) for h in high[open_]]]
    ids = ids[open_]
    names = [f"x{i}" for i in range(index.d)]

    def run(batches):
        kept = None
        for batch in batches:
            x = _matrix(batch, 2)
            mine = np.isin(batch.column(0).to_numpy(), ids)
            mine[mine] = beaten(x[mine], corners)
            if mine.any():
                fresh = (batch.column(1).to_numpy()[mine], batch.column(0).to_numpy()[mine], x[mine])
                kept = fresh if kept is None else tuple(np.concatenate(p) for p in zip(kept, fresh, strict=True))
                stays = skyline_rows(kept[2])
                kept = tuple(p[stays] for p in kept)
        if kept is not None:
            stays = ~beaten(kept[2], rest)
            yield pa.record_batch([pa.array(kept[0][stays]), pa.array(kept[1][stays]), *(pa.array(np.ascontiguousarray(kept[2][stays, i])) for i in range(len(names)))], ["pid", "leaf", *names])

    found = _rows(index, ids, "id").mapInArrow(run, f"pid long, leaf long, {', '.join(f'{n} {coordinates(index)}' for n in names)}")
    table = found.toArrow() if len(ids) else pa.table({n: pa.array([], pa.int64()) for n in ("pid", "leaf", *names)})
    return table.filter(pa.array(skyline_rows(np.stack([table.column(n).to_numpy() for n in names], 1)))) if table.num_rows else table
