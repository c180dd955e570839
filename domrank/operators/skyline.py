"""Skylines: local skylines of clustered partitions, merged by pairs of blocks; theta anti-joins, block and first-pass filters."""

from __future__ import annotations

from functools import reduce
from operator import and_

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.dominance import columns, dominates
from ..functions.intervals import sums_above
from .index import BlockIndex

#: Rows that one task merges; beyond them any two blocks of about as many rows meet, in at most MAX_BLOCKS blocks.
MERGE_ROWS = 16384
MAX_BLOCKS = 256
BLOCK = 512
#: Kept rows from which on, in up to four dimensions, the rest is decided by dyadic sums instead of block by block.
MANY = 2048


def dense(columns: list[np.ndarray]) -> np.ndarray:
    """Rows of dense ranks, column by column: exact for whole numbers and decimals of any size."""
    return np.stack([np.unique(c, return_inverse=True)[1].reshape(-1) for c in columns], 1) if columns else np.zeros((0, 0), np.int64)


def skyline_rows(x: np.ndarray | list[np.ndarray]) -> np.ndarray:
    """Which rows no other dominates; equal rows stay together. Rows are taken by rising sum of ranks, so a kept row stays
    kept, in blocks: a block is held against what is kept, then against itself. `x` are rows, or a list of columns."""
    ranks = dense(list(x.T) if isinstance(x, np.ndarray) else x)
    if not len(ranks):
        return np.zeros(0, bool)
    order = np.argsort(ranks.sum(axis=1), kind="stable")
    ranks, kept, out = ranks[order], np.zeros((0, ranks.shape[1]), np.int64), np.zeros(len(ranks), bool)
    for at in range(0, len(ranks), BLOCK):
        if len(kept) > MANY and 2 <= ranks.shape[1] <= 4:
            open_ = np.concatenate((np.flatnonzero(out[order[:at]]), np.arange(at, len(ranks))))
            out[order[open_[~_undercut(ranks[open_])]]] = True
            break
        block = ranks[at : at + BLOCK]
        alive = np.ones(len(block), bool)
        for some in np.array_split(kept, -(-len(kept) // BLOCK)) if len(kept) else ():
            rest = np.flatnonzero(alive)
            alive[rest] = ~_beaten(some, block[rest])
        block, place = block[alive], np.flatnonzero(alive) + at
        stays = ~_beaten(block, block)
        kept = np.concatenate((kept, block[stays]))
        out[order[place[stays]]] = True
    return out


def _undercut(ranks: np.ndarray) -> np.ndarray:
    """Which rows another one dominates: distinct rows, numbered in each dimension with ties by the first numbers, have a row
    with smaller numbers throughout."""
    rows, mine = np.unique(ranks, axis=0, return_inverse=True)
    falling = [len(rows) - 1 - np.argsort(np.argsort(rows[:, i], kind="stable")) for i in range(1, rows.shape[1])]
    return (sums_above(np.zeros(len(rows), np.int64), falling, np.ones(len(rows), np.int64)) > 0)[mine.reshape(-1)]


def _beaten(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Which rows of b some row of a dominates."""
    covered, equal = np.ones((len(a), len(b)), bool), np.ones((len(a), len(b)), bool)
    for i in range(a.shape[1]):
        covered &= a[:, i, None] <= b[None, :, i]
        equal &= a[:, i, None] == b[None, :, i]
    return (covered & ~equal).any(axis=0)


def _local(d: int, by: str | None = None):
    names = [f"x{i + 1}" for i in range(d)]

    def best(rows: pd.DataFrame) -> pd.DataFrame:
        if by is None:
            return rows[skyline_rows([rows[n].to_numpy() for n in names])]
        groups = [part[skyline_rows([part[n].to_numpy() for n in names])] for _, part in rows.groupby(by, dropna=False, sort=False)]
        return pd.concat(groups) if groups else rows

    def run(frames):
        kept: pd.DataFrame | None = None
        for frame in frames:
            kept = best(frame if kept is None else pd.concat([kept, frame]))
        if kept is not None:
            yield kept

    return run


def _merged(points: DataFrame, d: int, by: str | None = None, merge_rows: int = MERGE_ROWS) -> DataFrame:
    """Skylines of the partitions, side by side; what stays of them is merged by one task while it is short, else by blocks."""
    local = points.mapInPandas(_local(d, by), points.schema).persist()
    n = local.count()
    if n <= merge_rows:
        return local.coalesce(1).mapInPandas(_local(d, by), points.schema)
    return _less_beaten(local, d, by, min(MAX_BLOCKS, max(2, -(-n // merge_rows))))


def _less_beaten(rows: DataFrame, d: int, by: str | None, blocks: int) -> DataFrame:
    """The skyline of `rows`: their distinct coordinates are dealt over blocks by hash, any two blocks meet in one task, and
    what is beaten in some task goes."""
    keys = [f"x{i + 1}" for i in range(d)] + ([by] if by else [])
    best = _local(d, by)
    corners = rows.select(*keys).distinct().withColumn("_b", F.pmod(F.xxhash64(*keys), F.lit(blocks)).cast("int"))
    others = corners.withColumn("_o", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))).where("_o <> _b")
    meets = others.select(*keys, F.least("_b", "_o").alias("_p"), F.greatest("_b", "_o").alias("_q"))

    def beaten(frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame[keys].reset_index(drop=True)
        stays = next(best(iter([frame])))
        return frame.drop(stays.index)

    gone = meets.groupBy("_p", "_q").applyInPandas(beaten, rows.select(*keys).schema).distinct()
    same = reduce(and_, (rows[k].eqNullSafe(gone[k]) for k in keys))
    return rows.join(gone, same, "left_anti")


def skyline_grouped(points: DataFrame, d: int, by: str, merge_rows: int = MERGE_ROWS) -> DataFrame:
    """The skyline of each group: no group is gathered, only what stays of it in each partition is merged."""
    return _merged(points, d, by, merge_rows)


def _size_of(d: int):
    @F.pandas_udf("long")
    def size(*columns: pd.Series) -> int:
        return int(skyline_rows([c.to_numpy() for c in columns]).sum())

    return size(*(f"x{i + 1}" for i in range(d)))


def skyline_sizes(points: DataFrame, d: int, by: str) -> DataFrame:
    """(by, size): a grouped aggregate over what the partitions leave of each group."""
    return points.mapInPandas(_local(d, by), points.schema).groupBy(by).agg(_size_of(d).alias("size"))


def skyline(points: DataFrame, d: int, method: str = "merge", merge_rows: int = MERGE_ROWS) -> DataFrame:
    """The points that no other dominates, duplicates included."""
    if method == "anti":
        other = points.select(*(F.col(f"x{i + 1}").alias(f"y{i + 1}") for i in range(d))).distinct()
        return points.join(other, dominates(columns("y", d), columns("x", d)), "left_anti")
    return _merged(points, d, None, merge_rows)


def skyline_filtered(points: DataFrame, d: int, first: int = 64) -> DataFrame:
    """For points without an index: a pass that drops what a few points of least sum dominate, then the merge."""
    total = sum((F.col(f"x{i + 1}") for i in range(1, d)), F.col("x1"))
    few = points.orderBy(total).limit(first).select(*(F.col(f"x{i + 1}").alias(f"y{i + 1}") for i in range(d))).distinct()
    return skyline(points.join(F.broadcast(few), dominates(columns("y", d), columns("x", d)), "left_anti"), d)


def skyline_indexed(index: BlockIndex, first: int = 256) -> DataFrame:
    """Blocks whose lower corner another block's upper corner dominates are never read; then the merge."""
    d, leaves = index.d, index.levels[1]
    total = sum((F.col(f"hi{i + 1}") for i in range(1, d)), F.col("hi1"))
    few = leaves.orderBy(total).limit(first).select(*(F.col(f"hi{i + 1}").alias(f"y{i + 1}") for i in range(d)))
    alive = leaves.join(F.broadcast(few), dominates(columns("y", d), columns("lo", d)), "left_anti")
    points = index.levels[0].join(alive.select(F.col("id").alias("parent")), "parent", "left_semi")
    return skyline(index_points(index, points), d)


def index_points(index: BlockIndex, rows: DataFrame | None = None) -> DataFrame:
    """(pid, x1..xd, w, leaf): the points of an index; leaf numbers follow the curve."""
    rows = index.levels[0] if rows is None else rows
    return rows.select(F.col("id").alias("pid"), *(F.col(f"lo{i + 1}").alias(f"x{i + 1}") for i in range(index.d)), F.col("wsum").alias("w"), F.col("parent").alias("leaf"))


def skyline_within(points: DataFrame, d: int, corners: list | DataFrame, against: DataFrame | None = None) -> DataFrame:
    """The skyline of what a corner (a list of values, or any row of a small table) dominates and no row of `against` does.

    What `against` dominates is taken off the region's skyline, not off the region: dominance is transitive, and only the
    region's skyline is sent to every task."""
    if isinstance(corners, DataFrame):
        few = corners.select(*(F.col(f"x{i + 1}").alias(f"y{i + 1}") for i in range(d))).distinct()
        inside = points.join(F.broadcast(few), dominates(columns("y", d), columns("x", d)), "left_semi")
    else:
        inside = points.where(dominates([F.lit(v) for v in corners], columns("x", d)))
    found = skyline(inside, d)
    if against is None:
        return found
    found = found.persist()
    mine = found.select("pid", *(F.col(f"x{i + 1}").alias(f"y{i + 1}") for i in range(d)))
    beaten = against.select(*(f"x{i + 1}" for i in range(d))).join(F.broadcast(mine), dominates(columns("x", d), columns("y", d))).select("pid").distinct()
    return found.join(beaten, "pid", "left_anti")
