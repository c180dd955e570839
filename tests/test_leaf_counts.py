"""Points counted against leaves where the rows lie, held against pairs."""

import random

import numpy as np
import pytest

from domrank.operators import boxes, leaf_counts, search_boxes, search_skyline
from domrank.operators.frontier import RunStats
from domrank.operators.index import build_index
from domrank.plans.planner import topk_points
from domrank.points import to_points
from domrank.spec import DominanceSpec, Pref
from test_dominance import brute, points_of


def _dominated(a, rows):
    return sum(all(x <= y for x, y in zip(a, b, strict=True)) and tuple(a) != tuple(b) for b in rows)


def _table(spark, kind, d, n, top, seed=5):
    rnd = random.Random(seed)
    rows = [(i, *(kind(rnd.randint(0, top)) for _ in range(d))) for i in range(n)]
    columns = ", ".join(f"x{i + 1} {'double' if kind is float else 'long'}" for i in range(d))
    return rows, spark.createDataFrame([(*r, 1) for r in rows], f"pid long, {columns}, w long")


@pytest.mark.parametrize(("kind", "d", "top"), [(int, 2, 6), (float, 3, 9), (int, 3, 1000)])
def test_points_are_counted_where_the_rows_lie(spark, monkeypatch, kind, d, top):
    monkeypatch.setattr(leaf_counts, "CELLS", 64)
    rows, df = _table(spark, kind, d, 120, top)
    index = build_index(df, d, 8, 4)
    leaf = boxes.catalog(index)[1]
    asked = np.array([r[1:] for r in rows[:40]])
    hits, met = leaf_counts.counted(asked, index, leaf.ids, leaf.low, leaf.high, whole=True)
    assert hits.tolist() == [_dominated(r[1:], [o[1:] for o in rows]) for r in rows[:40]]
    full, part = boxes.relation(asked[:, None], asked[:, None], leaf.low[None], leaf.high[None])
    assert met.tolist() == part.sum(axis=0).tolist()


def test_counts_of_leaves_join_no_points(spark, monkeypatch):
    """Neither points with boxes nor points with the rows of leaves: both would be a row for each pair."""
    rows, df = _table(spark, float, 3, 200, 40)
    index = build_index(df, 3, 8, 4)
    boxes.catalog(index)
    monkeypatch.setattr(boxes, "dominates", lambda *_: pytest.fail("pairs are joined"))
    for method in ("guided_light", "traverse_bound", "traverse_level"):
        stats = RunStats()
        got = topk_points(df, 3, 7, method, index=index, stats=stats)
        assert [(r.pid, r.score) for r in got.orderBy("rank").collect()] == brute(rows, 3, 7), method
        assert stats.scored and stats.rounds[-1]["frontier"] >= 0


@pytest.mark.parametrize(("kind", "d", "top"), [(int, 2, 12), (float, 3, 30)])
def test_skylines_are_peeled_with_their_pool_on_the_driver(spark, monkeypatch, kind, d, top):
    """As many rounds as are asked for, ties and equal points among them, and no job that joins points with boxes."""
    rows, df = _table(spark, kind, d, 150, top, 9)
    monkeypatch.setattr(search_skyline, "score_points", lambda *_: pytest.fail("points are joined"))
    for k in (1, 20, 150):
        stats = RunStats()
        got = topk_points(df, d, k, "skyline_batch", leaf_rows=8, fanout=4, stats=stats, batch=4)
        assert [(r.pid, r.score) for r in got.orderBy("rank").collect()] == brute(rows, d, k), k
        assert stats.scored >= k and len(stats.rounds) <= k


def test_corners_of_a_level_are_scored_together(spark, monkeypatch):
    rows, df = _table(spark, int, 3, 400, 60, 4)
    monkeypatch.setattr(search_boxes, "score_small", lambda *_: pytest.fail("a job for the corners of each wave"))
    asked = []
    monkeypatch.setattr(search_boxes, "counted", lambda points, *more, **opts: asked.append(len(points)) or leaf_counts.counted(points, *more, **opts))
    stats = RunStats()
    got = topk_points(df, 3, 9, "guided_exact", leaf_rows=8, fanout=4, stats=stats, wave=2)
    assert [(r.pid, r.score) for r in got.orderBy("rank").collect()] == brute(rows, 3, 9)
    assert sorted(asked) == sorted(set(asked)) and len(asked) <= 3 < len(stats.rounds)


def test_numbered_rows_are_kept_without_the_columns_that_order_them(spark, monkeypatch):
    df = spark.createDataFrame([(2.0, "b" * 99, 1), (1.0, "a", 3), (2.0, "a", 1)], "a double, b string, c long")
    kept, persist = [], type(df).persist
    monkeypatch.setattr(type(df), "persist", lambda self, *level: kept.append(self.columns) or persist(self, *level))
    got = to_points(df, DominanceSpec([Pref("a"), Pref("c", "max")]))
    assert sorted(map(tuple, got.collect())) == [(0, 1.0, -3, 1), (1, 2.0, -1, 1), (2, 2.0, -1, 1)]
    assert kept and not any(set(columns) & {"a", "b", "c"} for columns in kept)
