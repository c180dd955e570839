"""Worked fixtures and brute force for the dominance engine."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from domrank.functions import analytic
from domrank.functions.curve import hilbert_numbers
from domrank.operators.boxes import catalog, light_bounds, small
from domrank.operators.counting import dyadic_scores
from domrank.operators.frontier import bound_light, score_batch
from domrank.operators.index import BlockIndex, build_index
from domrank.operators.skyline import skyline, skyline_filtered, skyline_rows
from domrank.operators.store import ScoreStore
from domrank.plans.metrics import lru_faults
from domrank.plans.planner import topk, topk_points
from domrank.spec import DominanceSpec, Pref
from domrank.sqlapi import sql_topk

HOTELS = [(1, 1.0, 7.5), (2, 5.0, 8.0), (3, 6.0, 7.0), (4, 3.0, 3.0), (5, 4.0, 5.0), (6, 5.5, 1.0), (7, 9.0, 0.5)]
METHODS = ["nested_loop", "skyline_batch", "skyline_scan", "guided_exact", "guided_light", "traverse_bound", "traverse_level", "grid", "dyadic"]


def points_of(spark, rows, d):
    return spark.createDataFrame([(*r[: d + 1], r[d + 1] if len(r) > d + 1 else 1) for r in rows], "pid long, " + ", ".join(f"x{i + 1} double" for i in range(d)) + ", w long")


def brute(rows, d, k):
    x = np.array([r[1 : d + 1] for r in rows], float).reshape(len(rows), d)
    scores = [int(((p <= x).all(1) & (p < x).any(1)).sum()) for p in x]
    return sorted(((r[0], s) for r, s in zip(rows, scores, strict=True)), key=lambda t: (-t[1], t[0]))[:k]


def answer(df):
    return [(r.pid, int(r.score)) for r in df.orderBy("rank").collect()]


@pytest.mark.parametrize("method", METHODS)
def test_hotels(spark, method):
    found = topk_points(points_of(spark, HOTELS, 2), 2, 2, method, leaf_rows=2, fanout=2)
    assert answer(found) == [(4, 3), (5, 2)]


def test_hotels_skyline(spark):
    p = points_of(spark, HOTELS, 2)
    for df in (skyline(p, 2), skyline(p, 2, "anti"), skyline_filtered(p, 2)):
        assert sorted(r.pid for r in df.collect()) == [1, 4, 6, 7]


@pytest.mark.parametrize("method", ["traverse_level", "traverse_bound", "guided_light", "grid", "dyadic"])
def test_ties_and_duplicates(spark, method):
    rnd = random.Random(3)
    rows = [(i, *(float(rnd.randint(0, 6)) for _ in range(3))) for i in range(200)]
    assert answer(topk_points(points_of(spark, rows, 3), 3, 9, method, leaf_rows=16, fanout=4)) == brute(rows, 3, 9)


def test_joined_frontier_agrees_with_the_catalog(spark):
    rnd = random.Random(5)
    rows = [(i, *(rnd.random() for _ in range(2))) for i in range(120)]
    index = build_index(points_of(spark, rows, 2), 2, 16, 2)
    truth = dict(brute(rows, 2, 120))
    p = points_of(spark, rows, 2)
    assert {r.pid: r.score for r in score_batch(p.limit(20), index).collect()} == {r.pid: truth[r.pid] for r in p.limit(20).collect()}
    assert all(r.bound >= truth[r.pid] for r in bound_light(p.limit(20), index).collect())
    index.boxes = 1 << 62
    from domrank.operators import traverse

    assert [(r.pid, r.score) for r in traverse.traverse_level(index, 5).orderBy(F.desc("score"), "pid").collect()] == brute(rows, 2, 5)


def test_edges(spark):
    p = points_of(spark, HOTELS, 2)
    assert topk_points(p, 2, 0).count() == 0
    assert topk_points(p.limit(0), 2, 3).count() == 0
    assert len(answer(topk_points(p, 2, 50))) == 7
    same = points_of(spark, [(i, 1.0, 1.0) for i in range(5)], 2)
    assert answer(topk_points(same, 2, 2, "traverse_level", leaf_rows=2, fanout=2)) == [(0, 0), (1, 0)]
    with pytest.raises(ValueError):
        topk_points(p.withColumn("w", F.lit(-1)), 2, 1, agg="sum")


def test_null_policies_and_senses(spark):
    df = spark.createDataFrame([(1, 1.0, None), (2, 2.0, 5.0), (3, float("nan"), 1.0), (4, -0.0, 4.0)], "id long, a double, b double")
    drop = topk(df, DominanceSpec([Pref("a"), Pref("b")], "id"), 9)
    assert {r.pid for r in drop.collect()} == {2, 4}
    worst = topk(df, DominanceSpec([Pref("a"), Pref("b", nulls="worst")], "id"), 9)
    assert {r.pid: r.score for r in worst.collect()} == {4: 2, 1: 0, 2: 0}
    high = topk(df, DominanceSpec([Pref("a", "max"), Pref("b", "max")], "id"), 1)
    assert answer(high) == [(2, 1)]


def test_weights(spark):
    rows = [(1, 0.2, 0.2, 0), (2, 0.5, 0.5, 9), (3, 0.6, 0.4, 3), (4, 0.1, 0.6, 5), (5, 0.4, 0.8, 7)]
    p = points_of(spark, rows, 2)
    for method in ("nested_loop", "traverse_level"):
        assert answer(topk_points(p, 2, 1, method, "sum", leaf_rows=2, fanout=2)) == [(1, 19)]
        assert answer(topk_points(p, 2, 1, method, "max", leaf_rows=2, fanout=2)) == [(1, 9)]


def test_two_tables(spark):
    providers = points_of(spark, [(1, 0.30, 0.80), (2, 0.50, 0.35), (3, 0.85, 0.20)], 2)
    consumers = points_of(spark, [(1, 0.55, 0.73), (2, 0.80, 0.40), (3, 0.35, 0.90), (4, 0.90, 0.85)], 2)
    for method in ("nested_loop", "traverse_level", "traverse_bound", "guided_light"):
        assert answer(topk_points(providers, 2, 3, method, consumers=consumers, leaf_rows=2, fanout=2)) == [(2, 3), (1, 2), (3, 1)]


def test_store_and_dyadic(spark):
    rows = [(1, 1.0, 8.0), (2, 2.0, 3.0), (3, 7.0, 1.0), (4, 3.0, 5.0), (5, 6.0, 4.0), (6, 8.0, 6.0), (7, 5.0, 9.0)]
    p = points_of(spark, rows, 2)
    assert {r.pid: r.score for r in dyadic_scores(p, 2).collect()} == {2: 4, 4: 2, 1: 1, 3: 1, 5: 1, 6: 0, 7: 0}
    store = ScoreStore.create(p, 2).delete(spark.createDataFrame([(7,)], "pid long"))
    assert {r.pid: r.score for r in store.rows.collect()} == {2: 3, 4: 1, 1: 0, 3: 1, 5: 1, 6: 0}
    assert {r.pid: r.score for r in store.insert(p.where("pid = 7")).rows.collect()} == {2: 4, 4: 2, 1: 1, 3: 1, 5: 1, 6: 0, 7: 0}


def test_light_bounds_hold(spark):
    rnd = random.Random(1)
    rows = [(i, rnd.random(), rnd.random()) for i in range(100)]
    index = build_index(points_of(spark, rows, 2), 2, 10, 4)
    truth = dict(brute(rows, 2, 100))
    low = np.array([r[1:3] for r in rows])
    assert all(b >= truth[r[0]] for b, r in zip(light_bounds(low, catalog(index)), rows, strict=True))


def test_index_round_trip(spark, tmp_path):
    index = build_index(points_of(spark, HOTELS, 2), 2, 2, 2)
    index.save(str(tmp_path))
    back = BlockIndex.load(spark, str(tmp_path), 2, len(index.levels))
    assert [x.count() for x in back.levels] == [x.count() for x in index.levels]


def test_a_loaded_index_keeps_its_route(spark, tmp_path):
    index = build_index(points_of(spark, HOTELS, 2), 2, 2, 2)
    index.save(str(tmp_path))
    back = BlockIndex.load(spark, str(tmp_path), 2, len(index.levels))
    assert back.boxes == index.boxes and small(back)


def test_hilbert_visits_neighbours():
    cells = np.array([(a, b) for a in range(8) for b in range(8)])
    order = cells[np.argsort(hilbert_numbers(cells, 3))]
    assert len(set(hilbert_numbers(cells, 3))) == 64
    assert (np.abs(np.diff(order, axis=0)).sum(1) == 1).all()


def test_small_parts():
    assert skyline_rows(np.array([[1.0, 1.0], [1.0, 1.0], [2.0, 1.0]])).tolist() == [True, True, False]
    assert lru_faults([(0, "c", 1, 1), (0, "c", 1, 2), (0, "c", 1, 1)], 1) == 3
    assert lru_faults([(0, "c", 1, 1), (0, "c", 1, 2), (0, "c", 1, 1)], 2) == 2
    assert analytic.accesses_light(0.1, 1e6, 100, 3) < analytic.accesses_exact(0.1, 1e6, 100, 3)
    assert analytic.light_ratio(0.1, 1e6, 100, 3) > 1


def test_sql_call(spark):
    points_of(spark, HOTELS, 2).createOrReplaceTempView("hotels")
    assert answer(sql_topk(spark, "TOP 2 DOMINATING FROM hotels BY pid ON x1 MIN, x2")) == [(4, 3), (5, 2)]
