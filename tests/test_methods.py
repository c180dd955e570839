"""Every search method against brute force: counts, sums with zero weights and maxima, of one table and of two, with ties."""

import random
from decimal import Decimal

import numpy as np
import pytest
from pyspark.sql import functions as F

from domrank.operators.boxes import exact
from domrank.operators.shortlist import topk_approx
from domrank.operators.skyline import skyline_rows
from domrank.plans.planner import topk, topk_points
from domrank.spec import DominanceSpec, Pref
from test_dominance import brute as brute_counts
from test_dominance import points_of

METHODS = ["nested_loop", "skyline_single", "skyline_batch", "skyline_scan", "guided_exact", "guided_light", "traverse_bound", "traverse_level", "grid", "dyadic"]


def brute(rows, others, agg, k):
    out = []
    for r in rows:
        v = [o[3] for o in others if r[1] <= o[1] and r[2] <= o[2] and (r[1] < o[1] or r[2] < o[2])]
        if v or agg != "max":
            out.append((r[0], len(v) if agg == "count" else sum(v) if agg == "sum" else max(v)))
    return sorted(out, key=lambda t: (-t[1], t[0]))[:k]


@pytest.mark.parametrize("method", METHODS)
def test_methods_answer_the_question_asked(spark, method):
    rnd = random.Random(3)
    n, k = (10, 2) if method == "skyline_single" else (50, 5)
    rows = [(i, float(rnd.randint(0, 8)), float(rnd.randint(0, 8)), rnd.choice([0, 0, 1, 2])) for i in range(n)]
    rnd.shuffle(rows)
    consumers = [(i, float(rnd.randint(4, 9)), float(rnd.randint(4, 9)), rnd.choice([0, 0, 1, 2])) for i in range(20)]
    p, c = points_of(spark, rows, 2), points_of(spark, consumers, 2)
    for agg, two in (("sum", True), ("max", False))[: 1 if method == "skyline_single" else 2]:
        if method == "dyadic" and agg == "max":
            with pytest.raises(ValueError):
                topk_points(p, 2, k, method, agg)
            continue
        got = topk_points(p, 2, k, method, agg, c if two else None, leaf_rows=8, fanout=4)
        assert [(r.pid, r.score) for r in got.orderBy("rank").collect()] == brute(rows, consumers if two else rows, agg, k), (agg, two)


def test_ties_below_a_tier(spark):
    points, weights = [(1, 2.0, 2.0, 0), (2, 1.0, 1.0, 5), (3, 3.0, 3.0, 5)], [(9, 3.0, 3.0, 1)]
    p, c = points_of(spark, points, 2), points_of(spark, weights, 2)
    for method in ("skyline_scan", "grid"):
        assert [r.pid for r in topk_points(p, 2, 1, method, "sum").collect()] == [1]
        assert [r.pid for r in topk_points(p.where("pid < 3"), 2, 1, method, consumers=c).collect()] == [1]


def test_large_whole_numbers(spark):
    big = 1 << 53
    assert skyline_rows(np.array([[big, 1], [big + 1, 1]])).tolist() == [True, False]
    assert skyline_rows([np.array([Decimal("1e20"), Decimal("1e20") + 1], object), np.array([1, 1])]).tolist() == [True, False]
    assert exact([[big, big + 1], [1, 2]]).dtype == np.int64
    assert exact([[Decimal(big) * 1000, Decimal(1)], [1.5, 2.5]]).dtype == object
    rows = [(i, big + i, big - i % 2, big + i) for i in range(12)]
    p = spark.createDataFrame(rows, "pid long, x1 long, x2 long, w long")
    want = brute([(r[0], r[1], r[2], r[3]) for r in rows], rows, "sum", 3)
    assert [(r.pid, int(r.score)) for r in topk_points(p, 2, 3, "traverse_level", "sum", leaf_rows=2, fanout=2).collect()] == want


def test_null_weights_are_refused(spark):
    df = spark.createDataFrame([(1, 1.0, 1), (2, 2.0, None)], "id long, a double, v long")
    with pytest.raises(Exception, match="a weight is null"):
        topk(df, DominanceSpec([Pref("a")], "id", "v", "sum"), 1, "nested_loop").collect()


def test_sampled_bounds_hold(spark):
    rnd = random.Random(8)
    rows = [(i, rnd.random(), rnd.random()) for i in range(900)]
    truth = dict(brute_counts(rows, 2, 900))
    for seed in range(3):
        got = topk_approx(points_of(spark, rows, 2), 2, 20, eps=0.12, delta=0.01, seed=seed).collect()
        assert all(r.score_lo <= truth[r.pid] <= r.score_hi and r.score_hi - r.score_lo < 500 for r in got)


def test_hidden_names_take_part_in_row_numbers(spark):
    df = spark.createDataFrame([(1.0, 2), (1.0, 1)], "a double, _extra long")
    assert sorted(r.pid for r in topk(df, DominanceSpec([Pref("a")]), 2, "nested_loop").collect()) == [0, 1]
    assert df.select(F.max("_extra")).first()[0] == 2
