"""Exact counting of all points on larger tables: slabs of ranks, groups, two tables, and what hands over to it."""

import random
from decimal import Decimal

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from domrank.catalogue import named_points
from domrank.operators import counting, search_boxes, search_skyline, shortlist, store
from domrank.operators import skyline as skyline_module
from domrank.operators.boxes import score_all, score_points
from domrank.operators.counting import dyadic_scores, grouped_scores, nested_loop_scores, score_scan
from domrank.operators.frontier import RunStats
from domrank.operators.index import build_index
from domrank.operators.search_skyline import score_batch
from domrank.operators.shortlist import topk_approx
from domrank.operators.skyline import skyline_rows
from domrank.plans.planner import topk_points
from domrank.points import to_points
from domrank.spec import DominanceSpec, Pref


def made(spark, seed, n, d, top, weight="long"):
    rnd = random.Random(seed)
    of = {"long": int, "decimal(20,2)": lambda v: Decimal(v) / 4}[weight]
    rows = [(i, *(rnd.randint(0, top) for _ in range(d)), of(rnd.randint(0, 5)), rnd.choice(["a", "a", "a", "b", None])) for i in range(n)]
    return rows, spark.createDataFrame(rows, "pid long, " + ", ".join(f"x{i + 1} long" for i in range(d)) + f", w {weight}, grp string").repartition(3)


def truth(rows, others, d, agg="count", by=False):
    beats = lambda a, b: (not by or a[-1] == b[-1]) and a[1 : d + 1] != b[1 : d + 1] and all(a[i] <= b[i] for i in range(1, d + 1))
    return {a[0]: sum(b[d + 1] if agg == "sum" else 1 for b in others if beats(a, b)) for a in rows}


def plan(df):
    return df._jdf.queryExecution().optimizedPlan().toString() + df._jdf.queryExecution().executedPlan().toString()


def scores(df):
    return {r.pid: r.score for r in df.collect()}


def test_dyadic_counting_sends_a_row_once_for_each_dimension(spark):
    rows, points = made(spark, 1, 300, 3, 9)
    found = dyadic_scores(points, 3, slab=40)
    assert scores(found) == truth(rows, rows, 3)
    assert found._jdf.queryExecution().optimizedPlan().toString().count("Generate ") == 1


def test_dyadic_counting_of_two_tables_by_slabs(spark):
    (rows, points), (others, held) = made(spark, 2, 250, 3, 8), made(spark, 3, 120, 3, 8)
    assert scores(dyadic_scores(points, 3, held, "sum", slab=25)) == truth(rows, others, 3, "sum")


def test_dyadic_counting_of_decimals_and_of_one_value(spark):
    rows, points = made(spark, 4, 200, 4, 5, "decimal(20,2)")
    assert scores(dyadic_scores(points, 4, agg="sum", slab=30)) == truth(rows, rows, 4, "sum")
    rows, points = made(spark, 5, 100, 2, 0)
    assert scores(dyadic_scores(points, 2, slab=10)) == dict.fromkeys(range(100), 0)


def test_dyadic_counting_by_groups_of_several_slabs(spark):
    rows, points = made(spark, 6, 400, 3, 9)
    keyed = points.withColumn("_g", F.struct("grp"))
    assert scores(dyadic_scores(keyed, 3, by="_g", slab=30)) == truth(rows, rows, 3, by=True)
    assert scores(grouped_scores(points, 3, "grp", method="dyadic")) == truth(rows, rows, 3, by=True)


def test_nested_loops_over_too_many_pairs_go_on_by_counting(spark):
    rows, points = made(spark, 7, 150, 3, 9)
    assert scores(nested_loop_scores(points, 3, max_pairs=100)) == truth(rows, rows, 3)


def test_all_nested_scores_of_two_tables(spark):
    (rows, points), (others, held) = made(spark, 8, 120, 3, 6), made(spark, 9, 80, 3, 6)
    assert scores(nested_loop_scores(points, 3, held, "sum", max_pairs=100)) == truth(rows, others, 3, "sum")


def test_worst_nulls_over_too_many_pairs(spark):
    table = spark.createDataFrame([(i, float(i % 7), None if i % 3 else i % 5) for i in range(60)], "id long, a double, b long")
    points = to_points(table, DominanceSpec([Pref("a"), Pref("b", nulls="worst")], "id"))
    rows = [(r.pid, r.x1, r.x2) for r in points.collect()]
    assert scores(nested_loop_scores(points, 2, max_pairs=10)) == truth([(*r, 0, 0) for r in rows], [(*r, 0, 0) for r in rows], 2)


def test_deletes_of_many_points(spark, monkeypatch):
    monkeypatch.setattr(store, "SCAN_PAIRS", 10)
    rows, points = made(spark, 11, 90, 2, 9)
    kept = store.ScoreStore.create(points.drop("grp"), 2).delete(points.where("pid % 2 = 1"))
    left = [r for r in rows if r[0] % 2 == 0]
    assert scores(kept.rows) == truth(left, left, 2) and plan(kept._moved(points.drop("grp"), 1)).count("NestedLoop") == 0


def test_inserts_of_many_points(spark, monkeypatch):
    monkeypatch.setattr(store, "SCAN_PAIRS", 10)
    rows, points = made(spark, 12, 90, 2, 9)
    points = points.drop("grp")
    whole = store.ScoreStore.create(points.where("pid % 2 = 0"), 2).insert(points.where("pid % 2 = 1"))
    assert scores(whole.rows) == truth(rows, rows, 2)
    assert plan(score_scan(points, points, 2, max_pairs=10)).count("NestedLoop") == 0


def test_a_first_batch_of_many_points(spark):
    rows, points = made(spark, 13, 90, 2, 9)
    points = points.drop("grp")
    assert scores(score_scan(points, points, 2, max_pairs=10)) == truth(rows, rows, 2)


def test_large_samples_are_counted(spark, monkeypatch):
    rows, points = made(spark, 14, 200, 3, 9)
    plain = topk_approx(points, 3, 9, F.col("pid") % 3 == 0).collect()
    monkeypatch.setattr(shortlist, "SCAN_PAIRS", 10)
    counted = topk_approx(points, 3, 9, F.col("pid") % 3 == 0)
    assert counted.collect() == plain and plan(counted).count("NestedLoop") == 0


def test_sampled_bounds_hold_against_counted_scores(spark):
    rows, points = made(spark, 10, 300, 2, 50)
    least = nested_loop_scores(points, 2, max_pairs=100).withColumnRenamed("score", "truth")
    got = topk_approx(points, 2, 16, eps=0.2, delta=0.01).join(least, "pid").collect()
    assert len(got) == 16 and all(r.score_lo <= r.truth <= r.score_hi for r in got)


def test_large_batches_over_an_index_are_counted(spark):
    rows, points = made(spark, 15, 150, 3, 9)
    index = build_index(points, 3, 8, 4)
    assert scores(score_points(points, index, max_pairs=10)) == scores(score_points(points, index)) == truth(rows, rows, 3)


def test_all_points_of_a_large_table_are_counted_without_an_index(spark):
    rows, points = made(spark, 29, 120, 3, 9)
    assert scores(score_all(points, 3, lambda: build_index(points, 3, 8, 4))) == scores(score_all(points, 3, lambda: 1 // 0, max_pairs=10)) == truth(rows, rows, 3)


def test_skylines_of_many_rows_agree_with_pairs():
    rnd = np.random.default_rng(3)
    x = rnd.integers(0, 4000, (6000, 3))
    x[:, 2] = 8000 - x[:, 0] - x[:, 1] + rnd.integers(0, 40, 6000)
    beaten = np.zeros(len(x), bool)
    for at in range(0, len(x), 500):
        beaten[at : at + 500] = skyline_module._beaten(x, x[at : at + 500])
    assert (~beaten).sum() > skyline_module.MANY and (skyline_rows(x) == ~beaten).all()
    assert (skyline_module._undercut(x) == beaten).all()


def test_the_plan_of_skyline_batches_does_not_grow_with_their_number(spark):
    rows, points = made(spark, 18, 120, 2, 60)
    index, stats = build_index(points, 2, 8, 4), RunStats()
    found = score_batch(points, index, size=2, stats=stats)
    assert scores(found) == truth(rows, rows, 2) and plan(found).count("Union") < 10 and stats.scored == 120
    assert [r.pid for r in topk_points(points, 2, 3, "skyline_batch", index=index, batch=2).collect()] == [r.pid for r in topk_points(points, 2, 3, "nested_loop").collect()]


def test_scans_of_two_tables_over_too_many_pairs(spark):
    (rows, points), (others, held) = made(spark, 16, 100, 3, 6), made(spark, 17, 80, 3, 6)
    for agg in ("count", "sum"):
        assert scores(score_scan(points, held, 3, agg=agg, max_pairs=10)) == truth(rows, others, 3, agg)


def test_dyadic_counting_orders_no_dimension_by_a_shuffle(spark):
    rows, points = made(spark, 19, 300, 3, 400)
    found = dyadic_scores(points, 3, slab=40)
    assert scores(found) == truth(rows, rows, 3) and "rangepartitioning" not in plan(found)


def test_dyadic_sums_of_two_tables_order_no_dimension_by_a_shuffle(spark):
    (rows, points), (others, held) = made(spark, 20, 200, 3, 50, "decimal(20,2)"), made(spark, 21, 300, 3, 50, "decimal(20,2)")
    found = dyadic_scores(points, 3, held, "sum", slab=40)
    assert scores(found) == truth(rows, others, 3, "sum") and "rangepartitioning" not in plan(found)


def test_groups_are_counted_over_points_that_are_made_once(spark):
    rows, points = made(spark, 22, 200, 2, 30)
    made_rows = spark.sparkContext.accumulator(0)

    def noted(batches):
        for batch in batches:
            made_rows.add(batch.num_rows)
            yield batch

    found = grouped_scores(points.mapInArrow(noted, points.schema), 2, "grp", method="dyadic")
    assert scores(found) == truth(rows, rows, 2, by=True) and made_rows.value == 200


def test_only_possible_ties_of_the_last_tier_are_scored(spark, monkeypatch):
    rows, points = made(spark, 23, 400, 2, 60)
    others, held = made(spark, 24, 6, 2, 60)
    points, held, scored = points.drop("grp"), held.drop("grp"), []
    plain = search_skyline.score_scan
    monkeypatch.setattr(search_skyline, "score_scan", lambda v, *a: scored.append(v.count()) or plain(v, *a))
    for agg in ("count", "sum"):
        best = sorted(truth(rows, others, 2, agg).items(), key=lambda r: (-r[1], r[0]))[:2]
        scored.clear()
        assert [(r.pid, r.score) for r in topk_points(points, 2, 2, "skyline_scan", agg, held).collect()] == best
        assert sum(scored) < 250


def test_points_of_one_file_come_in_as_many_partitions_as_cores(spark, tmp_path):
    spark.range(3000).selectExpr("id AS c_custkey", "1.5 AS c_acctbal").coalesce(1).write.parquet(f"{tmp_path}/customer.parquet")
    points, _ = named_points(spark, str(tmp_path), "customer:ui:3")
    assert points.count() == 3000 and points.rdd.getNumPartitions() >= spark.sparkContext.defaultParallelism


def test_a_nested_loop_over_few_rows_is_shared_out(spark, monkeypatch):
    monkeypatch.setattr(counting, "TASK_PAIRS", 2000)
    rows, points = made(spark, 25, 150, 2, 30)
    found = nested_loop_scores(points, 2)
    assert "RoundRobinPartitioning" in plan(found) and scores(found) == truth(rows, rows, 2)


def test_equal_rows_of_dyadic_counting_are_put_together_without_a_shuffle(spark):
    (rows, points), (others, held) = made(spark, 26, 260, 3, 4), made(spark, 27, 140, 3, 4)
    found = dyadic_scores(points, 3, held, slab=30)
    assert scores(found) == truth(rows, others, 3) and "hashpartitioning(x1" not in plan(found) and "Join" not in plan(found)


def test_rows_without_a_coordinate_dominate_nothing(spark):
    points = spark.createDataFrame([(i, None if i % 5 == 0 else float(i % 9), float("nan") if i % 7 == 0 else float(i % 4), 1) for i in range(80)], "pid long, x1 double, x2 double, w long")
    rows = [(r.pid, r.x1, r.x2, 1) for r in points.collect() if r.x1 is not None and r.x2 == r.x2]
    assert scores(dyadic_scores(points, 2, slab=10)) == dict.fromkeys(range(80), 0) | truth(rows, rows, 2)


def test_packed_tables_open_as_they_were():
    table = pa.table({"a": pa.array([-(1 << 62), 1 << 62, 7]), "b": pa.array([3, 3, 900], pa.int32()), "c": pa.array([5, 5, 5]), "d": pa.array([None, 1, 2]), "e": [0.5, -1.0, 2.0]})
    assert counting._unpacked(pa.chunked_array([[counting._packed(table), counting._packed(table.slice(1, 2))]]), table.schema).equals(pa.concat_tables([table, table.slice(1, 2)]))


def test_inserts_of_many_points_count_all_rows_once(spark, monkeypatch):
    monkeypatch.setattr(store, "SCAN_PAIRS", 10)
    rows, points = made(spark, 28, 80, 2, 9)
    made_of, plain = [], store.dyadic_scores
    monkeypatch.setattr(store, "dyadic_scores", lambda p, *a, **b: made_of.append(p.count()) or plain(p, *a, **b))
    points = points.drop("grp")
    held = store.ScoreStore.create(points.where("pid % 4 > 0"), 2)
    whole = held.insert(points.where("pid % 4 = 0"))
    assert scores(whole.rows) == truth(rows, rows, 2) and made_of == [80]
    assert sorted(tuple(r) for r in whole.rows.drop("score").collect()) == sorted(r[:4] for r in rows)


def test_leaves_are_dropped_by_the_scores_of_their_corners(spark, monkeypatch):
    (rows, points), (others, held) = made(spark, 30, 400, 3, 40), made(spark, 31, 300, 3, 40)
    points, held, corners = points.drop("grp"), held.drop("grp"), []
    plain = search_boxes.score_small
    monkeypatch.setattr(search_boxes, "CORNER_PAIRS", 0)
    monkeypatch.setattr(search_boxes, "score_small", lambda p, *a: corners.append(p.count()) or plain(p, *a))
    for agg, other in (("count", held), ("sum", None), ("count", None)):
        best = sorted(truth(rows, rows if other is None else others, 3, agg).items(), key=lambda r: (-r[1], r[0]))[:5]
        found = topk_points(points, 3, 5, "traverse_level", agg, other, leaf_rows=4, fanout=4)
        assert [(r.pid, r.score) for r in found.collect()] == best
    assert corners
