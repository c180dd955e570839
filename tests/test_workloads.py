"""Grouped skylines and scores, properties that any answer has, streams that keep state, SQL forms, registered names."""

import glob
import os
import random
from datetime import datetime, timedelta

from pyspark.sql import functions as F

import __spark_entry__ as entry
from domrank import workloads
from domrank.functions.curve import curve_key, edges_of, zorder_column
from domrank.operators.counting import grouped_scores
from domrank.operators.shortlist import topk_ranked
from domrank.operators.skyline import skyline, skyline_grouped, skyline_sizes
from domrank.operators.store import ScoreStore
from domrank.plans.planner import explain_topk, top_dominating, topk, topk_points
from domrank.plans.storage import settled, shared_dir, stored
from domrank.points import to_points
from domrank.sources.tables import save_catalog_table
from domrank.spec import DominanceSpec, Pref
from domrank.sqlapi import register
from domrank.streaming.streams import keep_scores, keep_skyline, run_windows, stream_table, user_points, windowed_topk, windows

SCHEMA = "grp string, pid long, x1 long, x2 long, w long"


def grouped_rows(seed=4, n=150):
    rnd = random.Random(seed)
    return [(rnd.choice(["a", "a", "a", "b", None]), i, rnd.randint(0, 20), rnd.randint(0, 20), 1) for i in range(n)]


def beats(a, b):
    return a[2] <= b[2] and a[3] <= b[3] and (a[2] < b[2] or a[3] < b[3])


def test_grouped_skylines_and_scores(spark):
    rows = grouped_rows()
    points = spark.createDataFrame(rows, SCHEMA).repartition(5)
    want = {r[1] for r in rows if not any(o[0] == r[0] and beats(o, r) for o in rows)}
    assert {r.pid for r in skyline_grouped(points, 2, "grp").collect()} == want
    named = points.where("grp IS NOT NULL")
    scores = {r[1]: sum(o[0] == r[0] and beats(r, o) for o in rows) for r in rows if r[0]}
    assert {r.pid: r.score for r in grouped_scores(named, 2, "grp", slices=4).collect()} == scores
    assert skyline_grouped(points.limit(0), 2, "grp").count() == grouped_scores(points.limit(0), 2, "grp").count() == 0


def test_grouped_scores_of_a_hot_group(spark):
    rnd = random.Random(8)
    rows = [("hot" if i < 900 else rnd.choice(["b", "c", None]), i % 800, rnd.randint(0, 30), rnd.randint(0, 30), 1) for i in range(1000)]
    rows = [r for i, r in enumerate(rows) if r[:2] not in {o[:2] for o in rows[:i]}]
    points = spark.createDataFrame(rows, SCHEMA).repartition(5)
    want = {(a[0], a[1]): sum(a[0] == b[0] and beats(a, b) for b in rows) for a in rows}
    for method in ("auto", "slices", "dyadic"):
        assert {(r.grp, r.pid): r.score for r in grouped_scores(points, 2, "grp", slices=4, method=method).collect()} == want
    line = {(a[0], a[1]): sum(a[0] == b[0] and a[2] < b[2] for b in rows) for a in rows}
    assert {(r.grp, r.pid): r.score for r in grouped_scores(points, 1, "grp", method="dyadic").collect()} == line
    assert grouped_scores(points.limit(0), 2, "grp", method="dyadic").count() == 0
    assert plan_of(grouped_scores(points, 2, "grp", slices=4)).count("Window") > 0  # the hot group isn't paired with itself


def test_skylines_merged_by_blocks(spark):
    rows = [(r[0], r[1], r[2], 20 - r[2] + r[3] // 9, 1) for r in grouped_rows(5, 300)]
    points = spark.createDataFrame(rows, SCHEMA).repartition(6)
    own = {r[1] for r in rows if not any(o[0] == r[0] and beats(o, r) for o in rows)}
    assert {r.pid for r in skyline_grouped(points, 2, "grp", merge_rows=20).collect()} == own
    assert {r.grp: r.size for r in skyline_sizes(points, 2, "grp").collect()} == {g: sum(r[0] == g and r[1] in own for r in rows) for g in ("a", "b", None)}
    whole = {r[1] for r in rows if not any(beats(o, r) for o in rows)}
    for merge_rows in (30, 10_000):
        assert {r.pid for r in skyline(points.drop("grp"), 2, merge_rows=merge_rows).collect()} == whole


def test_best_of_every_monotone_function_is_in_the_skyline(spark):
    points = spark.createDataFrame(grouped_rows(7), SCHEMA).drop("grp").persist()
    sky = {r.pid for r in skyline(points, 2).collect()}
    for expr in ("x1 + x2", "3 * x1 + x2", "x1 + 9 * x2"):
        assert topk_ranked(points, F.expr(expr), 1).first().pid in sky
    assert topk_points(points, 2, 1, "nested_loop").first().pid in sky


def test_rescaling_leaves_the_answer(spark):
    points = spark.createDataFrame(grouped_rows(8), SCHEMA).drop("grp").persist()
    scaled = points.select("pid", (F.col("x1") * 1000 - 5).cast("long").alias("x1"), F.exp("x2").alias("x2"), "w")
    plain, other = (topk_points(p, 2, 7, "traverse_level", leaf_rows=16, fanout=4).collect() for p in (points, scaled))
    assert plain == other


def test_streams_keep_scores_and_skylines(spark, tmp_path):
    rows = [(i, r[2], r[3], 1, "i") for i, r in enumerate(grouped_rows(9, 40))]
    source = spark.createDataFrame(rows, "pid long, x1 long, x2 long, w long, op string")
    gone = spark.createDataFrame([(*r[:4], "d") for r in rows[:6]], source.schema)
    source.coalesce(1).write.parquet(str(tmp_path / "in"))
    gone.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    left = source.where("pid >= 6").drop("op")
    start = ScoreStore(left.withColumn("score", F.lit(0).cast("long")).limit(0), 2)
    kept = keep_scores(stream_table(spark, str(tmp_path / "in"), source.schema), start, str(tmp_path / "a"))
    whole = {r.pid: r.score for r in topk_points(left, 2, 99, "nested_loop").collect()}
    assert {r.pid: r.score for r in kept.rows.collect()} == whole
    source.drop("op").write.parquet(str(tmp_path / "points"))
    sky = keep_skyline(stream_table(spark, str(tmp_path / "points"), source.drop("op").schema), 2, str(tmp_path / "b"), source.drop("op").limit(0))
    assert {r.pid for r in sky.collect()} == {r.pid for r in skyline(source.drop("op"), 2).collect()}


def test_scores_of_a_stream_of_many_files_are_counted_in_one_batch(spark, tmp_path, monkeypatch):
    rows = [(i, f"p{i}", "b", "t", i % 7, float(i * 37 % 11)) for i in range(60)]
    spark.createDataFrame(rows, "p_partkey long, p_name string, p_brand string, p_type string, p_size int, p_retailprice double").repartition(6).write.parquet(f"{tmp_path}/part.parquet")
    batches, plain = [], ScoreStore.insert
    monkeypatch.setattr(ScoreStore, "insert", lambda self, delta: batches.append(delta.count()) or plain(self, delta))
    found = {r.pid: r.score for r in workloads.queries()["stream_scores"](spark, str(tmp_path)).collect()}
    beats = lambda a, b: a[4:] != b[4:] and a[4] <= b[4] and a[5] <= b[5]
    assert found == {a[0]: sum(beats(a, b) for b in rows) for a in rows} and batches == [60]


def test_late_and_repeated_rows(spark, tmp_path):
    schema = "event_id long, user_id long, ts timestamp, value double"
    start = datetime(2020, 1, 2)
    first = [(i, i % 7, start + timedelta(hours=5 * i), float(i % 11)) for i in range(120)]
    late = [(900 + i, 1, start + timedelta(hours=i), 50.0) for i in range(5)]
    on_time, beyond = (998, 2, start + timedelta(hours=601), 1.0), (999, 3, start + timedelta(days=90), 1.0)
    # A batch drops what was late for the batch before it, so late rows come two batches on.
    for at, rows in enumerate((first, [first[-1], on_time], [*late, on_time, beyond])):
        spark.createDataFrame(rows, schema).coalesce(1).write.parquet(str(tmp_path / "in" / f"part{at}"))
        for name in glob.glob(str(tmp_path / "in" / f"part{at}" / "*.parquet")):
            os.utime(name, (1_600_000_000 + at * 10,) * 2)
    got = run_windows(spark, stream_table(spark, str(tmp_path / "in" / "*"), spark.createDataFrame(first, schema).schema), "tumbling", 3, unique=["event_id"])
    want = windowed_topk(user_points(spark.createDataFrame([*first, on_time], schema), windows("tumbling")), 3)
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


def test_transform_and_explain(spark):
    rows = grouped_rows(12, 60)
    table = spark.createDataFrame(rows, SCHEMA)
    spec = DominanceSpec([Pref("x1"), Pref("x2")], "pid")
    assert table.transform(top_dominating(spec, 5, method="nested_loop")).collect() == topk(table, spec, 5, "nested_loop").collect()
    found = explain_topk(table.drop("grp").persist(), 2, 3, method="traverse_level", leaf_rows=8, fanout=4)
    assert found["method"] == "traverse_level" and found["n"] == 60 and found["rounds"] > 0 and found["reads"] > 0


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_tables_on_the_way_are_deleted(spark):
    before = set(os.listdir(shared_dir(spark).removeprefix("file:")))
    out = settled(spark, lambda: stored(settled(spark, lambda: stored(spark.range(5), "a"), "b").where("id > 1"), "c"), "d")
    assert sorted(r.id for r in out.collect()) == [2, 3, 4]
    assert [n[0] for n in set(os.listdir(shared_dir(spark).removeprefix("file:"))) - before] == ["d"]


def test_plans(spark, tmp_path):
    spark.createDataFrame(grouped_rows(13), SCHEMA).write.parquet(str(tmp_path / "t"))
    a, b = (spark.read.parquet(str(tmp_path / "t")) for _ in range(2))
    for hint, node in (("merge", "SortMergeJoin"), ("shuffle_hash", "ShuffledHashJoin"), ("broadcast", "BroadcastHashJoin")):
        assert node in plan_of(a.join(b.hint(hint), "pid"))
    scan = plan_of(to_points(a.where("x1 < 5"), DominanceSpec([Pref("x1"), Pref("x2")], "pid")))
    assert "LessThan(x1,5)" in scan.split("PushedFilters")[1] and "grp" not in scan.split("ReadSchema")[1]
    grouped = plan_of(grouped_scores(a, 2, "grp"))
    assert "NestedLoop" not in grouped and "Cartesian" not in grouped


def test_curve_keys_agree(spark):
    points = spark.createDataFrame(grouped_rows(14), SCHEMA)
    edges = edges_of(points, 2, 3)
    keys = points.select(curve_key(["x1", "x2"], edges, 3, "zorder").alias("a"), zorder_column(["x1", "x2"], edges, 3).alias("b")).collect()
    assert all(r.a == r.b for r in keys) and len({r.a for r in keys}) > 20


def test_table_function(spark):
    register(spark)
    rows = [(r[1], r[2], r[3], 0 if r[0] == "a" else 1) for r in grouped_rows(10)]
    spark.createDataFrame(rows, "pid long, x1 long, x2 long, part long").createOrReplaceTempView("split_points")
    got = {(r.pid, r.score) for r in spark.sql("SELECT pid, score FROM top_dominating(TABLE(split_points) PARTITION BY (part), 2)").collect()}
    scored = [(r[0], r[3], sum(o[3] == r[3] and beats((0, *r), (0, *o)) for o in rows)) for r in rows]
    want = set()
    for part in (0, 1):
        want |= {(p, s) for p, _, s in sorted((t for t in scored if t[1] == part), key=lambda t: (-t[2], t[0]))[:2]}
    assert got == want


def test_catalog_table(spark, tmp_path):
    points = spark.createDataFrame(grouped_rows(11), SCHEMA)
    spark.sql(f"CREATE DATABASE IF NOT EXISTS kept LOCATION '{tmp_path}/kept'")
    assert save_catalog_table(points, "kept.points", "pid").count() == points.count()
    spark.sql("DROP DATABASE kept CASCADE")


def test_names():
    assert set(workloads.oracle_sql()) <= set(workloads.queries()) <= set(entry.queries())
    assert set(entry.oracle_sql()) <= set(entry.queries())
