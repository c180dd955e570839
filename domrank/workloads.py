"""Registered queries around the searches: sweeps, bounds, curves, assembled dimensions, joins, streams and SQL calls, each
over whole tables, and the DuckDB SQL that gives the same rows."""

from __future__ import annotations

import uuid
from functools import reduce
from operator import mul

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .catalogue import RANK_SQL, SQL_POINTS, UI3, dominates_sql, leaf_rows_for, named_index, named_points, points_sql, scores_sql, top_query, top_sql
from .functions import analytic
from .functions.dominance import columns, dominates
from .operators.boxes import catalog, light_bounds, score_all, score_small
from .operators.counting import grouped_scores, nested_loop_scores, score_scan
from .operators.shortlist import area_shortlist, topk_ranked
from .operators.skyline import skyline, skyline_grouped
from .operators.store import ScoreStore
from .plans.metrics import score_curves
from .plans.planner import topk, topk_grouped, topk_points
from .plans.storage import removed, shared_dir
from .sources import datasource
from .sources.generators import DOMAIN, family_points, family_sql
from .sources.tables import load
from .spec import DominanceSpec, Pref
from .sqlapi import sql_topk
from .streaming.streams import asof_scores, keep_scores, keep_skyline, run_windows, stream_table

_Q: dict = {}
_S: dict = {}
D2, D3 = dominates_sql("a", "b", 2), dominates_sql("a", "b", 3)
SCORED = "scored AS (SELECT a.pid, count(b.pid) AS score FROM p a LEFT JOIN p b ON {} GROUP BY a.pid)"


def _add(name: str, run, sql: str | None = None) -> None:
    _Q[name] = run
    if sql:
        _S[name] = sql


# Data size: whole tables of growing numbers of rows.
KEYS = {"supplier": "s_suppkey", "customer": "c_custkey", "part": "p_partkey", "orders": "o_orderkey"}


def _sized(table: str):
    def run(spark, sf):
        points = family_points(load(spark, sf, table), KEYS[table], "ui", 3).persist()
        return topk_points(points, 3, 16, "traverse_level", leaf_rows=leaf_rows_for(points.count()), fanout=8)

    return run


for _t, _key in KEYS.items():
    _add(f"topdom_ui_rows_{_t}", _sized(_t), f"WITH p AS MATERIALIZED ({family_sql(_t, _key, 'ui', 3)}), {SCORED.format(D3)} {RANK_SQL} LIMIT 16")


# Bounds by location, and the cost model.
def _corners(spark: SparkSession) -> tuple[list[tuple], DataFrame]:
    rows = [(i, *([i * DOMAIN // 10] * 3)) for i in range(10)]
    return rows, spark.createDataFrame(rows, "pid long, x1 long, x2 long, x3 long")


def _bounds_exact(spark, sf):
    points, d = named_points(spark, sf, UI3)
    return score_scan(_corners(spark)[1], points, d).select(F.col("pid").alias("step"), F.col("score").alias("bound"))


def _bounds_light(spark, sf):
    """(step, exact, holds, light, looseness, modelled bounds and accesses); the light bound comes from the catalog alone."""
    points, d = named_points(spark, sf, UI3)
    n, index, (rows, corners) = points.count(), named_index(spark, sf, UI3), _corners(spark)
    light = light_bounds(np.array([r[1:] for r in rows], float), catalog(index))
    f = leaf_rows_for(n)
    told = [(i, int(b), float(analytic.score_exact(i / 10, n, d)), float(analytic.score_light(i / 10, n, f, d)), float(analytic.accesses_exact(i / 10, n, f, d)), float(analytic.accesses_light(i / 10, n, f, d))) for i, b in enumerate(light)]
    model = spark.createDataFrame(told, "pid long, light long, model_exact double, model_light double, reads_exact double, reads_light double")
    return score_scan(corners, points, d).join(F.broadcast(model), "pid").select(F.col("pid").alias("step"), F.col("score").alias("exact"), (F.col("light") >= F.col("score")).alias("holds"), "light", F.try_divide("light", "score").alias("looseness"), "model_exact", "model_light", "reads_exact", "reads_light")


_CORNER_SQL = f"WITH p AS MATERIALIZED ({points_sql(UI3)[0]}), c AS (SELECT i AS step, i * {DOMAIN // 10} AS v FROM range(10) t(i)), e AS (SELECT step, count(p.pid) AS bound FROM c LEFT JOIN p ON x1 >= v AND x2 >= v AND x3 >= v AND (x1 > v OR x2 > v OR x3 > v) GROUP BY step)"
_add("bounds_exact", _bounds_exact, f"{_CORNER_SQL} SELECT step, bound FROM e")
_add("bounds_light", lambda s, f: _bounds_light(s, f).select("step", "exact", "holds"), f"{_CORNER_SQL} SELECT step, bound AS exact, true AS holds FROM e")
_add("bounds_looseness", _bounds_light)


def _model(n: int = 1_000_000, f: int = 100, d: int = 3) -> list[tuple]:
    steps = [(i, i / 10) for i in range(10)]
    return [(i, round(analytic.score_exact(v, n, d)), round(analytic.score_light(v, n, f, d)), round(analytic.accesses_exact(v, n, f, d)), round(analytic.accesses_light(v, n, f, d))) for i, v in steps]


_LEVELS = "WITH v AS (SELECT i AS step, i / 10.0::DOUBLE AS v FROM range(10) t(i)), l AS (SELECT i AS level, m, power(1 / m, 1 / 3.0::DOUBLE) AS s FROM (VALUES (0, 10000.0::DOUBLE), (1, 100.0::DOUBLE), (2, 1.0::DOUBLE)) t(i, m)), r AS (SELECT step, level, m * (power(least(1, greatest(0, 1 - v + s)), 3) - power(least(1, greatest(0, 1 - v - s)), 3)) AS reads FROM v, l)"
_add("analytic_accesses", lambda s, f: s.createDataFrame([(i, b, c) for i, _, _, b, c in _model()], "step long, reads_exact long, reads_light long"), f"{_LEVELS} SELECT step, CAST(round(sum(reads)) AS BIGINT) AS reads_exact, CAST(round(sum(reads) FILTER (level > 0)) AS BIGINT) AS reads_light FROM r GROUP BY step")
_add("analytic_scores", lambda s, f: s.createDataFrame([(i, a, b) for i, a, b, _, _ in _model()], "step long, exact long, light long"), f"{_LEVELS} SELECT step, CAST(round(1000000 * power(1 - v, 3)) AS BIGINT) AS exact, CAST(round(1000000 * power(least(1, 1 - v + s), 3)) AS BIGINT) AS light FROM v, l WHERE level = 0")
_add("page_costs", lambda s, f: s.createDataFrame([(n, int(analytic.pages_nested_loop(n, 100, 50)), int(analytic.pages_bulk_load(n, 100, 50))) for n in (250_000, 500_000, 1_000_000, 2_000_000, 4_000_000)], "n long, nested_loop long, bulk_load long"), "SELECT CAST(n AS BIGINT) AS n, CAST(n / 100.0 * (1 + n / 5000.0) AS BIGINT) AS nested_loop, CAST(n / 100.0 * (2 + 2 * ceil(ln(n / 5000.0) / ln(49))) AS BIGINT) AS bulk_load FROM (VALUES (250000), (500000), (1000000), (2000000), (4000000)) t(n)")

# Scores of all points by the index and by slices of a dimension.
_ALL = f"{scores_sql(UI3)} SELECT pid, score FROM scored"
_add("scores_all_index", lambda s, f: score_all(*named_points(s, f, UI3), lambda: named_index(s, f, UI3)).select("pid", F.col("score").cast("long").alias("score")), _ALL)
_add("dominance_pairs_bucketed", lambda s, f: grouped_scores(named_points(s, f, "part")[0].withColumn("_all", F.lit(0)), 2, "_all").select("pid", "score"), f"{scores_sql('part')} SELECT pid, score FROM scored")


# Answers held against each other.
def _curves(name: str):
    def run(spark, sf):
        points, d = named_points(spark, sf, name)
        sky = skyline(points, d).persist()
        index = named_index(spark, sf, name)
        top = topk_points(points, d, sky.count(), "traverse_level", index=index)
        return score_curves(top, score_small(sky, index)).select("place", F.col("top_score").cast("long").alias("top_score"), F.col("skyline_score").cast("long").alias("skyline_score"))

    return run


def _sky_sql(d: int) -> str:
    return f"SELECT pid FROM p b WHERE NOT EXISTS (SELECT 1 FROM p a WHERE {dominates_sql('a', 'b', d)})"


for _n, _d in (("users", 3), ("part", 2), (UI3, 3)):
    _add(f"skyline_vs_top_scores_{_n.partition(':')[0]}", _curves(_n), f"{scores_sql(_n)}, sky AS MATERIALIZED ({_sky_sql(_d)}), t AS (SELECT row_number() OVER (ORDER BY score DESC, pid) AS place, score FROM scored), u AS (SELECT row_number() OVER (ORDER BY score DESC, pid) AS place, score FROM scored JOIN sky USING (pid)) SELECT CAST(place AS INTEGER) AS place, t.score AS top_score, u.score AS skyline_score FROM t JOIN u USING (place)")


def _agreement(spark, sf):
    points, d = named_points(spark, sf, UI3)
    top, sky, by_sum = top_query(UI3, 16)(spark, sf).select("pid"), skyline(points, d).select("pid"), topk_ranked(points, F.expr("x1 + x2 + x3"), 16).select("pid")
    pairs = (("top_and_skyline", top.intersect(sky)), ("top_and_sum", top.intersect(by_sum)), ("sum_less_skyline", by_sum.exceptAll(sky)), ("any", top.union(sky).union(by_sum).distinct()))
    return reduce(DataFrame.unionAll, (df.agg(F.lit(name).alias("what"), F.count("*").alias("n")) for name, df in pairs))


_add("agreement_three_queries", _agreement, f"{scores_sql(UI3)}, top AS MATERIALIZED (SELECT pid FROM scored ORDER BY score DESC, pid LIMIT 16), sky AS MATERIALIZED ({_sky_sql(3)}), bysum AS MATERIALIZED (SELECT pid FROM p ORDER BY x1 + x2 + x3, pid LIMIT 16) SELECT 'top_and_skyline' AS what, count(*) AS n FROM (FROM top INTERSECT FROM sky) UNION ALL SELECT 'top_and_sum', count(*) FROM (FROM top INTERSECT FROM bysum) UNION ALL SELECT 'sum_less_skyline', count(*) FROM (FROM bysum EXCEPT FROM sky) UNION ALL SELECT 'any', count(*) FROM (FROM top UNION FROM sky UNION FROM bysum)")


def _area_recall(family: str, domain: int):
    def run(spark, sf):
        points, d = named_points(spark, sf, f"orders:{family}:3")
        found = area_shortlist(points, d, 16, 64, domain)
        least = top_query(f"orders:{family}:3", 16)(spark, sf).agg(F.min("score").alias("least"))
        return found.join(F.broadcast(least), F.col("score") >= F.col("least")).agg(F.count("*").alias("hits"))

    return run


for _f, _m in (("ui", 1), ("co", 10)):
    _w = f"{DOMAIN * _m}.0::DOUBLE"
    _area = f"((1.0::DOUBLE - x1 / {_w}) * (1.0::DOUBLE - x2 / {_w})) * (1.0::DOUBLE - x3 / {_w})"
    _add(f"area_recall_{_f}", _area_recall(_f, DOMAIN * _m), f"{scores_sql(f'orders:{_f}:3')}, few AS (SELECT pid FROM p ORDER BY {_area} DESC, pid LIMIT 64), s AS (SELECT score FROM scored JOIN few USING (pid) ORDER BY score DESC, pid LIMIT 16) SELECT count(*) AS hits FROM s WHERE score >= (SELECT min(score) FROM (SELECT score FROM scored ORDER BY score DESC, pid LIMIT 16))")
_add("dominating_area", lambda s, f: named_points(s, f, UI3)[0].select("pid", F.floor(reduce(mul, (F.lit(1.0) - F.col(f"x{i}") / F.lit(float(DOMAIN)) for i in (1, 2, 3))) * 1000).alias("area")), f"SELECT pid, CAST(floor((((1.0::DOUBLE - x1 / {DOMAIN}.0::DOUBLE) * (1.0::DOUBLE - x2 / {DOMAIN}.0::DOUBLE)) * (1.0::DOUBLE - x3 / {DOMAIN}.0::DOUBLE)) * 1000) AS BIGINT) AS area FROM ({points_sql(UI3)[0]})")


# Rescaled dimensions leave the answer as it is; a subspace is another query.
def _rescaled(spark, sf):
    points, d = named_points(spark, sf, UI3)
    other = points.select("pid", (F.col("x1") * 1000 + 7).alias("x1"), (F.col("x2") * F.col("x2")).alias("x2"), F.log1p("x3").alias("x3"), "w").persist()
    return topk_points(other, d, 16, "traverse_level", leaf_rows=leaf_rows_for(other.count()), fanout=8)


_add("invariance_rescaled", _rescaled, top_sql(UI3, 16))
_SPACE = DominanceSpec([Pref("p_size"), Pref("p_retailprice"), Pref("length(p_name)", "max")], "p_partkey")
_add("subspace_two_of_three", lambda s, f: topk(load(s, f, "part"), _SPACE.project([0, 2]), 16, "nested_loop"), f"WITH p AS MATERIALIZED (SELECT p_partkey AS pid, p_size AS x1, -length(p_name) AS x2 FROM part), {SCORED.format(D2)} {RANK_SQL} LIMIT 16")
_add("score_page_two", lambda s, f: nested_loop_scores(*named_points(s, f, "part")).orderBy(F.desc("score"), "pid").offset(16).limit(16), f"{scores_sql('part')} SELECT pid, score FROM scored ORDER BY score DESC, pid LIMIT 16 OFFSET 16")


# Points assembled from expressions, texts, dates, JSON and joins.
def _spec_query(table: str, prefs: list[Pref], key: str, k: int, prepare=lambda df: df):
    return lambda s, f: topk(prepare(load(s, f, table)), DominanceSpec(prefs, key), k, leaf_rows=4096, fanout=8)


def _p_sql(select: str, d: int, k: int) -> str:
    return f"WITH p AS MATERIALIZED ({select}), {SCORED.format(dominates_sql('a', 'b', d))} {RANK_SQL} LIMIT {k}"


_add("expr_dims", _spec_query("part", [Pref("p_retailprice / p_size"), Pref("length(p_name)")], "p_partkey", 16), _p_sql("SELECT p_partkey AS pid, p_retailprice / p_size AS x1, length(p_name) AS x2 FROM part", 2, 16))
_add("filter_predicates", _spec_query("part", [Pref("p_size"), Pref("p_retailprice")], "p_partkey", 16, lambda df: df.where("p_size BETWEEN 5 AND 45 AND p_type IN ('ECONOMY', 'PROMO', 'SMALL') AND p_name LIKE '%ed%' AND p_brand IS NOT NULL")), _p_sql("SELECT p_partkey AS pid, p_size AS x1, p_retailprice AS x2 FROM part WHERE p_size BETWEEN 5 AND 45 AND p_type IN ('ECONOMY', 'PROMO', 'SMALL') AND p_name LIKE '%ed%' AND p_brand IS NOT NULL", 2, 16))
_add("recency_dims", _spec_query("orders", [Pref("o_totalprice"), Pref("datediff(date'2005-01-01', o_orderdate)"), Pref("month(o_orderdate)", "max")], "o_orderkey", 16), _p_sql("SELECT o_orderkey AS pid, o_totalprice AS x1, date_diff('day', CAST(o_orderdate AS DATE), DATE '2005-01-01') AS x2, -month(o_orderdate) AS x3 FROM orders", 3, 16))
_add("json_dims", _spec_query("events", [Pref("k", "max"), Pref("n", "max"), Pref("errors")], "user_id", 16, lambda df: df.groupBy("user_id").agg(F.sum(F.get_json_object("props", "$.k").cast("long")).alias("k"), F.count("*").alias("n"), F.count_if(F.col("event_type") == "error").alias("errors"))), _p_sql("SELECT user_id AS pid, -sum(CAST(json_extract_string(props, '$.k') AS BIGINT)) AS x1, -count(*) AS x2, count(*) FILTER (event_type = 'error') AS x3 FROM events GROUP BY user_id", 3, 16))


def _by_region(spark, sf):
    places = load(spark, sf, "nation").join(F.broadcast(load(spark, sf, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "r_name")
    rows = load(spark, sf, "supplier").join(F.broadcast(places), F.col("s_nationkey") == F.col("n_nationkey"))
    points = rows.select(F.col("s_suppkey").alias("pid"), "r_name", F.col("s_acctbal").alias("x1"), F.col("s_nationkey").alias("x2"))
    return topk_grouped(points, 2, 3, "r_name").withColumn("rank", F.col("rank").cast("int"))


_add("topdom_by_region", _by_region, f"WITH p AS MATERIALIZED (SELECT s_suppkey AS pid, r_name, s_acctbal AS x1, s_nationkey AS x2 FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey), s AS (SELECT a.r_name, a.pid, count(b.pid) AS score FROM p a LEFT JOIN p b ON a.r_name = b.r_name AND {D2} GROUP BY a.r_name, a.pid) SELECT r_name, CAST(row_number() OVER (PARTITION BY r_name ORDER BY score DESC, pid) AS INTEGER) AS rank, pid, score FROM s QUALIFY rank <= 3")


def _customers(spark, sf) -> DataFrame:
    c = load(spark, sf, "customer")
    return family_points(c, "c_custkey", "ui", 3).join(c.select(F.col("c_custkey").cast("long").alias("pid"), F.col("c_mktsegment").alias("segment"), "c_nationkey"), "pid")


_CUSTOMERS = f"SELECT q.*, c_mktsegment AS segment, c_nationkey FROM ({family_sql('customer', 'c_custkey', 'ui', 3)}) q JOIN customer ON pid = c_custkey"
_add("skyline_by_segment", lambda s, f: skyline_grouped(_customers(s, f), 3, "segment").select("segment", "pid"), f"WITH p AS MATERIALIZED ({_CUSTOMERS}) SELECT segment, pid FROM p b WHERE NOT EXISTS (SELECT 1 FROM p a WHERE a.segment = b.segment AND {D3})")


def _rollup(spark, sf):
    places = load(spark, sf, "nation").join(F.broadcast(load(spark, sf, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    points = _customers(spark, sf).persist()
    return nested_loop_scores(points, 3).join(points.select("pid", "c_nationkey"), "pid").join(F.broadcast(places), F.col("c_nationkey") == F.col("n_nationkey")).rollup("r_name", "n_name").agg(F.count("*").alias("n"), F.sum("score").alias("total"), F.max("score").alias("best"))


_add("score_rollup_region_nation", _rollup, f"WITH p AS MATERIALIZED ({_CUSTOMERS}), {SCORED.format(D3)} SELECT r_name, n_name, count(*) AS n, CAST(sum(score) AS BIGINT) AS total, max(score) AS best FROM scored JOIN p USING (pid) JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
#: Years of the given tables, for the SQL; the query takes the years that it finds.
YEARS = range(1995, 2002)


def _pivot(spark, sf):
    points, d = named_points(spark, sf, "supplier_year")
    scored = score_small(points, named_index(spark, sf, "supplier_year")).select(F.floor(F.col("pid") / 10000).alias("supplier"), F.concat(F.lit("y"), (F.col("pid") % 10000).cast("string")).alias("y"), F.col("score").cast("long").alias("score"))
    return scored.groupBy("supplier").pivot("y").agg(F.max("score"))


_add("topdom_pivot_year", _pivot, f"{scores_sql('supplier_year')} SELECT pid // 10000 AS supplier, {', '.join(f'max(score) FILTER (pid % 10000 = {y}) AS y{y}' for y in YEARS)} FROM scored GROUP BY 1")
_add("approx_dims", lambda s, f: topk(load(s, f, "lineitem").groupBy("l_suppkey").agg(F.approx_count_distinct("l_partkey").alias("parts"), F.percentile_approx("l_extendedprice", 0.5).alias("middle")), DominanceSpec([Pref("parts", "max"), Pref("middle")], "l_suppkey"), 16, "nested_loop"))


# Joins by dominance, by time and by intervals.
def _dominated(spark, sf):
    points, d = named_points(spark, sf, "part")
    best = skyline(points, d).select(*(F.col(f"x{i + 1}").alias(f"y{i + 1}") for i in range(d))).distinct()
    return points.join(best, dominates(columns("y", d), columns("x", d)), "left_semi").select("pid")


_add("dominated_part", _dominated, f"WITH p AS MATERIALIZED ({SQL_POINTS['part'][0]}) SELECT pid FROM p b WHERE EXISTS (SELECT 1 FROM p a WHERE {D2})")


def _dominators(spark, sf):
    p = load(spark, sf, "supplier").select(F.col("s_suppkey").alias("pid"), F.col("s_acctbal").alias("x1"), F.col("s_nationkey").alias("x2"))
    q = load(spark, sf, "supplier").select(F.col("s_suppkey").alias("other"), F.col("s_acctbal").alias("y1"), F.col("s_nationkey").alias("y2"))
    best = q.where(dominates(columns("y", 2), [F.col("x1").outer(), F.col("x2").outer()])).orderBy("y1", "other").limit(3)
    found = p.lateralJoin(best).select("pid", "y1", "other")
    return found.withColumn("place", F.row_number().over(Window.partitionBy("pid").orderBy("y1", "other"))).select("pid", "place", "other")


_add("lateral_dominators", _dominators, f"WITH p AS (SELECT s_suppkey AS pid, s_acctbal AS x1, s_nationkey AS x2 FROM supplier) SELECT b.pid AS pid, CAST(row_number() OVER (PARTITION BY b.pid ORDER BY a.x1, a.pid) AS INTEGER) AS place, a.pid AS other FROM p b JOIN p a ON {D2} QUALIFY place <= 3")


def _asof(spark, sf):
    events = load(spark, sf, "events")
    days = events.groupBy(F.col("user_id").alias("pid"), F.date_trunc("day", "ts").alias("ts")).agg(F.count("*").alias("score"))
    return asof_scores(events.select(F.col("user_id").alias("pid"), F.col("ts").cast("timestamp").alias("ts"), "event_id"), days.select("pid", (F.col("ts").cast("timestamp") + F.expr("INTERVAL 1 DAY")).alias("ts"), "score")).select("event_id", "pid", "score")


_add("asof_score", _asof, "WITH s AS (SELECT user_id AS pid, date_trunc('day', ts) + INTERVAL 1 DAY AS ts, count(*) AS score FROM events GROUP BY 1, 2) SELECT e.event_id, e.user_id AS pid, s.score FROM events e ASOF LEFT JOIN s ON e.user_id = s.pid AND e.ts >= s.ts")


def _interval(spark, sf):
    """Orders of the six days after each order day: both sides meet by week, a day asks its own week and the next."""
    day = F.datediff(F.col("o_orderdate"), F.lit("1990-01-01").cast("date"))
    o = load(spark, sf, "orders").groupBy(day.alias("day")).agg(F.count("*").alias("n"))
    asked = o.select(F.col("day").alias("from_day"), F.explode(F.array(F.floor(F.col("day") / 7), F.floor(F.col("day") / 7) + 1)).alias("week"))
    near = asked.join(o.withColumn("week", F.floor(F.col("day") / 7)), "week").where("day BETWEEN from_day AND from_day + 6")
    return near.groupBy("from_day").agg(F.sum("n").alias("orders"))


_add("interval_orders", _interval, "WITH o AS (SELECT date_diff('day', DATE '1990-01-01', CAST(o_orderdate AS DATE)) AS day, count(*) AS n FROM orders GROUP BY 1) SELECT CAST(a.day AS INTEGER) AS from_day, CAST(sum(b.n) AS BIGINT) AS orders FROM o a JOIN o b ON b.day BETWEEN a.day AND a.day + 6 GROUP BY a.day")


# Streams that keep state, and SQL calls.
def _part_stream(spark: SparkSession, sf: str) -> DataFrame:
    stream = stream_table(spark, f"{sf}/part.parque[t]", load(spark, sf, "part").schema, bytes_per_batch=1 << 30)
    return stream.select(F.col("p_partkey").alias("pid"), F.col("p_size").alias("x1"), F.col("p_retailprice").alias("x2"), F.lit(1).cast("long").alias("w"), F.lit("i").alias("op"))


def _with_offsets(spark: SparkSession, run):
    place = f"{shared_dir(spark)}/offsets-{uuid.uuid4().hex}"
    try:
        return run(place)
    finally:
        removed(spark, place)


def _stream_scores(spark, sf):
    stream = _part_stream(spark, sf)
    names = [c for c in stream.columns if c != "op"]
    start = ScoreStore(spark.createDataFrame([], "pid long, x1 int, x2 double, w long, score long").select(*names, "score"), 2)
    return _with_offsets(spark, lambda place: keep_scores(stream, start, place).rows.select("pid", "score"))


def _stream_skyline(spark, sf):
    stream = _part_stream(spark, sf).drop("op")
    return _with_offsets(spark, lambda place: keep_skyline(stream, 2, place, spark.createDataFrame([], stream.schema)).select("pid"))


_add("stream_scores", _stream_scores, f"{scores_sql('part')} SELECT pid, score FROM scored")
_add("stream_skyline", _stream_skyline, f"WITH p AS MATERIALIZED ({SQL_POINTS['part'][0]}) {_sky_sql(2)}")
_add("stream_unique", lambda s, f: run_windows(s, stream_table(s, f"{f}/events.parque[t]", load(s, f, "events").schema), "tumbling", 3, unique=["event_id"]))


_add("sql_call", lambda s, f: (load(s, f, "part").createOrReplaceTempView("part_rows"), sql_topk(s, "TOP 16 DOMINATING FROM part_rows BY p_partkey ON p_size, p_retailprice MIN USING nested_loop"))[1], top_sql("part", 16))


def _generated(spark, sf):
    datasource.register(spark)
    n = load(spark, sf, "orders").count()
    return spark.read.format("domgen").options(family="ac", n=n, d=3, partitions=max(8, n // 100_000)).load().select("pid", "x1", "x2", "x3")


_KEYS_SQL = "(SELECT i AS k FROM range((SELECT count(*) FROM orders)) t(i))"
_add("io_domgen", _generated, f"SELECT pid, x1, x2, x3 FROM ({family_sql(_KEYS_SQL, 'k', 'ac', 3)})")


def queries() -> dict:
    return dict(_Q)


def oracle_sql() -> dict[str, str]:
    return dict(_S)
