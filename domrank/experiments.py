"""Registered queries that compare the searches: every method under every variant, costs by method, k and family, measured node
accesses, the joined route, sampled bounds, and windows in days."""

from __future__ import annotations

import time
import uuid
from functools import reduce

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .catalogue import RANK_SQL, UI3, _kept, bounded_top_sql, dominates_sql, named_index, named_points, points_sql, scores_sql, top_query, top_sql
from .functions import analytic
from .functions.dominance import columns, full, none, partial
from .operators.boxes import catalog, light_bounds
from .operators.counting import nested_loop_scores
from .operators.frontier import RunStats
from .operators.index import BlockIndex
from .operators.shortlist import topk_approx, topk_ranked
from .operators.skyline import skyline, skyline_sizes
from .plans.metrics import COST_SCHEMA, cost_rows, work_done
from .plans.planner import topk, topk_points
from .plans.storage import shared_dir
from .spec import DominanceSpec, Pref
from .sources.generators import DOMAIN, FAMILIES
from .sources.tables import load
from .streaming.streams import user_points, windowed_topk, windows

_Q: dict = {}
_S: dict = {}


def _add(name: str, run, sql: str | None = None) -> None:
    _Q[name] = run
    if sql:
        _S[name] = sql


# Skyline baselines through many rounds; the single counts on tables that fit a job for each skyline point.
for _f in FAMILIES:
    _c, _s = f"customer:{_f}:3", f"supplier:{_f}:3"
    _add(f"m_skyline_batch_{_f}_k16", top_query(_c, 16, "skyline_batch", batch=256), top_sql(_c, 16))
    _add(f"m_skyline_scan_{_f}_k4", top_query(_c, 4, "skyline_scan"), top_sql(_c, 4))
    _add(f"m_skyline_single_{_f}_k2", top_query(_s, 2, "skyline_single"), top_sql(_s, 2))
    _add(f"m_guided_exact_{_f}", top_query(_c, 16, "guided_exact"), top_sql(_c, 16))
    for _k in (1, 4, 64, 256):
        _add(f"m_guided_light_{_f}_k{_k}", top_query(_c, _k, "guided_light"), top_sql(_c, _k))

# Two tables of one size, by the other methods.
for _p in FAMILIES:
    for _a in FAMILIES:
        _add(f"bichromatic_light_{_p}_{_a}", top_query(f"customer:{_p}:3", 16, "guided_light", consumers=f"customer:{_a}:3:10"), top_sql(f"customer:{_p}:3", 16, consumers=f"customer:{_a}:3:10"))
for _m in ("skyline_batch", "skyline_scan", "guided_exact", "traverse_bound", "grid", "dyadic"):
    _add(f"bichromatic_{_m}", top_query("customer:ui:3", 4, _m, consumers="customer:ui:3:10"), top_sql("customer:ui:3", 4, consumers="customer:ui:3:10"))
_add("bichromatic_skyline_single", top_query("supplier:co:3", 2, "skyline_single", consumers="supplier:ui:3:10"), top_sql("supplier:co:3", 2, consumers="supplier:ui:3:10"))

# Sums with weights of zero and maxima with hundreds of ties, by every method.
MAX_SQL = f"{scores_sql('ties', agg='max(b.w)')} SELECT CAST(row_number() OVER (ORDER BY score DESC, pid) AS INTEGER) AS rank, pid, score FROM scored WHERE score IS NOT NULL ORDER BY score DESC, pid LIMIT 16"
for _m in ("nested_loop", "skyline_batch", "skyline_scan", "guided_exact", "guided_light", "traverse_bound", "traverse_level", "grid", "dyadic"):
    _add(f"sum_{_m}", top_query("ties", 16 if not _m.startswith("sky") else 4, _m, "sum"), top_sql("ties", 16 if not _m.startswith("sky") else 4, agg="coalesce(sum(b.w), 0)"))
    if _m != "dyadic":
        _add(f"max_{_m}", top_query("ties", 16, _m, "max"), MAX_SQL)

# The route of large catalogs, forced.
for _m in ("traverse_level", "traverse_bound", "guided_light"):
    _add(f"joined_{_m}", top_query("users", 5, _m, route="joined"), top_sql("users", 5))


# One table's points once, twice and four times over (further copies lie elsewhere).
SIZES = {f"x{c}": "orders:ui:3" + (":" + ":".join(str(10 * i) for i in range(c)) if c > 1 else "") for c in (1, 2, 4)}
for _c in ("x2", "x4"):
    for _m in ("guided_light", "traverse_bound", "traverse_level"):
        _add(f"size_{_c}_{_m}", top_query(SIZES[_c], 16, _m), bounded_top_sql(SIZES[_c], 16))

# Real data by k: three methods, small-preferred line items and large-preferred supplier years.
for _n, _whole in (("lineitem4", (1, 4)), ("supplier_year", (1, 4, 16))):
    for _k in (1, 4, 16, 64, 256):
        for _m in ("guided_light", "traverse_level", *(["skyline_batch"] if _k in _whole else [])):
            _add(f"real_{_n}_{_m}_k{_k}", top_query(_n, _k, _m), bounded_top_sql(_n, _k))


# Costs.
def _costs(spark, sf, runs: list[tuple[str, str, int]], of: str = "family string", label=lambda name, n: name.split(":")[1]) -> DataFrame:
    rows = []
    for name, method, k in runs:
        index, points = named_index(spark, sf, name), named_points(spark, sf, name)[0]
        n = _kept(spark, (sf, "rows of points", name), points.count)
        entries, stats = index.boxes + n, RunStats()
        before, began = work_done(spark), time.process_time()
        top_query(name, k, method, stats=stats)(spark, sf).collect()
        spent = time.process_time() - began
        tasks, shuffled = (b - a for a, b in zip(before, work_done(spark), strict=True))
        rows += cost_rows((label(name, n), method, k), stats, index.boxes, entries, spent, tasks, shuffled)
    return spark.createDataFrame(rows, f"{of}, method string, k int, {COST_SCHEMA}")


def _kept_costs(spark, sf, runs) -> DataFrame:
    """Cost rows of a session are measured once."""
    return _kept(spark, (sf, "costs", tuple(runs)), lambda: _costs(spark, sf, runs))


LAZY = ("guided_light", "traverse_bound", "traverse_level")
BY_METHOD = [(f"customer:{x}:3", m, 16) for x in FAMILIES for m in ("guided_exact", *LAZY, "skyline_batch")]
_add("cost_by_method", lambda s, f: _kept_costs(s, f, BY_METHOD))
_add("cost_by_n", lambda s, f: _costs(s, f, [(n, m, 16) for m in LAZY for n in ("customer:ui:3", *SIZES.values())], "n long", lambda name, n: n))
_add("cost_by_data", lambda s, f: _costs(s, f, [(n, m, k) for n in ("lineitem4", "supplier_year") for k in (1, 4, 16, 64, 256) for m in ("guided_light", "traverse_level")] + [("lineitem4", "skyline_batch", 1), ("lineitem4", "skyline_batch", 4)] + [("supplier_year", "skyline_batch", k) for k in (1, 4, 16)], "data string", lambda name, n: name))
_add("cost_by_k", lambda s, f: _costs(s, f, [(UI3, m, k) for m in LAZY for k in (1, 16, 256)]))
_add("cost_by_d", lambda s, f: _costs(s, f, [(f"customer:ui:{d}", m, 16) for m in LAZY for d in (2, 3, 4, 5)]))


#: (method that should read less, the other).
CLAIMS = (("guided_light", "guided_exact"), ("traverse_level", "traverse_bound"), ("guided_light", "skyline_batch"), ("traverse_level", "skyline_batch"))


def _claims(spark, sf) -> DataFrame:
    """(family, cheaper, dearer, faults_cheaper, faults_dearer, holds): the orderings reported for a buffer of 5 % of the tree."""
    rows = _kept_costs(spark, sf, BY_METHOD).where("buffer_pct = 5").select("family", "method", "faults")
    pairs = F.broadcast(spark.createDataFrame(list(CLAIMS), "cheaper string, dearer string"))
    left = rows.select("family", F.col("method").alias("cheaper"), F.col("faults").alias("faults_cheaper"))
    right = rows.select("family", F.col("method").alias("dearer"), F.col("faults").alias("faults_dearer"))
    return left.join(pairs, "cheaper").join(right, ["family", "dearer"]).withColumn("holds", F.col("faults_cheaper") < F.col("faults_dearer"))


_add("claims_by_method", _claims)


def _level_once(spark, sf) -> DataFrame:
    """The level order reads a node at most once for each role, so its faults don't depend on the buffer."""
    rows = []
    for f in FAMILIES:
        stats = RunStats()
        top_query(f"customer:{f}:3", 16, "traverse_level", stats=stats)(spark, sf).collect()
        seen = [(role, level, i) for _, role, level, i in stats.log]
        rows.append((f, len(seen) == len(set(seen)), all(a["gamma"] is None or b["gamma"] is None or a["gamma"] <= b["gamma"] for a, b in zip(stats.rounds, stats.rounds[1:], strict=False))))
    return spark.createDataFrame(rows, "family string, read_once boolean, gamma_rises boolean")


_add("level_order_reads_once", _level_once, "SELECT * FROM (VALUES ('ui', true, true), ('co', true, true), ('ac', true, true)) t(family, read_once, gamma_rises)")


def _corner_reads(spark, sf) -> DataFrame:
    """Nodes read for the bounds of corners along the diagonal: exact against light."""
    levels, rows = catalog(named_index(spark, sf, UI3)), []
    for i in range(10):
        low = np.full((1, 3), i * DOMAIN // 10, np.int64)
        exact, light = RunStats(), RunStats()
        light_bounds(low, levels, stats=exact, leaves=True)
        light_bounds(low, levels, stats=light)
        rows.append((i, exact.accesses(), light.accesses()))
    return spark.createDataFrame(rows, "step long, reads_exact long, reads_light long")


_add("corner_reads", _corner_reads)
_add("corner_reads_light_fewer", lambda s, f: _corner_reads(s, f).select("step", (F.col("reads_light") < F.col("reads_exact")).alias("fewer")).where("step BETWEEN 1 AND 8"), "SELECT i AS step, true AS fewer FROM range(1, 9) t(i)")


# A sample whose size follows from the error and its probability.
def _sampled(spark, sf) -> DataFrame:
    points, d = named_points(spark, sf, UI3)
    return topk_approx(points, d, 16, eps=0.05, delta=0.01).join(nested_loop_scores(points, d).withColumnRenamed("score", "truth"), "pid").agg(F.count("*").alias("n"), F.count_if(F.col("truth").between(F.col("score_lo"), F.col("score_hi"))).alias("held"))


_add("sampled_bounds_hold", _sampled, "SELECT CAST(16 AS BIGINT) AS n, CAST(16 AS BIGINT) AS held")

# Scores as shares, quantiles and cubes.
_add("score_percent_rank", lambda s, f: nested_loop_scores(*named_points(s, f, "users")).select("pid", F.floor(F.percent_rank().over(Window.orderBy("score")) * 1000000).alias("share")), f"{scores_sql('users')} SELECT pid, CAST(floor(percent_rank() OVER (ORDER BY score) * 1000000) AS BIGINT) AS share FROM scored")
_add("score_quantiles", lambda s, f: nested_loop_scores(*named_points(s, f, "part")).agg(*(F.expr(f"percentile_disc({q}) WITHIN GROUP (ORDER BY score)").cast("long").alias(f"q{int(q * 100)}") for q in (0.25, 0.5, 0.75))), f"{scores_sql('part')} SELECT {', '.join(f'quantile_disc(score, {q}) AS q{int(q * 100)}' for q in (0.25, 0.5, 0.75))} FROM scored")


def _branded(spark, sf) -> DataFrame:
    brands = load(spark, sf, "part").select(F.col("p_partkey").cast("long").alias("pid"), "p_brand", "p_type")
    return nested_loop_scores(*named_points(spark, sf, "part")).join(brands, "pid")


_add("score_cube", lambda s, f: _branded(s, f).cube("p_brand", "p_type").agg(F.count("*").alias("n"), F.max("score").alias("best")), f"{scores_sql('part')} SELECT p_brand, p_type, count(*) AS n, max(score) AS best FROM scored JOIN part ON pid = p_partkey GROUP BY CUBE (p_brand, p_type)")


_add("score_grouping_sets", lambda s, f: _branded(s, f).groupingSets([["p_brand"], ["p_type"], []], "p_brand", "p_type").agg(F.count("*").alias("n"), F.max("score").alias("best")), f"{scores_sql('part')} SELECT p_brand, p_type, count(*) AS n, max(score) AS best FROM scored JOIN part ON pid = p_partkey GROUP BY GROUPING SETS ((p_brand), (p_type), ())")

# Sizes of group skylines by a grouped aggregate.
_SEGMENTS = f"SELECT q.*, c_mktsegment AS segment FROM ({points_sql('customer:ui:3')[0]}) q JOIN customer ON pid = c_custkey"


def _segments(spark, sf) -> DataFrame:
    rows = load(spark, sf, "customer").select(F.col("c_custkey").cast("long").alias("pid"), F.col("c_mktsegment").alias("segment"))
    return skyline_sizes(named_points(spark, sf, "customer:ui:3")[0].join(rows, "pid"), 3, "segment")


_add("skyline_sizes_by_segment", _segments, f"WITH p AS MATERIALIZED ({_SEGMENTS}) SELECT segment, count(*) AS size FROM p b WHERE NOT EXISTS (SELECT 1 FROM p a WHERE a.segment = b.segment AND {dominates_sql('a', 'b', 3)}) GROUP BY segment")


# Points against boxes: what a part dominates of the boxes around brands.
def _point_boxes(spark, sf) -> DataFrame:
    points, d = named_points(spark, sf, "part")
    brands = load(spark, sf, "part").select(F.col("p_partkey").cast("long").alias("pid"), "p_brand")
    boxes = points.join(brands, "pid").groupBy("p_brand").agg(*(F.min(f"x{i}").alias(f"lo{i}") for i in (1, 2)), *(F.max(f"x{i}").alias(f"hi{i}") for i in (1, 2)))
    p, low, high = columns("x", d), columns("lo", d), columns("hi", d)
    return points.join(F.broadcast(boxes)).groupBy("p_brand").agg(*(F.count_if(test).alias(name) for name, test in (("whole", full(p, low)), ("part", partial(p, low, high)), ("nothing", none(p, high)))))


_LOW, _HIGH = ("x1 <= {0}1 AND x2 <= {0}2 AND (x1 < {0}1 OR x2 < {0}2)".format(e) for e in ("lo", "hi"))
_add("point_box_relations", _point_boxes, f"WITH p AS MATERIALIZED ({points_sql('part')[0]}), b AS (SELECT p_brand, min(x1) AS lo1, min(x2) AS lo2, max(x1) AS hi1, max(x2) AS hi2 FROM p JOIN part ON pid = p_partkey GROUP BY p_brand) SELECT p_brand, count(*) FILTER ({_LOW}) AS whole, count(*) FILTER (({_HIGH}) AND NOT ({_LOW})) AS part, count(*) FILTER (NOT ({_HIGH})) AS nothing FROM p, b GROUP BY p_brand")

# The best point of any rising function lies in the skyline.
RISING = {"sum": "x1 + x2 + x3", "weighted": "5 * x1 + 2 * x2 + x3", "largest": "greatest(x1, x2, x3) * 4 + x1 + x2 + x3"}


def _rising(spark, sf) -> DataFrame:
    points, d = named_points(spark, sf, UI3)
    best = [topk_ranked(points, F.expr(e), 1).select(F.lit(name).alias("f"), "pid") for name, e in RISING.items()]
    return reduce(DataFrame.unionAll, best).join(F.broadcast(skyline(points, d).select("pid")), "pid", "left_semi").select("f", "pid")


_add("skyline_holds_best", _rising, f"WITH p AS MATERIALIZED ({points_sql(UI3)[0]}) " + " UNION ALL ".join(f"(SELECT '{name}' AS f, pid FROM p ORDER BY {e}, pid LIMIT 1)" for name, e in RISING.items()))

# One join under each hint.
for _hint in ("merge", "shuffle_hash", "broadcast"):
    _add(f"join_hint_{_hint}", lambda s, f, h=_hint: load(s, f, "orders").join(load(s, f, "customer").hint(h), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("n")), "SELECT c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1")

# The model's ratio of both bounds, and how often boxes of two extents meet.
_CASES = [(v, n, d) for v in (0.1, 0.5) for n in (10_000, 1_000_000) for d in (2, 4)]
_add("analytic_ratio", lambda s, f: s.createDataFrame([(v, n, d, analytic.light_ratio(v, n, 100, d) >= 1, analytic.light_ratio(v, 100 * n, 100, d) <= analytic.light_ratio(v, n, 100, d)) for v, n, d in _CASES], "v double, n long, d int, looser boolean, falls_with_n boolean"), "SELECT v::DOUBLE AS v, n::BIGINT AS n, d::INTEGER AS d, true AS looser, true AS falls_with_n FROM (VALUES (0.1), (0.5)) a(v), (VALUES (10000), (1000000)) b(n), (VALUES (2), (4)) c(d)")
_add("analytic_partial", lambda s, f: s.createDataFrame([(i, j, d, round(1e6 * analytic.p_partial(i / 10, j / 10, d))) for i in range(0, 8, 2) for j in range(0, 8, 2) for d in (2, 3)], "a long, b long, d int, share long"), "SELECT a, b, d::INTEGER AS d, CAST(round(1e6 * (1 - pow(greatest(0, 1 - (a + b) / 10.0::DOUBLE), d))) AS BIGINT) AS share FROM range(0, 8, 2) x(a), range(0, 8, 2) y(b), (VALUES (2), (3)) z(d)")


# An index written and read again answers as before.
def _index_trip(spark, sf) -> DataFrame:
    index, path = named_index(spark, sf, UI3), f"{shared_dir(spark)}/index-{uuid.uuid4().hex}"
    index.save(path)
    again = BlockIndex.load(spark, path, index.d, len(index.levels), index.leaf_rows, index.fanout)
    return topk_points(named_points(spark, sf, UI3)[0], 3, 16, "traverse_level", index=again).withColumn("score", F.col("score").cast("long"))


_add("io_index_trip", _index_trip, top_sql(UI3, 16))

# Maps and shapes of texts as preference columns.
_add("map_dims", lambda s, f: load(s, f, "events").groupBy("user_id").agg(F.count_if(F.col("event_type") == "error").alias("errors"), F.count("*").alias("n")).select("user_id", F.map_from_arrays(F.array(F.lit("errors"), F.lit("n")), F.array("errors", "n")).alias("m")).transform(lambda df: topk(df, DominanceSpec([Pref("element_at(m, 'errors')"), Pref("element_at(m, 'n')", "max")], "user_id"), 16, "nested_loop")), f"WITH p AS MATERIALIZED (SELECT user_id AS pid, count(*) FILTER (event_type = 'error') AS x1, -count(*) AS x2 FROM events GROUP BY user_id), scored AS (SELECT a.pid, count(b.pid) AS score FROM p a LEFT JOIN p b ON {dominates_sql('a', 'b', 2)} GROUP BY a.pid) {RANK_SQL} LIMIT 16")
_add("json_struct_dims", lambda s, f: topk(load(s, f, "events").withColumn("j", F.from_json("props", "k long")).groupBy("user_id").agg(F.sum("j.k").alias("k"), F.max("j.k").alias("top")), DominanceSpec([Pref("k", "max"), Pref("top")], "user_id"), 16, "nested_loop"), f"WITH p AS MATERIALIZED (SELECT user_id AS pid, -sum(k) AS x1, max(k) AS x2 FROM (SELECT user_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events) GROUP BY user_id), scored AS (SELECT a.pid, count(b.pid) AS score FROM p a LEFT JOIN p b ON {dominates_sql('a', 'b', 2)} GROUP BY a.pid) {RANK_SQL} LIMIT 16")
_add("text_shape_dims", lambda s, f: topk(load(s, f, "documents"), DominanceSpec([Pref("size(split(text, '\n'))", "max"), Pref("regexp_count(text, '[0-9]')"), Pref("length(text)", "max")], "doc_id"), 16, "nested_loop"), f"WITH p AS MATERIALIZED (SELECT doc_id AS pid, -len(string_split(text, chr(10))) AS x1, len(regexp_extract_all(text, '[0-9]')) AS x2, -length(text) AS x3 FROM documents), scored AS (SELECT a.pid, count(b.pid) AS score FROM p a LEFT JOIN p b ON {dominates_sql('a', 'b', 3)} GROUP BY a.pid) {RANK_SQL} LIMIT 16")


# Windows of events by their first day.
def _days(kind: str):
    def run(spark, sf) -> DataFrame:
        points = user_points(load(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp_ntz")), windows(kind))
        numbered = points.withColumn("start", F.datediff(F.to_date("start"), F.lit("1970-01-01").cast("date")) * 86400)
        return windowed_topk(numbered.withColumn("start", F.timestamp_seconds("start")), 3).select(F.floor(F.unix_timestamp("start") / 86400).alias("day"), F.col("rank").cast("int").alias("rank"), "pid", "score")

    return run


_D2 = dominates_sql("a", "b", 2)
for _kind, _starts in (("tumbling", "0"), ("sliding", "0, 7")):
    _add(f"batch_{_kind}_days", _days(_kind), f"WITH e AS (SELECT user_id, value, CAST(floor(epoch(ts) / 86400) AS BIGINT) AS day FROM events), k AS (SELECT unnest([{_starts}]) AS back), p AS MATERIALIZED (SELECT day - day % 7 - back AS day, user_id AS pid, -count(*) AS x1, -sum(CAST(round(value * 100) AS BIGINT)) AS x2 FROM e, k GROUP BY ALL), s AS (SELECT a.day, a.pid, count(b.pid) AS score FROM p a LEFT JOIN p b ON a.day = b.day AND {_D2} GROUP BY a.day, a.pid) SELECT day, CAST(row_number() OVER (PARTITION BY day ORDER BY score DESC, pid) AS INTEGER) AS rank, pid, score FROM s QUALIFY rank <= 3")


def queries() -> dict:
    return dict(_Q)


def oracle_sql() -> dict[str, str]:
    return dict(_S)
