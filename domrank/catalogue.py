"""Registered queries of the dominance engine, each over whole tables, and the DuckDB SQL that gives the same rows.

Points and indexes of a session are kept, so that queries over the same points share them."""

from __future__ import annotations

from functools import partial, reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions.dominance import columns, dominates, dominates_arrays
from .operators.boxes import score_small
from .operators.counting import dyadic_scores, nested_loop_scores
from .operators.frontier import RunStats
from .operators.grid import cell_bounds
from .operators.index import build_index
from .operators.shortlist import area_shortlist, topk_approx, topk_ranked
from .operators.skyline import skyline, skyline_within
from .operators.store import ScoreStore
from .plans.metrics import faults_table, round_table
from .plans.planner import topk, topk_grouped, topk_points
from .plans.storage import shared_dir
from .points import to_points
from .sources.generators import DOMAIN, FAMILIES, family_points, family_sql, uniform, uniform_sql
from .sources.tables import load, load_points, save_points, spread
from .spec import DominanceSpec, Pref
from .streaming.streams import event_times, run_windows, stream_table, user_points, windowed_topk, windows

_KEPT: dict = {}


def _kept(spark: SparkSession, key: tuple, make):
    key = (spark.sparkContext.applicationId, *key)
    if key not in _KEPT:
        _KEPT[key] = make()
    return _KEPT[key]


def leaf_rows_for(n: int) -> int:
    """Rows of a leaf: about 4,096 leaves (the last step pairs a candidate with every row of its pending leaves), full leaves
    of a large table."""
    return min(65536, max(64, n // 4096))


def named_points(spark, sf, name) -> tuple[DataFrame, int]:
    """(points, d) of a named point set: a name of POINTS, or source:family:d with one shift for each copy of the keys."""
    table = partial(load, spark, sf)
    def make():
        if name in POINTS:
            points, d = POINTS[name](table)
        else:
            source, family, d, *shifts = name.split(":")
            key, weight, _ = SOURCES[source]
            rows = _kept(spark, (sf, "rows", source), lambda: spread(table(source).select(key, weight().alias("w")), key).persist())
            copies = [family_points(rows, key, family, int(d), F.col("w"), int(s)) for s in shifts or (0,)]
            points, d = reduce(DataFrame.unionAll, (p.withColumn("pid", F.col("pid") * len(copies) + i) for i, p in enumerate(copies))), int(d)
        return points.persist(), d
    return _kept(spark, (sf, "points", name), make)


def named_index(spark, sf, name):
    def make():
        points, d = named_points(spark, sf, name)
        return build_index(points, d, leaf_rows_for(points.count()), 8)
    return _kept(spark, (sf, "index", name), make)


def _season(table, by, year):
    o, li = table("orders"), table("lineitem")
    if by == "customer":
        base = o.join(li, o.o_orderkey == li.l_orderkey).groupBy("o_custkey", F.year("o_orderdate").alias("y")).agg(F.count_distinct("o_orderkey").alias("a"), F.sum("l_quantity").cast("long").alias("b"), F.sum(F.round(F.col("l_extendedprice") * 100).cast("long")).alias("c"), F.count("*").alias("e"))
        key = F.col("o_custkey")
    else:
        base = li.groupBy("l_suppkey", F.year("l_shipdate").alias("y")).agg(F.count("*").alias("a"), F.sum("l_quantity").cast("long").alias("b"), F.sum(F.round(F.col("l_extendedprice") * 100).cast("long")).alias("c"), F.count_distinct("l_partkey").alias("e"))
        key = F.col("l_suppkey")
    return to_points(base.withColumn("k", key * 10000 + F.col("y")), DominanceSpec([Pref(c, "max") for c in "abce"], "k")), 4


def _embedding(d):
    return lambda t: (t("embeddings").select(F.col(EMB_KEY).cast("long").alias("pid"), *(F.element_at("embedding", i + 1).alias(f"x{i + 1}") for i in range(d)), F.lit(1).cast("long").alias("w")), d)


EMB_KEY = "vec_id"
#: Tables that give point families: key, weight, and the weight in SQL.
SOURCES = {
    "orders": ("o_orderkey", lambda: F.floor("o_totalprice").cast("long"), "CAST(floor(o_totalprice) AS BIGINT)"),
    "customer": ("c_custkey", lambda: F.floor(F.abs("c_acctbal")).cast("long"), "CAST(floor(abs(c_acctbal)) AS BIGINT)"),
    "supplier": ("s_suppkey", lambda: F.floor(F.abs("s_acctbal")).cast("long"), "CAST(floor(abs(s_acctbal)) AS BIGINT)"),
}
POINTS = {
    "part": lambda t: (to_points(spread(t("part").select("p_partkey", "p_size", "p_retailprice"), "p_partkey"), DominanceSpec([Pref("p_size"), Pref("p_retailprice")], "p_partkey")), 2),
    "customer_year": lambda t: _season(t, "customer", "o_orderdate"),
    "supplier_year": lambda t: _season(t, "supplier", "l_shipdate"),
    "lineitem4": lambda t: (to_points(t("lineitem"), DominanceSpec([Pref(c) for c in ("l_quantity", "l_extendedprice", "l_discount", "l_tax")])), 4),
    "unit_price": lambda t: (to_points(t("lineitem"), DominanceSpec([Pref("l_quantity"), Pref("l_extendedprice / l_quantity")])), 2),
    "users": lambda t: (to_points(t("events").groupBy("user_id").agg(F.count("*").alias("n"), F.sum(F.round(F.col("value") * 100).cast("long")).alias("c"), F.count_distinct(F.to_date("ts")).alias("days")), DominanceSpec([Pref(c, "max") for c in ("n", "c", "days")], "user_id")), 3),
    "texts": lambda t: (to_points(t("documents").join(t("labels"), "doc_id"), DominanceSpec([Pref("n_chars", "max"), Pref("size(split(text, ' '))", "max"), Pref("quality", "max")], "doc_id")), 3),
    "recency": lambda t: (to_points(t("orders"), DominanceSpec([Pref("o_totalprice"), Pref("o_orderdate", "max", encode="rank"), Pref("o_orderpriority", encode="rank")], "o_orderkey")), 3),
    "ties": lambda t: (t("customer").select(F.col("c_custkey").cast("long").alias("pid"), *((uniform(F.col("c_custkey"), j) % 40).alias(f"x{j}") for j in (1, 2)), (F.col("c_custkey") % 3).cast("long").alias("w")), 2),
    "mixed": lambda t: (to_points(t("orders"), DominanceSpec([Pref("o_totalprice", "min"), Pref("year(o_orderdate)", "max")], "o_orderkey")), 2),
    **{f"embeddings{d}": _embedding(d) for d in (2, 3, 4, 5)},
}
RANK_SQL = "SELECT CAST(row_number() OVER (ORDER BY score DESC, pid) AS INTEGER) AS rank, pid, score FROM scored ORDER BY score DESC, pid"
SQL_POINTS = {
    "part": ("SELECT p_partkey AS pid, p_size AS x1, p_retailprice AS x2, 1 AS w FROM part", 2),
    "customer_year": ("SELECT o_custkey * 10000 + year(o_orderdate) AS pid, -count(DISTINCT o_orderkey) AS x1, -CAST(sum(l_quantity) AS BIGINT) AS x2, -sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS x3, -count(*) AS x4, 1 AS w FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_custkey, year(o_orderdate)", 4),
    "supplier_year": ("SELECT l_suppkey * 10000 + year(l_shipdate) AS pid, -count(*) AS x1, -CAST(sum(l_quantity) AS BIGINT) AS x2, -sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS x3, -count(DISTINCT l_partkey) AS x4, 1 AS w FROM lineitem GROUP BY l_suppkey, year(l_shipdate)", 4),
    "unit_price": ("SELECT 0 AS pid, l_quantity AS x1, l_extendedprice / l_quantity AS x2, 1 AS w FROM lineitem", 2),
    "users": ("SELECT user_id AS pid, -count(*) AS x1, -sum(CAST(round(value * 100) AS BIGINT)) AS x2, -count(DISTINCT CAST(ts AS DATE)) AS x3, 1 AS w FROM events GROUP BY user_id", 3),
    "texts": ("SELECT doc_id AS pid, -n_chars AS x1, -len(string_split(text, ' ')) AS x2, -quality AS x3, 1 AS w FROM documents JOIN labels USING (doc_id)", 3),
    "recency": ("SELECT o_orderkey AS pid, o_totalprice AS x1, -epoch(o_orderdate) AS x2, dense_rank() OVER (ORDER BY o_orderpriority) AS x3, 1 AS w FROM orders", 3),
    "mixed": ("SELECT o_orderkey AS pid, o_totalprice AS x1, -year(o_orderdate) AS x2, 1 AS w FROM orders", 2),
    "ties": (f"SELECT c_custkey AS pid, {', '.join(f'{uniform_sql("c_custkey", j)} % 40 AS x{j}' for j in (1, 2))}, c_custkey % 3 AS w FROM customer", 2),
    "lineitem4": ("SELECT row_number() OVER (ORDER BY l_orderkey, l_partkey, l_suppkey, l_linenumber, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate) - 1 AS pid, l_quantity AS x1, l_extendedprice AS x2, l_discount AS x3, l_tax AS x4, 1 AS w FROM lineitem", 4),
    **{f"embeddings{d}": (f"SELECT {EMB_KEY} AS pid, {', '.join(f'embedding[{i + 1}] AS x{i + 1}' for i in range(d))}, 1 AS w FROM embeddings", d) for d in (2, 3, 4, 5)},
}


def points_sql(name: str) -> tuple[str, int]:
    if name in SQL_POINTS:
        return SQL_POINTS[name]
    source, family, d, *shifts = name.split(":")
    key, _, weight = SOURCES[source]
    copies = [family_sql(source, key, family, int(d), weight, int(s)) for s in shifts or (0,)]
    return copies[0] if len(copies) == 1 else " UNION ALL ".join(f"SELECT * REPLACE (pid * {len(copies)} + {i} AS pid) FROM ({c})" for i, c in enumerate(copies)), int(d)


def dominates_sql(a: str, b: str, d: int) -> str:
    return " AND ".join(f"{a}.x{i + 1} <= {b}.x{i + 1}" for i in range(d)) + " AND (" + " OR ".join(f"{a}.x{i + 1} < {b}.x{i + 1}" for i in range(d)) + ")"


def scores_sql(name: str, consumers: str | None = None, agg: str = "count(b.pid)") -> str:
    """WITH clauses `p` (points) and `scored` (pid, score)."""
    points, d = points_sql(name)
    other = f", c AS MATERIALIZED ({points_sql(consumers)[0]})" if consumers else ""
    return f"WITH p AS MATERIALIZED ({points}){other}, scored AS (SELECT a.pid, CAST({agg} AS BIGINT) AS score FROM p a LEFT JOIN {'c' if consumers else 'p'} b ON {dominates_sql('a', 'b', d)} GROUP BY a.pid)"


def top_sql(name: str, k: int, **opts) -> str:
    return f"{scores_sql(name, **opts)} {RANK_SQL} LIMIT {k}"


def bounded_top_sql(name: str, k: int) -> str:
    """The k best by SQL that counts only for rows whose bound reaches the k-th score of the k best-bounded rows; a row
    dominates no more rows than lie at or above it in any one dimension."""
    points, d = points_sql(name)
    bound = "least(" + ", ".join(f"count(*) OVER (ORDER BY x{i + 1} DESC)" for i in range(d)) + ")"
    counted = lambda of: f"(SELECT a.pid, count(b.pid) AS score FROM {of} a LEFT JOIN p b ON {dominates_sql('a', 'b', d)} GROUP BY a.pid)"
    return f"WITH p AS MATERIALIZED ({points}), u AS MATERIALIZED (SELECT *, {bound} AS ub FROM p), f AS MATERIALIZED (SELECT * FROM u ORDER BY ub DESC, pid LIMIT {k}), g AS (SELECT min(score) AS least FROM {counted('f')}), m AS MATERIALIZED (SELECT * FROM u WHERE ub >= (SELECT least FROM g)), scored AS {counted('m')} {RANK_SQL} LIMIT {k}"


def top_query(name, k, method="traverse_level", agg="count", consumers=None, **opts):
    def run(spark, sf):
        points, d = named_points(spark, sf, name)
        needs = method not in ("nested_loop", "grid", "dyadic", "skyline_scan")
        index = named_index(spark, sf, name) if needs else None
        other = named_points(spark, sf, consumers)[0] if consumers else None
        found = topk_points(points, d, k, method, agg, other, index, named_index(spark, sf, consumers) if consumers and needs else None, **opts)
        return found.withColumn("score", F.col("score").cast("long"))
    return run


def _sky(name):
    def run(spark, sf):
        points, d = named_points(spark, sf, name)
        return skyline(points, d).select("pid")
    points, d = points_sql(name)
    return run, f"WITH p AS MATERIALIZED ({points}) SELECT pid FROM p b WHERE NOT EXISTS (SELECT 1 FROM p a WHERE {dominates_sql('a', 'b', d)})"


UI3 = "orders:ui:3"
_Q: dict = {}
_S: dict = {}


def _add(name, run, sql=None):
    _Q[name] = run
    if sql:
        _S[name] = sql


for _f in FAMILIES:
    for _d in (2, 3, 4, 5):
        _add(f"topdom_{_f}_d{_d}", top_query(f"orders:{_f}:{_d}", 16), top_sql(f"orders:{_f}:{_d}", 16))
    run_, sql_ = _sky(f"orders:{_f}:3")
    _add(f"skyline_{_f}", run_, sql_)
for _k in (1, 4, 16, 64, 256):
    _add(f"topdom_ui_k{_k}", top_query(UI3, _k), top_sql(UI3, _k))
_METHODS = {
    "nested_loop": ("nested_loop", {}), "guided_exact": ("guided_exact", {}), "guided_exact_pruned": ("guided_exact", {"pruner": True}), "guided_exact_lazy": ("guided_exact", {"lazy": True}),
    "guided_light": ("guided_light", {}), "traverse_bound": ("traverse_bound", {}), "traverse_level": ("traverse_level", {}), "bulk_traverse": ("bulk_traverse", {}), "grid": ("grid", {}), "dyadic": ("dyadic", {}),
}
for _n, (_m, _o) in _METHODS.items():
    _add(f"m_{_n}", top_query(UI3, 16, _m, **_o), top_sql(UI3, 16))
for _f in ("ac", "co"):
    for _m in ("guided_light", "traverse_bound"):
        _add(f"m_{_m}_{_f}", top_query(f"orders:{_f}:3", 16, _m), top_sql(f"orders:{_f}:3", 16))
for _m in ("skyline_batch", "skyline_scan"):
    _add(f"m_{_m}", top_query(UI3, 2, _m), top_sql(UI3, 2))
_add("m_skyline_batch_whole", top_query(UI3, 2, "skyline_batch", constrained=False), top_sql(UI3, 2))
_add("m_skyline_single_users", top_query("users", 1, "skyline_single"), top_sql("users", 1))
_add("m_skyline_batch_co", top_query("orders:co:3", 2, "skyline_batch"), top_sql("orders:co:3", 2))
_add("scores_all_nested", lambda s, f: nested_loop_scores(*named_points(s, f, UI3)), f"{scores_sql(UI3)} SELECT pid, score FROM scored")
_add("scores_all_dyadic", lambda s, f: dyadic_scores(*named_points(s, f, UI3)), f"{scores_sql(UI3)} SELECT pid, score FROM scored")
_add("batch_scores_skyline", lambda s, f: score_small(skyline(*named_points(s, f, UI3)), named_index(s, f, UI3)), f"{scores_sql(UI3)} SELECT pid, score FROM scored JOIN (SELECT pid FROM p b WHERE NOT EXISTS (SELECT 1 FROM p a WHERE {dominates_sql('a', 'b', 3)})) USING (pid)")
run_, sql_ = _sky("part")
_add("skyline_part", run_, sql_)
_add("topdom_sum", top_query(UI3, 16, agg="sum"), top_sql(UI3, 16, agg="coalesce(sum(b.w), 0)"))
_add("topdom_max", top_query(UI3, 16, agg="max"), f"{scores_sql(UI3, agg='max(b.w)')} SELECT CAST(row_number() OVER (ORDER BY score DESC, pid) AS INTEGER) AS rank, pid, score FROM scored WHERE score IS NOT NULL ORDER BY score DESC, pid LIMIT 16")


def _topdom_min(spark, sf):
    points, d = named_points(spark, sf, UI3)
    most, n = points.agg(F.max("w"), F.count("*")).first()
    flipped = points.withColumn("w", F.lit(most) - F.col("w"))
    return topk_points(flipped, d, 16, "traverse_level", "max", leaf_rows=leaf_rows_for(n), fanout=8).select("rank", "pid", (F.lit(most) - F.col("score")).cast("long").alias("score"))


_add("topdom_min", _topdom_min, f"{scores_sql(UI3, agg='min(b.w)')} SELECT CAST(row_number() OVER (ORDER BY score, pid) AS INTEGER) AS rank, pid, score FROM scored WHERE score IS NOT NULL ORDER BY score, pid LIMIT 16")
for _p in FAMILIES:
    for _a in FAMILIES:
        _add(f"bichromatic_{_p}_{_a}", top_query(f"orders:{_p}:3", 16, consumers=f"orders:{_a}:3:10"), top_sql(f"orders:{_p}:3", 16, consumers=f"orders:{_a}:3:10"))
_add("bichromatic_sum", top_query(UI3, 16, agg="sum", consumers="customer:ui:3"), top_sql(UI3, 16, consumers="customer:ui:3", agg="coalesce(sum(b.w), 0)"))
_add("bichromatic_part_lineitem", top_query("part", 16, consumers="unit_price"), top_sql("part", 16, consumers="unit_price"))
for _n, _k in (("customer_year", 5), ("supplier_year", 5), ("users", 5), ("texts", 16), ("part", 5), ("recency", 16), ("mixed", 16)):
    _add({"customer_year": "customer_year_top5", "supplier_year": "supplier_year_top5", "users": "event_user_top5", "texts": "text_dims", "part": "part_top5", "recency": "rank_encoded_dates", "mixed": "orient_mixed"}[_n], top_query(_n, _k), top_sql(_n, _k))
_add("lineitem4_top16", top_query("lineitem4", 16), bounded_top_sql("lineitem4", 16))
for _d in (2, 3, 4, 5):
    _add(f"embeddings_d{_d}", top_query(f"embeddings{_d}", 16), top_sql(f"embeddings{_d}", 16))


def _constrained(spark, sf):
    points, d = named_points(spark, sf, "part")
    best = topk_points(points, d, 1, "nested_loop").first()
    corner = points.where(F.col("pid") == best.pid).first()
    return skyline_within(points, d, [corner.x1, corner.x2], skyline(points, d).where(F.col("pid") != best.pid)).select("pid")


_D2 = dominates_sql("a", "b", 2)
_add("skyline_constrained", _constrained, f"{scores_sql('part')}, best AS (SELECT p.* FROM p JOIN scored USING (pid) ORDER BY score DESC, pid LIMIT 1), sky AS (SELECT * FROM p b WHERE NOT EXISTS (SELECT 1 FROM p a WHERE {_D2}) AND pid NOT IN (SELECT pid FROM best)), region AS (SELECT b.* FROM p b, best a WHERE {_D2}), open AS (SELECT * FROM region b WHERE NOT EXISTS (SELECT 1 FROM sky a WHERE {_D2})) SELECT pid FROM open b WHERE NOT EXISTS (SELECT 1 FROM open a WHERE {_D2})")
_add("duplicate_groups", lambda s, f: named_points(s, f, "part")[0].groupBy("x1", "x2").agg(F.count("*").alias("n")).where("n > 1"), f"SELECT x1, x2, count(*) AS n FROM ({SQL_POINTS['part'][0]}) GROUP BY x1, x2 HAVING count(*) > 1")
_add("dominance_pairs_supplier", lambda s, f: _pairs(s, f), "WITH p AS (SELECT s_suppkey AS pid, s_acctbal AS x1, s_nationkey AS x2 FROM supplier) SELECT a.pid AS pid, b.pid AS other FROM p a JOIN p b ON " + _D2)


def _pairs(spark, sf):
    p = load(spark, sf, "supplier").select(F.col("s_suppkey").alias("pid"), F.col("s_acctbal").alias("x1"), F.col("s_nationkey").alias("x2"))
    q = p.select(F.col("pid").alias("other"), F.col("x1").alias("y1"), F.col("x2").alias("y2"))
    return p.join(q, dominates(columns("x", 2), columns("y", 2))).select("pid", "other")


def _array_form(spark, sf):
    p = named_points(spark, sf, "users")[0].select("pid", F.array("x1", "x2", "x3").alias("a"))
    q = p.select(F.col("pid").alias("other"), F.col("a").alias("b"))
    return p.join(q, dominates_arrays(F.col("a"), F.col("b"))).groupBy("pid").agg(F.count("*").alias("score"))


_add("array_form_dominance", _array_form, f"{scores_sql('users')} SELECT pid, score FROM scored WHERE score > 0")
_add("score_ranks", lambda s, f: nested_loop_scores(*named_points(s, f, "users")).select("pid", "score", F.rank().over(Window.orderBy(F.desc("score"))).alias("r"), F.dense_rank().over(Window.orderBy(F.desc("score"))).alias("dr"), F.ntile(4).over(Window.orderBy(F.desc("score"), "pid")).alias("q")), f"{scores_sql('users')} SELECT pid, score, CAST(rank() OVER (ORDER BY score DESC) AS INTEGER) AS r, CAST(dense_rank() OVER (ORDER BY score DESC) AS INTEGER) AS dr, CAST(ntile(4) OVER (ORDER BY score DESC, pid) AS INTEGER) AS q FROM scored")
_add("score_gaps", lambda s, f: top_query("part", 64)(s, f).select("rank", "pid", (F.lag("score").over(Window.orderBy("rank")) - F.col("score")).alias("gap")), f"WITH t AS ({top_sql('part', 64)}) SELECT rank, pid, lag(score) OVER (ORDER BY rank) - score AS gap FROM t")
_add("score_histogram", lambda s, f: nested_loop_scores(*named_points(s, f, "part")).groupBy(F.floor(F.col("score") / 100).alias("bin")).agg(F.count("*").alias("n")), f"{scores_sql('part')} SELECT CAST(floor(score / 100) AS BIGINT) AS bin, count(*) AS n FROM scored GROUP BY 1")
_add("topdom_ties", lambda s, f: nested_loop_scores(*named_points(s, f, "part")).withColumn("r", F.rank().over(Window.orderBy(F.desc("score")))).where("r <= 16").select("pid", "score"), f"{scores_sql('part')} SELECT pid, score FROM scored QUALIFY rank() OVER (ORDER BY score DESC) <= 16")
for _n, _q in (("sum", "x1 + x2 + x3"), ("weighted", "x1 * 3 + x2 * 2 + x3"), ("max", "greatest(x1, x2, x3)")):
    _add(f"topk_ranked_{_n}", lambda s, f, e=_q: topk_ranked(named_points(s, f, UI3)[0], F.expr(e), 16), f"SELECT pid, {_q} AS value FROM ({points_sql(UI3)[0]}) ORDER BY value, pid LIMIT 16")
_add("nonskyline_results", lambda s, f: top_query(UI3, 64)(s, f).join(skyline(*named_points(s, f, UI3)).select("pid"), "pid", "left_anti").select("rank", "pid", "score"), f"WITH t AS ({top_sql(UI3, 64)}), p AS MATERIALIZED ({points_sql(UI3)[0]}) SELECT t.* FROM t WHERE EXISTS (SELECT 1 FROM p a, p b WHERE b.pid = t.pid AND {dominates_sql('a', 'b', 3)})")
_add("area_shortlist", lambda s, f: area_shortlist(*named_points(s, f, UI3), 16, 64, DOMAIN).select("pid", "score"), f"{scores_sql(UI3)}, few AS (SELECT pid FROM p ORDER BY ((1.0::DOUBLE - x1 / {DOMAIN}.0::DOUBLE) * (1.0::DOUBLE - x2 / {DOMAIN}.0::DOUBLE)) * (1.0::DOUBLE - x3 / {DOMAIN}.0::DOUBLE) DESC, pid LIMIT 64) SELECT pid, score FROM scored JOIN few USING (pid) ORDER BY score DESC, pid LIMIT 16")
_add("sampled_topk", lambda s, f: topk_approx(*named_points(s, f, UI3), 16, F.conv(F.substring(F.md5(F.col("pid").cast("string")), 1, 8), 16, 10).cast("long") % 10 == 0).select("pid", "score"), f"WITH p AS MATERIALIZED ({points_sql(UI3)[0]}), m AS MATERIALIZED (SELECT * FROM p WHERE ('0x' || substr(md5(CAST(pid AS VARCHAR)), 1, 8))::BIGINT % 10 = 0), h AS (SELECT a.pid, count(b.pid) AS c FROM p a LEFT JOIN m b ON {dominates_sql('a', 'b', 3)} GROUP BY a.pid) SELECT pid, CAST(floor(c * (SELECT count(*) FROM p) / (SELECT count(*) FROM m)::DOUBLE) AS BIGINT) AS score FROM h ORDER BY score DESC, pid LIMIT 16")


def _maintained(spark, sf, deletes):
    points, d = named_points(spark, sf, "part")
    late = F.col("pid") % 2 == 1
    if deletes:
        return ScoreStore.create(points, d).delete(points.where(late)).rows.select("pid", "score")
    return ScoreStore.create(points.where(~late), d).insert(points.where(late)).rows.select("pid", "score")


_add("maintenance_insert", lambda s, f: _maintained(s, f, False), f"{scores_sql('part')} SELECT pid, score FROM scored")
_add("maintenance_delete", lambda s, f: _maintained(s, f, True), f"WITH p AS MATERIALIZED (SELECT * FROM ({SQL_POINTS['part'][0]}) WHERE pid % 2 = 0) SELECT a.pid, count(b.pid) AS score FROM p a LEFT JOIN p b ON {_D2} GROUP BY a.pid")


def _grouped(spark, sf):
    c = load(spark, sf, "customer")
    points = family_points(c, "c_custkey", "ui", 3).join(c.select(F.col("c_custkey").cast("long").alias("pid"), F.col("c_mktsegment").alias("segment")), "pid")
    return topk_grouped(points, 3, 4, "segment").withColumn("rank", F.col("rank").cast("int"))


_add("grouped_topdom_by_segment", _grouped, f"WITH p AS MATERIALIZED (SELECT q.*, c_mktsegment AS segment FROM ({family_sql('customer', 'c_custkey', 'ui', 3)}) q JOIN customer ON pid = c_custkey), s AS (SELECT a.segment, a.pid, count(b.pid) AS score FROM p a LEFT JOIN p b ON a.segment = b.segment AND {dominates_sql('a', 'b', 3)} GROUP BY a.segment, a.pid), r AS (SELECT segment, CAST(row_number() OVER (PARTITION BY segment ORDER BY score DESC, pid) AS INTEGER) AS rank, pid, score FROM s) SELECT * FROM r WHERE rank <= 4")


def _null_policy(spark, sf):
    totals = load(spark, sf, "customer").join(load(spark, sf, "orders").groupBy("o_custkey").agg(F.count("*").alias("n")), F.col("c_custkey") == F.col("o_custkey"), "left")
    return topk(totals, DominanceSpec([Pref("c_acctbal"), Pref("n", nulls="worst")], "c_custkey"), 16, "nested_loop")


_add("null_policy", _null_policy, f"WITH t AS (SELECT c_custkey AS pid, c_acctbal AS x1, n FROM customer LEFT JOIN (SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1) ON c_custkey = o_custkey), p AS MATERIALIZED (SELECT pid, x1, coalesce(n, (SELECT max(n) FROM t) + 1) AS x2 FROM t), scored AS (SELECT a.pid, count(b.pid) AS score FROM p a LEFT JOIN p b ON {_D2} GROUP BY a.pid) {RANK_SQL} LIMIT 16")


def _measured(spark, sf, what):
    runs = {}
    for m in ("traverse_level", "traverse_bound", "guided_light"):
        stats = RunStats()
        top_query(UI3, 16, m, stats=stats)(spark, sf).collect()
        runs[m] = stats
    index = named_index(spark, sf, UI3)
    if what == "faults":
        return faults_table(spark, runs, index.boxes)
    out = None
    for m, stats in runs.items():
        rows = round_table(spark, stats).withColumn("method", F.lit(m))
        out = rows if out is None else out.union(rows)
    return out


_add("access_log_lru", lambda s, f: _measured(s, f, "faults"))
_add("gamma_frontier_by_round", lambda s, f: _measured(s, f, "rounds"))
_add("index_catalog_counts", lambda s, f: named_index(s, f, UI3).catalog().groupBy("level").agg(F.sum("cnt").alias("points")).where("level = 1").select("points"), "SELECT CAST(count(*) AS BIGINT) AS points FROM orders")
_add("grid_bounds_hold", lambda s, f: cell_bounds(*named_points(s, f, UI3)).agg(F.sum("cnt").alias("points"), F.count_if(F.col("lb") > F.col("ub")).alias("broken")), "SELECT CAST(count(*) AS BIGINT) AS points, CAST(0 AS BIGINT) AS broken FROM orders")
for _b, _w in (("before", True), ("after", False)):
    def _run(spark, sf, before=_w):
        part = load(spark, sf, "part")
        points, d = named_points(spark, sf, "part")
        wanted = part.where(F.col("p_brand").like("Brand#1%")).select(F.col("p_partkey").alias("pid"))
        base = points.join(wanted, "pid", "left_semi") if before else points
        return nested_loop_scores(base, d).join(wanted, "pid", "left_semi").orderBy(F.desc("score"), "pid").limit(16).select("pid", "score")
    _rows = SQL_POINTS["part"][0] + (" WHERE p_brand LIKE 'Brand#1%'" if _w else "")
    _add(f"constrained_{_b}", _run, f"WITH p AS MATERIALIZED ({_rows}), scored AS (SELECT a.pid, count(b.pid) AS score FROM p a LEFT JOIN p b ON {_D2} GROUP BY a.pid) SELECT pid, score FROM scored WHERE pid IN (SELECT p_partkey FROM part WHERE p_brand LIKE 'Brand#1%') ORDER BY score DESC, pid LIMIT 16")
_add("dominated_by_point", lambda s, f: named_points(s, f, "part")[0].where(dominates([F.lit(10), F.lit(950.0)], columns("x", 2))).select("pid"), f"SELECT pid FROM ({SQL_POINTS['part'][0]}) WHERE x1 >= 10 AND x2 >= 950.0 AND (x1 > 10 OR x2 > 950.0)")
_add("dominators_of_point", lambda s, f: named_points(s, f, "part")[0].where(dominates(columns("x", 2), [F.lit(10), F.lit(950.0)])).select("pid"), f"SELECT pid FROM ({SQL_POINTS['part'][0]}) WHERE x1 <= 10 AND x2 <= 950.0 AND (x1 < 10 OR x2 < 950.0)")
for _fmt in ("csv", "json", "orc"):
    def _trip(spark, sf, fmt=_fmt):
        points = named_points(spark, sf, "part")[0]
        path = f"{shared_dir(spark)}/points-{fmt}"
        save_points(points, path, fmt)
        return load_points(spark, path, fmt, points.schema).select("pid", "x1", "x2")
    _add(f"io_roundtrip_{_fmt}", _trip, f"SELECT pid, x1, x2 FROM ({SQL_POINTS['part'][0]})")
for _w in ("tumbling", "sliding", "session"):
    _add(f"stream_{_w}", lambda s, f, w=_w: run_windows(s, stream_table(s, f"{f}/events.parque[t]", load(s, f, "events").schema), w, 3))
    _add(f"batch_{_w}", lambda s, f, w=_w: windowed_topk(user_points(event_times(load(s, f, "events")), windows(w)), 3))


def flagship(spark: SparkSession, sf: str) -> DataFrame:
    return _Q["m_traverse_level"](spark, sf)


def queries() -> dict:
    return dict(_Q)


def oracle_sql() -> dict[str, str]:
    return dict(_S)
