"""Grid bounds: equi-depth cells, suffix sums over a dense lattice, exact counts only for cells that can win."""

from __future__ import annotations

from functools import reduce
from operator import and_

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.curve import edges_of
from ..functions.dominance import columns, dominates
from .counting import gathered

MAX_CELLS = 10_000_000


def _cell(x: str, edges: list[float]) -> Column:
    return sum((F.when(F.col(x) >= F.lit(e), 1).otherwise(0) for e in edges[1:]), F.when(F.col(x) >= F.lit(edges[0]), 1).otherwise(0)) if edges else F.lit(0)


def with_cells(points: DataFrame, d: int, edges: list[list[float]]) -> DataFrame:
    return points.select("*", *(_cell(f"x{i + 1}", edges[i]).alias(f"c{i + 1}") for i in range(d)))


def grid_edges(points: DataFrame, d: int, bits: int) -> list[list[float]]:
    return [sorted(set(e)) for e in edges_of(points, d, bits)]


def cell_bounds(points: DataFrame, d: int, bits: int = 4, consumers: DataFrame | None = None, agg: str = "count") -> DataFrame:
    """(c1..cd, cnt, lb, ub): bounds of the scores of a cell's points. Cells c + 1 in every dimension are surely dominated."""
    edges = grid_edges(points, d, bits)
    celled = with_cells(points, d, edges)
    return _lattice(celled, celled if consumers is None else with_cells(consumers, d, edges), [len(e) + 1 for e in edges], d, agg)


def _lattice(asked: DataFrame, held: DataFrame, sizes: list[int], d: int, agg: str) -> DataFrame:
    total = reduce(lambda a, b: a * (b + 1), sizes, 1)
    if total > MAX_CELLS:
        raise ValueError("the lattice is too large; take fewer bits")
    names = [f"c{i + 1}" for i in range(d)]
    spark, gather = asked.sparkSession, F.max if agg == "max" else F.sum
    lattice = reduce(lambda a, b: a.crossJoin(b), (spark.range(s + 1).select(F.col("id").cast("int").alias(n)) for n, s in zip(names, sizes, strict=True)))
    grid = lattice.join(held.groupBy(*names).agg(gathered(agg).alias("ub")), names, "left")
    if agg != "max":
        grid = grid.withColumn("ub", F.coalesce("ub", F.lit(0).cast(grid.schema["ub"].dataType)))
    for n in names:
        rest = [m for m in names if m != n]
        window = Window.partitionBy(*rest).orderBy(F.desc(n)).rowsBetween(Window.unboundedPreceding, 0)
        grid = grid.withColumn("ub", gather("ub").over(window))
    grid = grid.persist()
    inner = grid.select(*((F.col(n) - 1).alias(n) for n in names), F.col("ub").alias("lb"))
    return asked.groupBy(*names).agg(F.count("*").alias("cnt")).join(grid, names).join(inner, names).select(*names, "cnt", "lb", "ub")


def grid_topk(points: DataFrame, d: int, k: int, bits: int = 4, agg: str = "count", consumers: DataFrame | None = None) -> DataFrame:
    """(pid, score): cells are pruned by the k-th sure score, the rest of a surviving point's score comes from d disjoint
    slabs that share one of its cell coordinates: equi-joins, salted as a coordinate has few values."""
    edges = grid_edges(points, d, bits)
    names = [f"c{i + 1}" for i in range(d)]
    celled = with_cells(points, d, edges).persist()
    held = celled if consumers is None else with_cells(consumers, d, edges).persist()
    cells = _lattice(celled, held, [len(e) + 1 for e in edges], d, agg).persist()
    need, gamma = k, None
    for r in cells.where("lb IS NOT NULL").orderBy(F.desc("lb")).select("lb", "cnt").limit(k).collect():
        need -= r.cnt
        if need <= 0:
            gamma = r.lb
            break
    alive = cells if gamma is None else cells.where(F.col("ub") >= F.lit(gamma))
    cand = celled.join(alive.select(*names, "lb"), names).select(F.col("pid").alias("v"), *(F.col(f"x{i + 1}").alias(f"v{i + 1}") for i in range(d)), *(F.col(n).alias(f"b{i + 1}") for i, n in enumerate(names)), "lb").persist()
    gather = F.max if agg == "max" else F.sum
    counts = cand.select(F.col("v").alias("pid"), F.col("lb").alias("n"))
    salts = max(1, int(points.sparkSession.conf.get("spark.sql.shuffle.partitions")) // 8)
    dealt = held.withColumn("salt", F.pmod(F.xxhash64("pid"), F.lit(salts)).cast("int")).select("salt", "w", *names, *(f"x{i + 1}" for i in range(d)))
    spread = cand.drop("lb").withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    for i in range(d):
        slab = [spread["salt"] == dealt["salt"], F.col(f"b{i + 1}") == F.col(f"c{i + 1}")]
        slab += [F.col(f"c{j + 1}") > F.col(f"b{j + 1}") for j in range(i)] + [F.col(f"c{j + 1}") >= F.col(f"b{j + 1}") for j in range(i + 1, d)]
        hit = spread.join(dealt, reduce(and_, [*slab, dominates(columns("v", d), columns("x", d))]))
        counts = counts.union(hit.groupBy(F.col("v").alias("pid")).agg(gathered(agg).alias("n")))
    return counts.groupBy("pid").agg(gather("n").alias("score")).where("score IS NOT NULL").orderBy(F.desc("score"), "pid").limit(k)
