"""Scores without the index: nested loops (guarded), scans against blocks of a batch, and exact dyadic counting."""

from __future__ import annotations

import math
from functools import reduce
from operator import or_

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import DecimalType, DoubleType, LongType, StructField, StructType

from ..functions.dominance import columns, dominates
from ..functions.intervals import sums_above

MAX_PAIRS = 50_000_000_000
#: Pairs of a nested loop for each task, as few distinct rows come in few partitions.
TASK_PAIRS = 20_000_000
#: Pairs that scans compare.
SCAN_PAIRS = 5_000_000_000
#: Rows of a slab, which one task sums up, while a table has at most so many cells of slabs.
SLAB = 32768
CELLS = 1 << 18
#: Rows that the cuts between slabs are chosen from, and rows of a partition that are packed together.
SAMPLE = 1 << 14
PACKED = 1 << 18


def nested_loop_scores(points: DataFrame, d: int, consumers: DataFrame | None = None, agg: str = "count", max_pairs: int = MAX_PAIRS) -> DataFrame:
    """(pid, score) of every point from all pairs, equal points collapsed first. Counts and sums of more than `max_pairs`
    pairs come from dyadic counting; a maximum over more is refused."""
    other = points if consumers is None else consumers
    names = [f"x{i + 1}" for i in range(d)]
    some = points.groupBy(*names).agg(F.count("*").alias("n")).select(*names)
    gather = {"count": F.sum("n"), "sum": F.sum("ws"), "max": F.max("wm")}[agg]
    right = other.groupBy(*(F.col(x).alias(f"y{i + 1}") for i, x in enumerate(names))).agg(F.count("*").alias("n"), F.sum("w").alias("ws"), F.max("w").alias("wm")).persist()
    left = some.persist()
    pairs = left.count() * right.count()
    if pairs > max_pairs:
        left.unpersist(), right.unpersist()
        if agg == "max":
            raise ValueError("too many pairs for a nested loop")
        return dyadic_scores(points, d, consumers, agg)
    scores = left.repartition(min(256, 1 + pairs // TASK_PAIRS)).join(right, dominates(columns("x", d), columns("y", d))).groupBy(*names).agg(gather.alias("score"))
    whole = points.join(scores, names, "left").select("pid", "score")
    return whole if agg == "max" else whole.fillna(0, "score") if agg == "count" else whole.withColumn("score", F.coalesce("score", F.lit(0).cast(whole.schema["score"].dataType)))


def gathered(agg: str, value: str = "w") -> Column:
    """How values of dominated rows become a score."""
    return {"count": F.count("*"), "sum": F.sum(value), "max": F.max(value)}[agg]


def settled(score: Column, agg: str, kind) -> Column:
    """A row that dominates nothing scores zero, but has no maximum."""
    return score if agg == "max" else F.coalesce(score, F.lit(0).cast(kind))


def score_scan(batch: DataFrame, points: DataFrame, d: int, mem_rows: int = 100_000, agg: str = "count", max_pairs: int = SCAN_PAIRS) -> DataFrame:
    """Scores of a batch by scans of the points, a block of `mem_rows` batch points sent to every task at a time. Counts and
    sums of more than `max_pairs` pairs come from dyadic counting."""
    names = [f"x{i + 1}" for i in range(d)]
    n = batch.count()
    if agg != "max" and n * points.count() > max_pairs:
        return dyadic_scores(batch, d, points, agg)
    blocks = max(1, -(-n // mem_rows))
    out = None
    for b in range(blocks):
        part = batch.where(F.pmod(F.xxhash64("pid"), F.lit(blocks)) == b).select(F.col("pid").alias("v"), *(F.col(x).alias(f"v{i + 1}") for i, x in enumerate(names)))
        held = points.select(*names, *(["w"] if agg != "count" else []))
        counts = held.join(F.broadcast(part), dominates(columns("v", d), columns("x", d))).groupBy("v").agg(gathered(agg).alias("score"))
        out = counts if out is None else out.union(counts)
    kind = out.schema["score"].dataType
    return batch.select("pid").join(out, F.col("pid") == F.col("v"), "left").select("pid", settled(F.col("score"), agg, kind).alias("score"))


def grouped_scores(points: DataFrame, d: int, by: str, slices: int = 32, method: str = "auto") -> DataFrame:
    """(by, pid, score) of every point within its group; a null is a group like any other.

    "slices": pairs meet by group and by a slice of the first dimension, a point's own and all later ones of its group.
    "dyadic": intervals and running sums keyed by group, so that a hot group isn't paired with itself. "auto" counts the
    pairs of the slices and takes them while they are fewer than the rows that dyadic counting makes."""
    names = [f"x{i + 1}" for i in range(d)]
    keyed = points.select(F.struct(by).alias("_g"), "pid", *names).persist()
    edges = [] if method == "dyadic" else sorted(set(points.agg(F.percentile_approx("x1", [i / slices for i in range(1, slices)])).first()[0] or []))
    slice_of = sum((F.when(F.col("x1") >= F.lit(e), 1).otherwise(0) for e in edges), F.lit(0))
    if method == "auto":
        after = Window.partitionBy("_g").orderBy(F.desc("_s")).rowsBetween(Window.unboundedPreceding, Window.currentRow)
        n, pairs = keyed.groupBy("_g", slice_of.alias("_s")).agg(F.count("*").cast("double").alias("n")).withColumn("later", F.sum("n").over(after)).agg(F.sum("n"), F.sum(F.col("n") * F.col("later"))).first()
        method = "dyadic" if n and pairs > 2 * n * (1 + math.log2(n)) ** (d - 1) else "slices"
    if method == "dyadic":
        return dyadic_scores(keyed.withColumn("w", F.lit(1).cast("long")), d, by="_g").select(F.col("_g")[by].alias(by), "pid", "score")
    held = keyed.select("_g", slice_of.alias("_s"), *(F.col(x).alias(f"y{i + 1}") for i, x in enumerate(names)))
    asked = keyed.select("_g", "pid", *names, F.explode(F.sequence(slice_of, F.lit(len(edges)))).alias("_s"))
    counts = asked.join(held, ["_g", "_s"]).where(dominates(columns("x", d), columns("y", d))).groupBy("_g", "pid").agg(F.count("*").alias("n"))
    return keyed.select("_g", "pid").join(counts, ["_g", "pid"], "left").select(F.col("_g")[by].alias(by), "pid", F.coalesce("n", F.lit(0).cast("long")).alias("score"))


def _packed(table: pa.Table) -> bytes:
    """A table as compressed bytes. Whole numbers are split into as many bytes as they need, counted from the least one, or as
    steps where they rise."""
    columns, names = [], []
    for f in table.schema:
        column = table.column(f.name)
        if not pa.types.is_integer(f.type) or column.null_count or not table.num_rows:
            columns.append(column), names.append(f.name)
            continue
        v = column.to_numpy().astype(np.int64)
        rising = bool((v[1:] >= v[:-1]).all())
        low = int(v[0] if rising else v.min())
        left = np.diff(v, prepend=v[:1]) if rising else v - low
        width = (int(left.view(np.uint64).max()).bit_length() + 7) // 8
        split = left.view(np.uint8).reshape(-1, 8)
        columns += [pa.array(np.ascontiguousarray(split[:, j])) for j in range(width)] or [pa.nulls(len(v))]
        names += [f"{f.name}:{int(rising)}:{low}:{j}" for j in range(max(1, width))]
    sink = pa.BufferOutputStream()
    whole = pa.table(columns, names)
    with pa.ipc.new_stream(sink, whole.schema, options=pa.ipc.IpcWriteOptions(compression="zstd")) as out:
        out.write_table(whole)
    return sink.getvalue().to_pybytes()


def _opened(pack: pa.Table, schema: pa.Schema) -> pa.Table:
    found: dict = {}
    for name, column in zip(pack.schema.names, pack.columns, strict=True):
        if ":" not in name:
            found[name] = column
            continue
        name, rising, low, j = name.split(":")
        left = found.setdefault(name, (rising == "1", int(low), np.zeros(pack.num_rows, np.uint64)))[2]
        if not pa.types.is_null(column.type):
            left += column.to_numpy().astype(np.uint64) << np.uint64(8 * int(j))
    whole = lambda rising, low, left: pa.array((np.cumsum(left) if rising else left).view(np.int64) + low)
    return pa.table({name: whole(*c) if isinstance(c, tuple) else c for name, c in found.items()}).select(schema.names).cast(schema)


def _unpacked(packs: pa.ChunkedArray, schema: pa.Schema) -> pa.Table:
    return pa.concat_tables([_opened(pa.ipc.open_stream(b.as_buffer()).read_all(), schema) for part in packs.chunks for b in part]).combine_chunks()


def _dealt(keys: list[np.ndarray]) -> list[np.ndarray]:
    """Positions of the rows of each key: of equal tuples of `keys`."""
    order, heads = _runs(keys)
    return np.split(order, heads[1:]) if len(order) else []


def _runs(keys: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Positions of rows in the order of their keys, and where each tuple of keys starts among them."""
    order = np.lexsort(keys[::-1])
    return order, np.flatnonzero(np.concatenate([[True], np.any([k[order][1:] != k[order][:-1] for k in keys], axis=0)])[: len(order)])


def _codes(rows: pa.Table, cuts: pa.Table, d: int) -> tuple[list[np.ndarray], list[np.ndarray]]:
    """Groups and coordinates of rows as dense numbers, and the same of the cuts, on one scale."""
    both = [np.unique(np.concatenate([t.column(c).to_numpy() for t in (rows, cuts)]), return_inverse=True)[1].reshape(-1) for c in ("g0", *(f"x{i + 1}" for i in range(d)))]
    return [b[: rows.num_rows] for b in both], [b[rows.num_rows :] for b in both]


def _distinct(rows: pa.Table, d: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Positions of rows without equal ones; all positions, equal rows together; and where each row starts among these."""
    keys = [np.unique(rows.column(c).to_numpy(), return_inverse=True)[1].reshape(-1) for c in ("g0", *(f"x{i + 1}" for i in range(d)))]
    order, heads = _runs(keys)
    return order[heads], order, heads


def _slabs(rows: pa.Table, cuts: pa.Table, d: int) -> tuple[list[np.ndarray], list[np.ndarray]]:
    """(order, slabs) of rows in each dimension: places by group, by the dimension and by all dimensions, and how many cuts of
    the dimension lie at or before a row."""
    mine, theirs = _codes(rows, cuts, d)
    of, places, slabs, n = cuts.column("i").to_numpy(), [], [], rows.num_rows
    for i in range(d):
        cut = np.flatnonzero(of == i)
        g, *x = (np.concatenate([t[cut], m]) for m, t in zip(mine, theirs, strict=True))
        order = np.lexsort((*x[::-1], x[i], g))  # stable: a cut comes before the row that equals it
        row = order >= len(cut)
        place, slab = np.empty(n, np.int64), np.empty(n, np.int64)
        place[order[row] - len(cut)] = np.arange(n)
        slab[order[row] - len(cut)] = np.cumsum(~row)[row]
        places.append(place), slabs.append(slab)
    return places, slabs


def _slab_numbers(rows: pa.Table, cuts: pa.Table, d: int) -> list[np.ndarray]:
    """The slabs alone. Of one group, a row that equals no cut in a dimension is placed by that dimension."""
    g = np.unique(np.concatenate([t.column("g0").to_numpy() for t in (rows, cuts)]))
    if len(g) > 1:
        return _slabs(rows, cuts, d)[1]
    of, slabs = cuts.column("i").to_numpy(), []
    for i in range(d):
        theirs, mine = np.sort(cuts.column(f"x{i + 1}").to_numpy()[of == i]), rows.column(f"x{i + 1}").to_numpy()
        slab, after = np.searchsorted(theirs, mine, "left"), np.searchsorted(theirs, mine, "right")
        if len(tied := np.flatnonzero(slab != after)):
            slab[tied] = _slabs(rows.take(pa.array(tied)), cuts, d)[1][i]
        slabs.append(slab)
    return slabs


def _values(rows: pa.Table, kind: str) -> np.ndarray:
    v = rows.column("v")
    return np.array(pc.fill_null(v, 0)) if kind in ("bigint", "double") else np.array([x or 0 for x in v.to_pylist()], object)


def _slab_sums(i: int, rows: pa.Table, cuts: pa.Table, d: int, above: dict, kind: str) -> np.ndarray:
    """Sums of what lies strictly above within a slab of dimension i, and for i = 0 of the cells above in all dimensions."""
    first, order, heads = _distinct(rows, d)
    v = np.add.reduceat(_values(rows, kind)[order], heads)
    rows, sums = rows.take(pa.array(first)), np.empty(len(order), v.dtype)
    sums[order] = np.repeat(_distinct_sums(i, rows, v, cuts, d, above), np.diff(np.append(heads, len(order))))
    return sums


def _distinct_sums(i: int, rows: pa.Table, v: np.ndarray, cuts: pa.Table, d: int, above: dict) -> np.ndarray:
    places, slabs = _slabs(rows, cuts, d)
    order = np.argsort(-places[i], kind="stable")
    groups, v = rows.column("g0").to_numpy()[order], v[order]
    heads = np.flatnonzero(np.diff(groups, prepend=groups[0] - 1))
    start = np.repeat(heads, np.diff(np.append(heads, len(order))))
    got = sums_above(start, [places[j][order] for j in range(i + 1, d)] + [slabs[j][order] for j in range(i)], v)
    for g in np.unique(groups) if i == 0 else ():
        if int(g) in above:
            (least, grid), mine = above[int(g)], np.flatnonzero(groups == g)
            got[mine] += grid[tuple(slabs[j][order[mine]] - least[j] + 1 for j in range(d))]
    sums = np.empty_like(got)
    sums[order] = got
    return sums


def _cells_above(cells: pa.Table, d: int) -> dict:
    """For each group of several slabs in every dimension, its first slabs and the sums of all cells at or above a cell; a cell
    past the last one is empty."""
    firsts, sums = cells.column("g0").to_numpy(), np.array(cells.column("v").to_pylist())
    at, out = [cells.column(f"s{j + 1}").to_numpy() for j in range(d)], {}
    for mine in _dealt([firsts]):
        least, most = [a[mine].min() for a in at], [a[mine].max() for a in at]
        if all(a < b for a, b in zip(least, most, strict=True)):
            grid = np.zeros([b - a + 2 for a, b in zip(least, most, strict=True)], sums.dtype)
            grid[tuple(a[mine] - low for a, low in zip(at, least, strict=True))] = sums[mine]
            for axis in range(d):
                grid = np.flip(np.cumsum(np.flip(grid, axis), axis), axis)
            out[int(firsts[mine[0]])] = (least, grid)
    return out


def _cuts(rows: DataFrame, d: int, n: int, slabs: int) -> pa.Table:
    """Rows where the slabs of each dimension i begin, at even places of up to SAMPLE rows. They only share out the work: sums are
    exact wherever a slab begins."""
    names = [f"x{i + 1}" for i in range(d)]
    every = max(1, n // SAMPLE) if slabs > 1 else 0
    few = rows.select("g0", *names).where(F.pmod(F.xxhash64("g0", *names), F.lit(every or 1)) == 0 if every else F.lit(False)).distinct().toArrow()
    places = _slabs(few, few.slice(0, 0).append_column("i", pa.array([], pa.int64())), d)[0]
    taken = [(i, np.argsort(place)[np.unique(np.arange(1, slabs) * len(place) // slabs)] if len(place) else []) for i, place in enumerate(places)]
    return pa.concat_tables([few.take(pa.array(at, pa.int64())).append_column("i", pa.array([i] * len(at), pa.int64())) for i, at in taken]).combine_chunks()


def dyadic_scores(points: DataFrame, d: int, consumers: DataFrame | None = None, agg: str = "count", by: str | None = None, slab: int = SLAB, keep: tuple[str, ...] = ()) -> DataFrame:
    """Exact counts or sums of all points; a maximum is refused, as running sums are taken off each other. With `by` (never
    null, of one table) rows count within their group: (by, pid, score). `keep` names further columns of the points to return.

    Rows are ordered in each dimension, ties by all dimensions, so that a row dominates an unlike one if it comes first in
    every order. Each order is cut into slabs, groups one after the other. What lies above in all slab numbers is summed up by
    cells; else there is a first dimension in which both lie in one slab, and a task sums up that slab by dyadic intervals.
    Equal rows share their slabs: they are put together in blocks of a partition, again in a slab, and shuffled for it nowhere.
    So a row is sent d times, packed with others of its slab, and no value is too frequent; sums go back to a row's block."""
    if agg not in ("count", "sum"):
        raise ValueError("dyadic counting takes running sums off each other, which a maximum doesn't allow")
    names, g = [f"x{i + 1}" for i in range(d)], [by] if by else []
    more = ["pid", *(c for c in keep if c not in names)]
    value = F.lit(1).cast("long") if agg == "count" else F.col("w")
    if consumers is None:
        rows = points.select(*g, *names, *more, F.lit(True).alias("a"), value.alias("v"))
    else:
        held = consumers.select(*names, *(F.lit(None).cast(points.schema[c].dataType).alias(c) for c in more), F.lit(False).alias("a"), value.alias("v"))
        rows = points.select(*names, *more, F.lit(True).alias("a"), F.lit(None).cast(held.schema["v"].dataType).alias("v")).unionByName(held)
    kind = rows.groupBy().agg(F.sum("v").alias("v")).schema["v"].dataType
    scale, kind = getattr(kind, "scale", 0), kind.simpleString()
    if by:
        rows = rows.persist()
        before = Window.orderBy(by).rowsBetween(Window.unboundedPreceding, -1)
        groups = rows.groupBy(by).agg(F.count("*").alias("m")).withColumn("g0", F.coalesce(F.sum("m").over(before), F.lit(0).cast("long"))).select(by, "g0").persist()
        placed = rows.join(groups, by)
    else:
        placed = rows.withColumn("g0", F.lit(0).cast("long"))
    # In one order within its partition, so that a row comes to the same block whenever it is read.
    placed = placed.select("g0", *names, "a", F.col("v").cast(kind).alias("v"), *more).sortWithinPartitions("g0", *names, "pid").persist()
    n = placed.count()
    if by:
        rows.unpersist()
    known = placed.dropna(subset=names)
    slabs = max(1, min(-(-n // slab), int(CELLS ** (1 / d))))
    cuts = _cuts(known, d, n, slabs)
    sums = pa.int64() if kind == "bigint" else pa.float64() if kind == "double" else pa.decimal128(38, scale)
    typed = lambda v: pa.array(v if sums in (pa.int64(), pa.float64()) else list(v), sums)
    shape = known.limit(0).toArrow().schema
    kept, sent = (pa.schema([*(shape.field(c) for c in own), *(pa.field(c, pa.int64()) for c in new)]) for own, new in ((("g0", "pid", *keep), ()), (("g0", *names, "a", "v"), ("p", "at"))))
    counts, found = pa.schema([pa.field("n", pa.int64())]), pa.schema([pa.field("at", pa.int64()), pa.field("s", sums)])
    cell = pa.struct([("g0", pa.int64()), *((f"s{i + 1}", pa.int64()) for i in range(d)), ("v", sums)])

    def tables(batches):
        """Batches of a partition joined to blocks, with a number of the block."""
        waiting, block = [], TaskContext.get().partitionId() << 24
        for batch in batches:
            waiting.append(batch)
            if sum(b.num_rows for b in waiting) >= PACKED:
                yield block, pa.Table.from_batches(waiting)
                waiting, block = [], block + 1
        if waiting:
            yield block, pa.Table.from_batches(waiting)

    def spread(batches):
        """Of each block: what its rows are (i = -1), its rows by slabs of each dimension i, and its sums by cells."""
        for p, table in tables(batches):
            if not table.num_rows:
                continue
            first, order, heads = _distinct(table, d)
            ends = np.append(heads, len(order))
            asked = np.array(table.column("a"))[order]
            many, there = (np.add.reduceat(np.array(held)[order].astype(np.int64), heads) for held in (table.column("a"), pc.is_valid(table.column("v"))))
            summed = typed(np.add.reduceat(_values(table, kind)[order], heads))
            v = pc.if_else(pa.array(there > 0), summed, pa.scalar(None, sums))
            whole = table.take(pa.array(first)).select(["g0", *names])
            whole = whole.append_column("a", pa.array(many > 0)).append_column("v", v).append_column("p", pa.array(np.full(len(first), p))).append_column("at", pa.array(np.arange(len(first)))).select(sent.names).cast(sent)
            of = _slab_numbers(whole, cuts, d)
            packs = [(-1, [{"t": p, "b": _packed(table.select(kept.names).take(pa.array(order[asked]))), "c": _packed(pa.table({"n": many}))}])] if asked.any() else []
            packs += [(i, [{"t": int(slab_of[m[0]]), "b": _packed(whole.take(pa.array(m))), "c": None} for m in _dealt([slab_of])]) for i, slab_of in enumerate(of)]
            mine = np.flatnonzero(there) if slabs > 1 else np.zeros(0, np.int64)
            keys = [k[mine] for k in (whole.column("g0").to_numpy(), *of)]
            by_cell, starts = _runs(keys)
            values = np.add.reduceat(_values(whole, kind)[mine][by_cell], starts) if len(mine) else []
            cells = pa.StructArray.from_arrays([*(pa.array(k[by_cell[starts]], pa.int64()) for k in keys), typed(values)], fields=list(cell))
            yield pa.RecordBatch.from_arrays([pa.array([i for i, _ in packs], pa.int64()), pa.array([b for _, b in packs], pa.list_(pa.struct([("t", pa.int64()), ("b", pa.binary()), ("c", pa.binary())]))), pa.ListArray.from_arrays(pa.array([0] * len(packs) + [len(cells)], pa.int32()), cells)], ["i", "packs", "cells"])

    packed = known.mapInArrow(spread, f"i long, packs array<struct<t: long, b: binary, c: binary>>, cells array<struct<g0: long, {''.join(f's{i + 1}: long, ' for i in range(d))}v: {_sql(sums)}>>").persist()
    above = _cells_above(packed.select(F.inline("cells")).groupBy("g0", *(f"s{i + 1}" for i in range(d))).agg(F.sum("v").cast(_sql(sums)).alias("v")).toArrow(), d) if slabs > 1 else {}

    def parts(key, table):
        i = key[0].as_py()
        if i < 0:
            return pa.table({"p": table.column("t"), "b": table.column("b"), "c": table.column("c")})
        rows = _unpacked(table.column("b"), sent)
        got = _slab_sums(i, rows, cuts, d, above, kind)
        rows = rows.select(["p", "at"]).append_column("s", typed(got)).filter(pa.array(np.asarray(rows.column("a")) & (got != 0)))
        dealt = _dealt([rows.column("p").to_numpy()])
        packs = [_packed(rows.take(pa.array(m)).select(["at", "s"])) for m in dealt]
        return pa.table({"p": pa.array([rows.column("p")[int(m[0])].as_py() for m in dealt], pa.int64()), "b": pa.array(packs, pa.binary()), "c": pa.array([None] * len(dealt), pa.binary())})

    def gathered(table):
        """The points of a block with the sums of their slabs."""
        first = pc.is_valid(table.column("c"))
        whole, many = _unpacked(table.filter(first).column("b"), kept), _unpacked(table.filter(first).column("c"), counts).column("n").to_numpy()
        total, slabs_of = np.zeros(len(many), object if pa.types.is_decimal(sums) else sums.to_pandas_dtype()), table.filter(pc.invert(first))
        if slabs_of.num_rows:
            rest = _unpacked(slabs_of.column("b"), found)
            np.add.at(total, rest.column("at").to_numpy(), _sums(rest.column("s"), sums))
        return whole.append_column("score", typed(np.repeat(total, many)))

    tasks = min(4096, max(4, 2 * d * slabs))
    dealt = packed.select("i", F.explode("packs").alias("_p")).select("i", "_p.t", "_p.b", "_p.c").repartition(tasks, "i", "t")
    summed = dealt.groupBy("i", "t").applyInArrow(parts, "p long, b binary, c binary").repartition(min(4096, max(4, 2 * slabs)), "p")
    scores = summed.groupBy("p").applyInArrow(gathered, StructType([*placed.select("g0", "pid", *keep).schema, StructField("score", {pa.int64(): LongType(), pa.float64(): DoubleType()}.get(sums) or DecimalType(38, sums.scale))]))
    unknown = [F.col(x).isNull() | F.isnan(x) if t in ("double", "float") else F.col(x).isNull() for x, t in placed.select(*names).dtypes]
    scores = scores.unionByName(placed.where("a").where(reduce(or_, unknown)).select("g0", "pid", *keep, F.lit(0).cast(scores.schema["score"].dataType).alias("score")))
    scores = scores.join(groups, "g0") if by else scores
    return scores.select(*g, "pid", *keep, F.col("score").cast(kind).alias("score"))


def _sums(column: pa.ChunkedArray, kind: pa.DataType) -> np.ndarray:
    return np.array(column) if kind in (pa.int64(), pa.float64()) else np.array(column.to_pylist(), object)


def _sql(kind: pa.DataType) -> str:
    return "long" if kind == pa.int64() else "double" if kind == pa.float64() else f"decimal(38,{kind.scale})"
