"""From tables to points (pid, x1..xd, w): orientation, null policy, rank codes, identities."""

from __future__ import annotations

from functools import reduce
from operator import and_, or_

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .spec import DominanceSpec, Pref

_SPAN = 33


def dense_numbers(df: DataFrame, order: list[str], name: str, held: list | None = None, keep: list[str] | None = None) -> DataFrame:
    """Numbers 0.. in the given order without a global window: range partitions, and offsets of their row counts. What is
    persisted for it is added to `held`; with `keep` only these columns are, and come back."""
    placed = df.repartitionByRange(*order).sortWithinPartitions(*order).select(*(df.columns if keep is None else keep), F.monotonically_increasing_id().alias("_m")).persist()
    if held is not None:
        held.append(placed)
    part = F.shiftright("_m", _SPAN)
    sizes = sorted((r.p, r.n) for r in placed.groupBy(part.alias("p")).agg(F.count("*").alias("n")).collect())
    offsets, total = {}, 0
    for p, n in sizes:
        offsets[p] = total
        total += n
    table = df.sparkSession.createDataFrame(list(offsets.items()) or [(-1, 0)], "_p long, _o long")
    return placed.withColumn("_p", part).join(F.broadcast(table), "_p").withColumn(name, F.col("_o") + F.col("_m").bitwiseAND(F.lit((1 << _SPAN) - 1))).drop("_m", "_p", "_o")


def rank_encode(df: DataFrame, column: str, out: str, descending: bool = False) -> DataFrame:
    """Dense ranks of a column of any ordered type, by a join with its numbered distinct values."""
    values = dense_numbers(df.select(F.col(column).alias("_v")).where("_v IS NOT NULL").distinct(), ["_v"], "_r")
    top = values.agg(F.max("_r")).first()[0] if descending else None
    values = values.select("_v", ((F.lit(top) - F.col("_r")) if descending else F.col("_r")).alias(out))
    return df.join(values, df[column] == values["_v"], "left").drop("_v")


def _oriented(value: Column, kind: str, pref: Pref) -> Column:
    if kind in ("double", "float"):
        value = value + F.lit(0.0)
    if pref.sense == "min":
        return value
    if kind in ("date", "timestamp", "timestamp_ntz", "string", "boolean"):
        raise ValueError("a largest-is-best date or text needs encode='rank'")
    return -value


def to_points(df: DataFrame, spec: DominanceSpec) -> DataFrame:
    """(pid, x1..xd, w). Null and NaN dimensions follow their policy; a null weight is an error; pid is a bigint key, or the
    row's place in the order of all its columns where no key is named (equal rows are numbered apart)."""
    d, own = spec.d, df.columns
    df = df.select("*", *(F.col(p.expr).alias(f"_e{i}") if isinstance(p.expr, str) and p.expr in df.columns else (F.expr(p.expr) if isinstance(p.expr, str) else p.expr).alias(f"_e{i}") for i, p in enumerate(spec.prefs)))
    kinds = dict(df.dtypes)
    dims = []
    for i, p in enumerate(spec.prefs):
        if p.encode == "rank":
            df = rank_encode(df, f"_e{i}", f"_r{i}", p.sense == "max")
            dims.append(F.col(f"_r{i}"))
        else:
            value = _oriented(F.col(f"_e{i}"), kinds[f"_e{i}"], p)
            dims.append(F.when(F.isnan(value), None).otherwise(value) if kinds[f"_e{i}"] in ("double", "float") else value)
    if spec.id_col is None:
        pid = dense_numbers(df, own, "_pid", keep=None if spec.weight is not None else [c for c in df.columns if c not in own])
        df, pid = pid, F.col("_pid")
    else:
        pid = F.col(spec.id_col).cast("long")
    weight = F.lit(1).cast("long") if spec.weight is None else F.expr(spec.weight)
    out = df.select(pid.alias("pid"), *(x.alias(f"x{i + 1}") for i, x in enumerate(dims)), weight.alias("w"))
    if spec.weight is not None:
        out = out.where(F.when(F.col("w").isNull(), F.raise_error(F.lit("a weight is null"))).otherwise(F.lit(True)))
    missing = [F.col(f"x{i + 1}").isNull() for i in range(d)]
    if any(p.nulls == "error" for p in spec.prefs):
        bad = reduce(or_, (m for m, p in zip(missing, spec.prefs, strict=True) if p.nulls == "error"))
        out = out.where(F.when(bad, F.raise_error(F.lit("a preference column is null"))).otherwise(F.lit(True)))
    worst = [i for i, p in enumerate(spec.prefs) if p.nulls == "worst"]
    if worst:
        tops = out.agg(*(F.max(f"x{i + 1}").alias(f"m{i}") for i in worst)).first()
        for i in worst:
            top = tops[f"m{i}"]
            out = out.withColumn(f"x{i + 1}", F.coalesce(f"x{i + 1}", F.lit(0 if top is None else top + 1).cast(out.schema[f"x{i + 1}"].dataType)))
    drops = [~m for m, p in zip(missing, spec.prefs, strict=True) if p.nulls == "drop"]
    return out.where(reduce(and_, drops)) if drops else out
