"""Uniform, correlated and anti-correlated integer points from hashes of keys; the same rules run in SQL."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

DOMAIN = 1_000_000
FAMILIES = ("ui", "co", "ac")


def uniform(key: Column, j: int) -> Column:
    """Hash column j of a key: an integer below DOMAIN."""
    return F.conv(F.substring(F.md5(F.concat(key.cast("string"), F.lit(f"-{j}"))), 1, 8), 16, 10).cast("long") % DOMAIN


def family_points(df: DataFrame, key: str, family: str, d: int, weight: Column | None = None, shift: int = 0) -> DataFrame:
    """(pid, x1..xd, w) for every row of a table with a unique key; another `shift` gives other points of the same keys."""
    u = [uniform(F.col(key), j + shift) for j in range(d + 1)]
    if family == "ui":
        dims = u[1:]
    elif family == "co":
        dims = [9 * u[0] + x for x in u[1:]]
    elif family == "ac":
        total = sum(u[2:], u[1])
        dims = [9 * (d * x - total) + u[0] for x in u[1:]]
    else:
        raise ValueError(f"unknown family {family}")
    return df.select(F.col(key).cast("long").alias("pid"), *(x.alias(f"x{i + 1}") for i, x in enumerate(dims)), (F.lit(1).cast("long") if weight is None else weight).alias("w"))


def uniform_sql(key: str, j: int) -> str:
    return f"(('0x' || substr(md5(concat({key}, '-{j}')), 1, 8))::BIGINT % {DOMAIN})"


def family_sql(source: str, key: str, family: str, d: int, weight: str = "1", shift: int = 0) -> str:
    """The SELECT that DuckDB runs for the same points."""
    u = [uniform_sql(key, j + shift) for j in range(d + 1)]
    total = " + ".join(u[1:])
    dims = {"ui": u[1:], "co": [f"9 * {u[0]} + {x}" for x in u[1:]], "ac": [f"9 * ({d} * {x} - ({total})) + {u[0]}" for x in u[1:]]}[family]
    return f"SELECT {key} AS pid, {', '.join(f'{x} AS x{i + 1}' for i, x in enumerate(dims))}, {weight} AS w FROM {source}"
