"""Dominance as Column expressions: small is good; equal points don't dominate each other."""

from __future__ import annotations

from functools import reduce
from operator import and_, or_

from pyspark.sql import Column
from pyspark.sql import functions as F


def covers(a: list[Column], b: list[Column]) -> Column:
    """a is at most b in every dimension."""
    return reduce(and_, (x <= y for x, y in zip(a, b, strict=True)))


def dominates(a: list[Column], b: list[Column]) -> Column:
    """a covers b and is smaller somewhere."""
    return covers(a, b) & reduce(or_, (x < y for x, y in zip(a, b, strict=True)))


def full(p: list[Column], low: list[Column]) -> Column:
    """The point dominates every point of a box: it dominates the lower corner."""
    return dominates(p, low)


def none(p: list[Column], high: list[Column]) -> Column:
    """The point dominates nothing of a box: not even the upper corner."""
    return ~dominates(p, high)


def partial(p: list[Column], low: list[Column], high: list[Column]) -> Column:
    return dominates(p, high) & ~dominates(p, low)


def box_relation(e_low: list[Column], e_high: list[Column], f_low: list[Column], f_high: list[Column]) -> Column:
    """F: every point of e dominates all of f; N: none dominates any; P: neither is sure."""
    return F.when(dominates(e_high, f_low), "F").when(~dominates(e_low, f_high), "N").otherwise("P")


def dominates_arrays(a: Column, b: Column) -> Column:
    """The same over two arrays of numbers."""
    order = F.zip_with(a, b, lambda x, y: F.when(x < y, -1).when(x > y, 1).otherwise(0))
    return ~F.exists(order, lambda s: s > 0) & F.exists(order, lambda s: s < 0)


def columns(prefix: str, d: int, alias: str = "") -> list[Column]:
    return [F.col(f"{alias}{prefix}{i + 1}") for i in range(d)]
