"""The cost model for uniform data: tree shape, node accesses, expected bounds, page costs. Plain floats."""

from __future__ import annotations

import math


def clamp(x: float) -> float:
    return min(1.0, max(0.0, x))


def tree_shape(n: float, f: float, d: int) -> list[tuple[int, float, float]]:
    """(level, nodes, extent of a side) from the leaves up."""
    height = 1 + math.ceil(math.log(n / f) / math.log(f)) if n > f else 1
    return [(i, m := n / f ** (i + 1), (1 / max(1.0, m)) ** (1 / d)) for i in range(height)]


def _accesses(v: float, n: float, f: float, d: int, lowest: int) -> float:
    return sum(max(1.0, m) * (clamp(1 - v + s) ** d - clamp(1 - v - s) ** d) for i, m, s in tree_shape(n, f, d) if i >= lowest)


def accesses_exact(v: float, n: float, f: float, d: int) -> float:
    """Nodes read for the exact bound of a box with its lower corner at (v, ..., v)."""
    return _accesses(v, n, f, d, 0)


def accesses_light(v: float, n: float, f: float, d: int) -> float:
    """The same for the bound that doesn't read leaves."""
    return _accesses(v, n, f, d, 1)


def score_exact(v: float, n: float, d: int) -> float:
    return n * (1 - v) ** d


def score_light(v: float, n: float, f: float, d: int) -> float:
    return n * clamp(1 - v + tree_shape(n, f, d)[0][2]) ** d


def light_ratio(v: float, n: float, f: float, d: int) -> float:
    return score_light(v, n, f, d) / score_exact(v, n, d)


def p_disjoint(a: float, b: float) -> float:
    """Sides of lengths a and b don't meet in one dimension."""
    return max(0.0, 1 - (a + b))


def p_partial(a: float, b: float, d: int) -> float:
    """Boxes of extents a and b meet in some dimension: an upper estimate of partial dominance."""
    return 1 - p_disjoint(a, b) ** d


def pages_nested_loop(n: int, b: int, y: int) -> float:
    return n / b * (1 + n / (y * b))


def pages_bulk_load(n: int, b: int, y: int) -> float:
    return n / b * (2 + 2 * math.ceil(math.log(n / (y * b)) / math.log(y - 1))) if n > y * b else 2 * n / b


def dominating_area(point) -> float:
    return math.prod(1 - x for x in point)
