"""Sums over what lies strictly above in every coordinate, by dyadic intervals of ranks, in numpy."""

from __future__ import annotations

import numpy as np

#: Entries of a block that are compared pair by pair.
PAIRED = 48


def _heads(start: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(first position, size) of every block."""
    heads = np.flatnonzero(start == np.arange(len(start), dtype=start.dtype))
    return heads, np.diff(np.append(heads, len(start)))


def _split(start: np.ndarray, one: np.ndarray, heads: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Stable halves of every block by a bit: (order of the entries, first position of each one's block)."""
    place = np.arange(len(start), dtype=start.dtype)
    ones = np.cumsum(one, dtype=start.dtype) - one
    ones -= ones.take(start)
    zeros = np.repeat(start[heads] + sizes.astype(start.dtype) - np.add.reduceat(one, heads), sizes)
    to = place - ones + one * (zeros + 2 * ones - place)
    order, first = np.empty_like(place), np.empty_like(place)
    order[to] = place
    first[to] = start + one * (zeros - start)
    return order, first


def _paired(start: np.ndarray, coords: list[np.ndarray], v: np.ndarray, most: int) -> np.ndarray:
    out = np.zeros(len(v), v.dtype)
    for far in range(1, most):
        meets = start[far:] == start[:-far]
        for y in coords:
            meets &= y[:-far] > y[far:]
        out[far:] += v[:-far] * meets
    return out


def sums_above(start: np.ndarray, coords: list[np.ndarray], v: np.ndarray) -> np.ndarray:
    """For each entry, the sum of `v` over the entries of its block that come earlier and are greater in all `coords`.

    `start` is the first position of an entry's block, entries of a block lie together. Coordinates are whole numbers from
    zero. The last one is taken bit by bit: the upper half of an interval counts for the lower half, then both are split,
    until blocks are so short that pairs are compared."""
    if not len(v):
        return np.zeros(0, v.dtype)
    if not coords:
        before = np.cumsum(v) - v
        return before - before.take(start)
    start = start.astype(np.int32)
    *rest, y = (c.astype(np.int32) for c in coords)
    out, at = np.zeros(len(v), v.dtype), np.arange(len(v), dtype=np.int32)
    for bit in range(int(y.max()).bit_length() - 1, -1, -1):
        heads, sizes = _heads(start)
        if sizes.max() <= PAIRED:
            out += _paired(start, [*rest, y], v, int(sizes.max()))
            break
        one = (y >> bit) & 1
        if one.any():
            out += (1 - one) * sums_above(start, rest, v * one)
        order, start = _split(start, one, heads, sizes)
        y, v, at, out, rest = y.take(order), v.take(order), at.take(order), out.take(order), [r.take(order) for r in rest]
    found = np.empty_like(out)
    found[at] = out
    return found
