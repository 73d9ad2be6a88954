"""Which categories go left in a binary split."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np

from .base import CountTable

EXHAUSTIVE_UP_TO = 12


def best_subset(table: CountTable, how: str, key: Callable[[np.ndarray, np.ndarray], float]) -> tuple[int, list[bool]]:
    """(key, which values are inside) by the way named; the inside always holds the first value that splits off, so that equals are settled alike.

    auto: ordered for two classes, exhaustive for few values, greedy else.
    """
    two = table.counts.shape[1] == 2
    if how == "auto":
        how = "ordered" if two else "exhaustive" if len(table.values) <= EXHAUSTIVE_UP_TO else "greedy"
    if how == "ordered":
        if not two:
            raise ValueError("ordering by class share is for two classes")
        return _ordered(table, key)
    if how == "exhaustive":
        return _exhaustive(table, key)
    if how == "greedy":
        return _greedy(table, key)
    if how == "single":
        return _single(table, key)
    raise ValueError(f"no such way: {how}")


def _ordered(table: CountTable, key) -> tuple[int, list[bool]]:
    n = table.counts.sum(axis=1)
    share = table.counts[:, 1] / np.maximum(1, n)
    order = sorted(range(len(n)), key=lambda i: (share[i], table.values[i]))
    left, best = np.zeros_like(table.totals), (-1.0, 0)
    for k, i in enumerate(order[:-1]):
        left = left + table.counts[i]
        s = key(left[None], (table.totals - left)[None])
        if s > best[0]:
            best = (s, k + 1)
    chosen = set(order[: best[1]])
    return int(best[0]), [i in chosen for i in range(len(n))]


def _exhaustive(table: CountTable, key) -> tuple[int, list[bool]]:
    d = len(table.values)
    if d > 20:
        raise ValueError("too many categories for all subsets")
    best, chosen = -1.0, 1
    for mask in range(1, 1 << (d - 1)):  # the last value is always outside
        inside = np.array([mask >> i & 1 for i in range(d)], bool)
        left = table.counts[inside].sum(axis=0)
        s = key(left[None], (table.totals - left)[None])
        if s > best:
            best, chosen = s, mask
    return int(best), [bool(chosen >> i & 1) for i in range(d)]


def _greedy(table: CountTable, key) -> tuple[int, list[bool]]:
    """Moves the one value that helps most, until none does."""
    d = len(table.values)
    best, inside = _single(table, key)
    improved = True
    while improved:
        improved, step = False, None
        left = table.counts[np.array(inside)].sum(axis=0)
        for i in range(d):
            moved = left - table.counts[i] if inside[i] else left + table.counts[i]
            if 0 < moved.sum() < table.rows and (s := key(moved[None], (table.totals - moved)[None])) > best:
                best, step = int(s), i
        if step is not None:
            inside[step] = not inside[step]
            improved = True
    return int(best), inside


def _single(table: CountTable, key) -> tuple[int, list[bool]]:
    best, at = -1.0, 0
    for i in range(len(table.values)):
        s = key(table.counts[i][None], (table.totals - table.counts[i])[None])
        if s > best:
            best, at = s, i
    return int(best), [i == at for i in range(len(table.values))]
